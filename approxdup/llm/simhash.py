"""SimHash near-duplicates by a byte-position inverted index with count filtering.

Fingerprints that differ in at most three bits differ in at most three of their eight bytes, so they
share at least five bytes at the same positions.  The index has a posting list for each value of
eight chosen byte triples (all triples inside the lower and inside the upper four positions): any five
of eight positions contain one of them, so no link is lost.  Inside a posting list shared positional
bytes are tallied per pair, pairs below five are left, and the rest are verified bit by bit.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..cluster import connected
from ..runtime import default_partitions, small_batches, staged

SEED = 42
SHINGLE = 3
MOST_BITS = 3
LEAST_BYTES = 8 - MOST_BITS
TRIPLES = tuple(combinations(range(4), 3)) + tuple(combinations(range(4, 8), 3))
LONGEST_LIST = 8192
CHUNK = 1 << 16
HOT = 4096  # rows with one fingerprint from which it is looked up by broadcast
MOST_HELD = 1_000_000  # rows of at most 32 bytes that are broadcast


def fingerprint(text: str | None) -> int:
    """64-bit majority fingerprint of three-word shingles as a signed integer; 0 without words."""
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= SHINGLE:
        digests = [xxhash.xxh64_digest(joined, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        stops = (ends[SHINGLE - 1 :] - 1).tolist()
        starts = [0, *ends[: len(words) - SHINGLE].tolist()]
        digest = xxhash.xxh64_digest
        digests = [digest(joined[i:j], SEED) for i, j in zip(starts, stops, strict=True)]
    ones = np.zeros(64, np.int64)
    for k in range(0, len(digests), CHUNK):
        part = np.frombuffer(b"".join(digests[k : k + CHUNK]), np.uint8).reshape(-1, 8)
        ones += np.add.reduce(np.unpackbits(part, axis=1), axis=0, dtype=np.int64)
    bits = (2 * ones > len(digests)).astype(np.uint8)
    return int(np.packbits(bits).view(">i8")[0])


def _fingerprints(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for texts in batches:
        yield pd.Series([fingerprint(t) if isinstance(t, str) else 0 for t in texts], dtype="int64")


def fingerprint_of(text: Column | str) -> Column:
    return F.pandas_udf(_fingerprints, "long")(text)


def hex_of(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def _merge(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Unite rows a[i] and b[i]; label[i] stays the least row of its set."""
    while len(a):
        la, lb = label[a], label[b]
        apart = la != lb
        a, b, la, lb = a[apart], b[apart], la[apart], lb[apart]
        np.minimum.at(label, np.maximum(la, lb), np.minimum(la, lb))
        while not np.array_equal(label, jumped := label[label]):
            label[:] = jumped


def linked(one: np.ndarray, other: np.ndarray) -> np.ndarray:
    """Count filter on shared positional bytes, then the bits."""
    apart = one ^ other
    shared = (apart.view(np.uint8).reshape(-1, 8) == 0).sum(1)
    keep = shared >= LEAST_BYTES
    keep[keep] = np.bitwise_count(apart[keep]) <= MOST_BITS
    return keep


def _forest(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links inside equal keys (``key`` sorted) as a forest: at most one edge a row."""
    label = np.arange(len(fp))
    at = np.arange(len(fp) - 1)
    d = 1
    while len(at):
        at = at[at < len(fp) - d]
        at = at[key[at] == key[at + d]]
        if not len(at):
            break
        hit = at[linked(fp[at], fp[at + d])]
        _merge(label, hit, hit + d)
        d += 1
    child = np.flatnonzero(label != np.arange(len(fp)))
    return fp[child], fp[label[child]]


def _scan_lists(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held_k, held_f = np.empty(0, np.int64), np.empty(0, np.uint64)

    def out(k: np.ndarray, f: np.ndarray) -> Iterator[pa.RecordBatch]:
        a, b = _forest(k, f)
        if len(a):
            yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], ["a", "b"])

    for batch in batches:
        k = np.concatenate([held_k, batch.column(0).to_numpy(zero_copy_only=False)])
        f = np.concatenate([held_f, batch.column(1).to_numpy(zero_copy_only=False).view(np.uint64)])
        if not len(k):
            continue
        cut = int(np.searchsorted(k, k[-1], "left"))  # the last list may go on in the next batch
        yield from out(k[:cut], f[:cut])
        held_k, held_f = k[cut:].copy(), f[cut:].copy()
    yield from out(held_k, held_f)


def links(fps: DataFrame) -> DataFrame:
    """(a, b): a forest with the same components as all pairs of ``fps.fp`` within three bits.

    A posting list above ``LONGEST_LIST`` is dealt as pairs of its blocks over several tasks.
    """
    spark = fps.sparkSession
    byte = lambda i: F.shiftright("fp", 8 * i).bitwiseAND(F.lit(255))
    keys = [
        F.shiftleft(F.lit(n).cast("long"), 24) + F.shiftleft(byte(x), 16) + F.shiftleft(byte(y), 8) + byte(z)
        for n, (x, y, z) in enumerate(TRIPLES)
    ]
    index = fps.select("fp", F.explode(F.array(*keys)).alias("key"))
    long_ = index.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > LONGEST_LIST)
    long_ = staged(long_.select("key", F.ceil(F.col("n") / LONGEST_LIST).cast("int").alias("blocks")), "long-lists")
    # one long list in LONGEST_LIST entries of the index at most; 16 bytes each
    told = F.broadcast(long_) if long_.count() <= MOST_HELD else long_
    dealt = index.join(told, "key", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp"), F.col("blocks")).cast("int")
    dealt = dealt.withColumn("mine", mine).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    # (key, lower block, upper block) as one number that keeps plain keys apart from block pairs
    part = F.when(F.col("blocks") == 1, F.col("key")).otherwise(
        F.xxhash64("key", F.least("mine", "other"), F.greatest("mine", "other")).bitwiseOR(F.lit(1 << 62))
    )
    dealt = dealt.select(part.alias("key"), "fp").repartition(default_partitions(spark), "key").sortWithinPartitions("key")
    return dealt.mapInArrow(_scan_lists, "a long, b long")


def classes(marked: DataFrame) -> DataFrame:
    """(fp, n, root, component_id) for every fingerprint of ``marked`` (doc_id, fp); null ids count as the largest.

    ``n`` rows have the fingerprint.  ``root`` is the least fingerprint of the class and tells classes
    apart; ``component_id``, their smallest id, may be null or shared by several.
    """
    fps = staged(marked.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")), "fingerprints")
    comp = connected(links(fps))
    rooted = fps.join(comp, F.col("fp") == F.col("node"), "left").select("fp", "n", "first", F.coalesce("root", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    return rooted.join(least, "root").select("fp", "n", "root", "component_id")


def _told(marked: DataFrame, said: DataFrame) -> DataFrame:
    """``marked`` joined with its classes; fingerprints of many rows are broadcast, so no task gets them all."""
    hot = staged(said.where(F.col("n") > HOT), "hot")
    if hot.count() > MOST_HELD:  # more than HOT * MOST_HELD rows
        return marked.join(said, "fp")
    keys = F.broadcast(hot.select("fp"))
    rest = marked.join(keys, "fp", "left_anti").join(said.where(F.col("n") <= HOT), "fp")
    return rest.unionByName(marked.join(F.broadcast(hot), "fp").select(*rest.columns))


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, fp, component_id), one row per row of ``docs``.

    Null and wordless texts have fingerprint 0 and are linked like any other.  Equal rows share a
    class.  Ids are long; a class whose ids are all null has a null component.  An empty table gives
    an empty result; other columns of ``docs`` are not read.
    """
    small_batches(docs.sparkSession)
    marked = staged(docs.select(F.col(doc_id).cast("long").alias("doc_id"), fingerprint_of(text).alias("fp")), "simhash")
    said = staged(classes(marked), "classes")
    return _told(marked, said).select("doc_id", "fp", "component_id")


def drop_near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with one row of every class: that of the smallest id, nulls last, of equal ids that of the least hash.

    Rows are told apart by a hash of their text and one of all their columns (maps left out), never by
    position, so tasks may run again; rows with equal hashes have one text and thus one class, of which
    one is kept.  Classes are told apart by their root: ids may be null or repeated.  All columns stay
    as they are; an empty table gives an empty result.
    """
    plain = [F.col(f"`{c}`") for c, kind in docs.dtypes if "map<" not in kind and "variant" not in kind]
    keys = ["__text", "__row"]
    keyed = docs.withColumns({"__text": F.xxhash64(text), "__row": F.xxhash64(*plain, *[c.isNull() for c in plain])})
    small_batches(docs.sparkSession)
    marked = staged(keyed.select(*keys, F.col(doc_id).cast("long").alias("doc_id"), fingerprint_of(text).alias("fp")), "simhash")
    # the first of each fingerprint, then the first of each class: no join moves the copies of a text
    order = F.struct(F.col("doc_id").isNull().alias("n"), F.col("doc_id").alias("d"), *keys)
    firsts = marked.groupBy("fp").agg(F.min(order).alias("o"))
    best = firsts.join(classes(marked), "fp").groupBy("root").agg(F.min("o").alias("o")).select(*[F.col(f"o.{k}").alias(k) for k in keys])
    same = marked.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"))
    kept = staged(best.join(same, keys), "kept")
    most = kept.agg(F.max("n")).first()[0] or 0
    hot = kept.where(F.col("n") > HOT).select(*keys)
    if most <= HOT or hot.count() > MOST_HELD:
        left = keyed.join(kept.select(*keys), keys, "left_semi")
        return (left.dropDuplicates(keys) if most > 1 else left).drop(*keys)
    # rows repeated that often are put together before they move
    once = keyed.join(F.broadcast(hot), keys, "left_semi").dropDuplicates(keys)
    rest = keyed.join(F.broadcast(hot), keys, "left_anti").join(kept.select(*keys), keys, "left_semi").dropDuplicates(keys)
    return rest.unionByName(once).drop(*keys)


def op7_simhash(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return near_duplicates(docs).select("doc_id", hex_of(F.col("fp")).alias("fingerprint"), "component_id")
