"""Mixing sources to target weights on a low-discrepancy schedule.

Golden-ratio points mapped through the cumulative slot shares of the sources give a schedule in
which any stretch holds every source near its share.  The slots of a source are ranked; rank ``r``
takes the ``r``-th equal-token block of that source's shuffled stream, starting over after its last
block.  A source's last slot is cut where its target is reached, so nothing is over- or underfilled.
The slots are the order of the mix: a document is read where the slot of its first word comes up, once
for each pass over its source.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import default_partitions, staged

WORD = r"[^\x20\x09-\x0D]+"
GOLDEN = 0x9E3779B97F4A7C15  # 2**64 over the golden ratio, odd
BUCKET_ROWS = 100_000
CHUNK = 1 << 16
MAX_SOURCES = 1_000_000


@dataclass(frozen=True)
class MixSpec:
    weights: tuple[float, ...] = (5.0, 2.0, 1.0)
    """Weights of the sources in code-point order, repeating; null comes last."""
    share: float = 1.5
    """Tokens of the mix as a share of all tokens."""
    most: float = 2.0
    """A source is taken at most this many times."""
    block_tokens: int = 4096


def targets(sizes: list[int], spec: MixSpec) -> list[float]:
    """Target tokens of each source: shares by weight, none above its limit, the excess dealt again."""
    weight = [spec.weights[i % len(spec.weights)] for i in range(len(sizes))]
    left, out = spec.share * sum(sizes), [0.0] * len(sizes)
    open_ = [i for i in range(len(sizes)) if sizes[i] > 0]
    while open_:
        total = sum(weight[i] for i in open_)
        over = [i for i in open_ if left * weight[i] / total >= spec.most * sizes[i]]
        if not over:
            for i in open_:
                out[i] = left * weight[i] / total
            break
        for i in over:
            out[i] = spec.most * sizes[i]
        left = max(0.0, left - sum(out[i] for i in over))
        open_ = [i for i in open_ if i not in set(over)]
    return out


def _slots_needed(size: int, target: int, block: int) -> int:
    if size == 0:
        return 0
    blocks = -(-size // block)
    return (target // size) * blocks + -(-(target % size) // block)


def golden_points(index: np.ndarray) -> np.ndarray:
    """Fractions of index times the golden ratio, by 64-bit wrap-around."""
    with np.errstate(over="ignore"):
        return (index.astype(np.uint64) * np.uint64(GOLDEN)).astype(np.float64) / 2.0**64


def schedule(spark, sources: list[dict], block: int, points: Callable[[np.ndarray], np.ndarray] = golden_points) -> DataFrame:
    """(slot, source_no, rank) of all slots: the ranked low-discrepancy sequence, then what it left short.

    ``sources``: dicts with ``no`` and ``slots`` (how many each needs).  ``points`` maps slot numbers
    from 1 to [0, 1).  A source's share of the golden-ratio points is off by a few (the logarithm of
    their number at most): so many ranks beyond its need are void, or missing and put at the end, one
    slot each.
    """
    need = np.array([s["slots"] for s in sources], np.int64)
    total = int(need.sum())
    edges = np.cumsum(need) / max(1, total)

    @F.pandas_udf("int")
    def source_of(i: pd.Series) -> pd.Series:
        at = np.searchsorted(edges, points(i.to_numpy() + 1), side="right")
        return pd.Series(np.minimum(at, len(edges) - 1).astype(np.int32))

    slots = spark.range(total).select(F.col("id").alias("slot"), source_of("id").alias("source_no"), F.floor(F.col("id") / CHUNK).alias("chunk"))
    counts = slots.groupBy("source_no", "chunk").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("source_no").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.withColumn("start", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    inside = Window.partitionBy("source_no", "chunk").orderBy("slot")
    ranked = slots.withColumn("r", F.row_number().over(inside) - 1).join(starts, ["source_no", "chunk"])
    ranked = ranked.select("slot", "source_no", (F.col("start") + F.col("r")).alias("rank"))
    needs = spark.createDataFrame([(int(s["no"]), int(s["slots"])) for s in sources], "source_no int, need long")
    got = counts.groupBy("source_no").agg(F.sum("n").alias("got"))
    short = needs.join(got, "source_no", "left").withColumn("got", F.coalesce("got", F.lit(0))).where("got < need")
    tail = short.select("source_no", F.explode(F.sequence("got", F.col("need") - 1)).alias("rank"))
    # a few ranks for each source: numbered after the sequence, source by source
    last = F.row_number().over(Window.orderBy("source_no", "rank")) - 1 + F.lit(total).cast("long")
    tail = tail.select(last.alias("slot"), "source_no", F.col("rank").cast("long").alias("rank"))
    return ranked.join(F.broadcast(needs), "source_no").where("rank < need").drop("need").unionByName(tail)


def mix(docs: DataFrame, spec: MixSpec = MixSpec(), doc_id: str = "doc_id", text: str = "text", source: str = "source", row: str | None = None,
        points: Callable[[np.ndarray], np.ndarray] = golden_points) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, taken (words, repeats counted), copies, slots, row.

    ``row`` names a column that is carried along (null otherwise); it has no bearing on the mix.

    ``slots`` are the slots of the schedule at which the document's first word comes up, one for each
    pass over its source that reaches it: its places in the order of the mix.  ``copies`` is ``taken``
    in whole documents, rounded half up; it is never more than ``slots`` has.  Null or empty texts
    have size 0 and nothing is taken from them.  An empty table gives an empty result.  Equal rows are
    separate documents at neighbouring places of the shuffled stream.  Only the named columns are read,
    so further ones may have any name.  Sources are few by nature: their sizes alone come to the
    driver, and above ``MAX_SOURCES`` an error is raised.
    """
    spark = docs.sparkSession
    narrow = docs.select(
        F.col(doc_id).alias("doc_id"),
        F.col(source).alias("source"),
        F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long").alias("size"),
        F.xxhash64(doc_id, text).alias("h"),
        (F.col(row) if row else F.lit(None)).cast("long").alias("row"),
    )
    narrow = staged(narrow, "mix-sizes")
    by_source = narrow.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("rows"))
    rows = by_source.limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    rows.sort(key=lambda r: (r["source"] is None, r["source"] or ""))
    aims = targets([r["source_size"] for r in rows], spec)
    sources = [
        {"no": i, "source": r["source"], "source_size": r["source_size"], "target": t, "stop": min(round(t), int(spec.most * r["source_size"])),
         "slots": _slots_needed(r["source_size"], min(round(t), int(spec.most * r["source_size"])), spec.block_tokens)}
        for i, (r, t) in enumerate(zip(rows, aims, strict=True))
    ]
    table = spark.createDataFrame(
        [(s["no"], s["source"], s["source_size"], s["target"], s["stop"], -(-s["source_size"] // spec.block_tokens)) for s in sources],
        "source_no int, source string, source_size long, target double, stop long, blocks long",
    )
    count = sum(r["rows"] for r in rows)
    buckets = max(default_partitions(spark), -(-count // BUCKET_ROWS))
    keyed = narrow.join(F.broadcast(table), narrow["source"].eqNullSafe(table["source"])).drop(table["source"])
    keyed = keyed.withColumn("bucket", F.floor((F.col("h") / 2.0**64 + 0.5) * buckets).cast("int"))

    # where each document lies in its source's shuffled stream: bucket sums, then sums inside a bucket
    sums = keyed.groupBy("source_no", "bucket").agg(F.sum("size").alias("s"))
    before = Window.partitionBy("source_no").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("source_no", "bucket", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("start"))
    inside = Window.partitionBy("source_no", "bucket").orderBy("h", F.col("doc_id").asc_nulls_last(), "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    lying = keyed.withColumn("upto", F.sum("size").over(inside)).join(starts, ["source_no", "bucket"])
    lying = lying.withColumn("first", F.col("start") + F.col("upto") - F.col("size")).drop("start", "upto", "bucket", "h")

    # what the schedule takes of each block: whole passes and at most one cut
    block = F.lit(spec.block_tokens).cast("long")
    slots = schedule(spark, sources, spec.block_tokens, points).join(F.broadcast(table.drop("source")), "source_no")
    no = F.col("rank") % F.col("blocks")
    length = F.least(block, F.col("source_size") - no * block)
    at = F.floor(F.col("rank") / F.col("blocks")) * F.col("source_size") + no * block
    got = F.greatest(F.lit(0), F.least(length, F.col("stop") - at))
    takes = slots.select("source_no", no.alias("block"), got.alias("got"), length.alias("length"), F.struct(F.col("rank"), F.col("slot"), got.alias("got")).alias("turn"))
    # a block is taken once a pass, so ``most`` bounds the list
    takes = takes.groupBy("source_no", "block").agg(
        F.count_if(F.col("got") == F.col("length")).alias("whole"), F.max(F.when(F.col("got") < F.col("length"), F.col("got"))).alias("cut"), F.array_sort(F.collect_list("turn")).alias("turns")
    )
    pieces = lying.where("size > 0").select("source_no", "first", "size", F.explode(F.sequence(F.floor(F.col("first") / block), F.floor((F.col("first") + F.col("size") - 1) / block))).alias("block"))
    lo = F.greatest("first", F.col("block") * block)
    hi = F.least(F.col("first") + F.col("size"), (F.col("block") + 1) * block)
    cut = F.col("block") * block + F.coalesce(F.col("cut"), F.lit(0))
    begins = F.col("block") == F.floor(F.col("first") / block)
    reached = F.transform(F.filter("turns", lambda t: F.col("block") * block + t["got"] > F.col("first")), lambda t: t["slot"])
    got = pieces.join(takes, ["source_no", "block"]).select(
        "source_no", "first", (F.col("whole") * (hi - lo) + F.greatest(F.lit(0), F.least(hi, cut) - lo)).alias("got"), F.when(begins, reached).alias("slots")
    )
    got = got.groupBy("source_no", "first").agg(F.sum("got").alias("taken"), F.max("slots").alias("slots"))
    filled = lying.where("size > 0").join(got, ["source_no", "first"], "left")
    empty = lying.where("size = 0").withColumns({"taken": F.lit(None).cast("long"), "slots": F.lit(None).cast("array<long>")})
    out = filled.unionByName(empty).withColumns({"taken": F.coalesce("taken", F.lit(0)).cast("long"), "slots": F.coalesce("slots", F.array().cast("array<long>"))})
    copies = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size") + 0.5)).otherwise(0).cast("int")
    return out.select("doc_id", "source", "size", "source_size", "target", "taken", copies.alias("copies"), "slots", "row")


def apply_mix(docs: DataFrame, spec: MixSpec = MixSpec(), doc_id: str = "doc_id", text: str = "text", source: str = "source", order: str | None = None,
              points: Callable[[np.ndarray], np.ndarray] = golden_points) -> DataFrame:
    """``docs`` with every row as often as the mix takes it, in whole documents and in the order of the mix.

    Partitions are ranges of the schedule and sorted by it, so files written from the result hold the
    mix in reading order; ``order`` names a column for the slot (none is added otherwise).  The rows
    are stored with a number first, so a task that runs again cannot number them otherwise.
    """
    spark = docs.sparkSession
    placed = staged(docs.withColumn("__row", F.monotonically_increasing_id()), "placed")
    taken = mix(placed, spec, doc_id, text, source, row="__row", points=points).where("copies > 0")
    taken = staged(taken.select(F.col("row").alias("__row"), F.explode(F.slice("slots", F.lit(1), F.col("copies"))).alias("__slot")), "places")
    slots = 1 + (taken.agg(F.max("__slot")).first()[0] or 0)
    parts = default_partitions(spark)
    # slots hold equal numbers of words, so equal ranges of them are even partitions; no sampling
    mixed = placed.join(taken, "__row").withColumn("__part", F.floor(F.col("__slot") * parts / slots).cast("int"))
    mixed = mixed.repartitionById(parts, "__part").sortWithinPartitions("__slot", "__row").drop("__row", "__part")
    return mixed.withColumnRenamed("__slot", order) if order else mixed.drop("__slot")


def op1_mix(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken", F.try_element_at("slots", F.lit(1)).alias("first_slot"))
