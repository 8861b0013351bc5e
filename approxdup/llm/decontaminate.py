"""Benchmark decontamination with DataFrame functions alone.

The test items are cut into windows of normalised words.  Every window of every document is hashed
and looked up in the broadcast hash set of item windows; candidate positions are verified word by word
on the few documents that have any; hit words, items and the verdict follow per document.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..runtime import staged

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
BETWEEN = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]"
WINDOW = 13
LEAST_SHARE = 20  # contaminated: hit words times this reach the number of words
MOST_BYTES = 64 << 20  # a side of at most so many bytes, measured beforehand, is broadcast
ROW_BYTES = 24  # what a row of two keys takes besides its strings
SALTS = 32


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` computed once, however often a nested lambda reads it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    """Words in the case they are written in; null has none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BETWEEN + "+"), "")


def exact(text: Column) -> Column:
    """A-Z lower-cased, other letters as they are."""
    return F.translate(text, UPPER, LOWER)


def _hashed(ws: Column) -> Column:
    # lower() joins more than A-Z; what it joins wrongly is found out by the verification
    return F.transform(ws, lambda w: F.xxhash64(F.lower(w)))


def _window_hashes(hashes: Column, lengths: list[int]) -> Column:
    """Hashes of all windows: those of the first length by position, then the next length's."""

    def of(h: Column, n: int) -> Column:
        starts = F.sequence(F.lit(1), F.size(h) - (n - 1))
        return F.when(F.size(h) >= n, F.transform(starts, lambda i: F.xxhash64(F.slice(h, i, F.lit(n))))).otherwise(F.array().cast("array<bigint>"))

    return _let(hashes, lambda h: F.concat(*[of(h, n) for n in lengths]))


def windows(items: DataFrame, item_id: str = "item_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """(h, length, phrase, items): the different windows of the items; rows without id or words have none."""
    cut = items.where(F.col(item_id).isNotNull()).select(F.col(item_id).cast("string").alias("item"), words(exact(F.col(text))).alias("ws"))
    cut = cut.where(F.size("ws") > 0).withColumn("length", F.least(F.size("ws"), F.lit(window)))
    starts = F.sequence(F.lit(1), F.size("ws") - F.col("length") + 1)
    cut = cut.select("item", "length", "ws", F.explode(starts).alias("i"))
    cut = cut.select("item", "length", F.slice("ws", F.col("i"), F.col("length")).alias("ws"))
    phrase = F.concat_ws(" ", "ws")
    return cut.groupBy(F.xxhash64(_hashed(F.col("ws"))).alias("h"), "length", phrase.alias("phrase")).agg(F.collect_set("item").alias("items"))


def _checked(df: DataFrame, size: int) -> DataFrame:
    return F.broadcast(df) if size <= MOST_BYTES else df


def _sizes(*strings: Column) -> list[Column]:
    """Rows, and bytes of their strings: what decides whether a table may be broadcast."""
    octets = sum((F.coalesce(F.octet_length(c), F.lit(0)) for c in strings), F.lit(0))
    return [F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(octets), F.lit(0)).cast("long").alias("octets")]


def _join_texts(docs: DataFrame, per: DataFrame, by: str) -> DataFrame:
    """``docs`` (k1, k2, ...) left-joined with ``per`` (k1, k2, n_hit, items), one row for each text that was hit.

    Copies of a text share its key, so ``docs`` never moves by the key alone: ``per`` is broadcast
    where its measured size allows; beyond that it is repeated under ``SALTS`` salts, over which the
    copies are spread by the column ``by``.
    """
    size = per.agg(*_sizes(F.array_join("items", ","))).first()
    held = size["n"] * ROW_BYTES + 2 * size["octets"]
    if held <= MOST_BYTES:
        return docs.join(F.broadcast(per), ["k1", "k2"], "left")
    salted = per.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return docs.withColumn("__salt", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int")).join(salted, ["k1", "k2", "__salt"], "left").drop("__salt")


def _key(text: str) -> list[Column]:
    value = F.coalesce(F.col(text), F.lit(""))
    return [F.xxhash64(value).alias("k1"), F.xxhash64(F.lit(1), value).alias("k2")]  # the literal first: it seeds the second hash


def hits(docs: DataFrame, items: DataFrame, text: str = "text", item_text: str = "text", item_id: str = "item_id", window: int = WINDOW) -> DataFrame:
    """(k1, k2, spans, items, n_words) of the texts with verified windows; the keys are two hashes of the text.

    ``spans``: array of (start, length) in words from 1.  What is broadcast is checked by its bytes;
    beyond the limit the lookup is a shuffled join.  Documents with equal text share a row.
    """
    grams = staged(windows(items, item_id, item_text, window), "windows")
    sized = grams.groupBy("length").agg(*_sizes(F.col("phrase"), F.array_join("items", ","))).collect()  # ``window`` rows at most
    lengths, rows = sorted((r["length"] for r in sized), reverse=True), sum(r["n"] for r in sized)
    octets = rows * ROW_BYTES + 2 * sum(r["octets"] for r in sized)
    keyed = docs.select(*_key(text), F.col(text).alias("text"))
    if not lengths:
        return keyed.where("false").select("k1", "k2", F.array().cast("array<struct<start:int,length:int>>").alias("spans"), F.array().cast("array<string>").alias("items"), F.lit(0).alias("n_words"))
    looked = grams.select("h", "length").distinct()
    scanned = keyed.select("k1", "k2", _hashed(words(F.col("text"))).alias("hs"))
    scanned = scanned.select("k1", "k2", F.size("hs").alias("n"), F.posexplode(_window_hashes(F.col("hs"), lengths)).alias("at", "h"))
    found = scanned.join(_checked(looked, rows * ROW_BYTES), "h")
    start = F.col("at")
    for n in lengths:  # windows of greater lengths come first
        start = start - F.when(F.lit(n) > F.col("length"), F.greatest(F.lit(0), F.col("n") - (n - 1))).otherwise(0)
    found = found.groupBy("k1", "k2").agg(F.collect_set(F.struct((start + 1).alias("start"), "length")).alias("spots"))
    found = staged(found, "hits")
    count = found.count()
    few = keyed.join(_checked(found.select("k1", "k2"), count * ROW_BYTES), ["k1", "k2"], "left_semi").dropDuplicates(["k1", "k2"])
    read = few.join(found, ["k1", "k2"]).select("k1", "k2", "spots", words(exact(F.col("text"))).alias("ws"))
    said = _let(F.col("ws"), lambda ws: F.transform("spots", lambda s: F.struct(s["start"].alias("start"), s["length"].alias("length"), F.concat_ws(" ", F.slice(ws, s["start"], s["length"])).alias("phrase"))))
    said = read.select("k1", "k2", F.size("ws").alias("n_words"), F.explode(said).alias("s")).select("k1", "k2", "n_words", F.col("s.start").alias("start"), F.col("s.length").alias("length"), F.col("s.phrase").alias("phrase"))
    true = said.join(_checked(grams.select("length", "phrase", "items"), octets), ["length", "phrase"])
    return true.groupBy("k1", "k2").agg(
        F.collect_set(F.struct("start", "length")).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"), F.max("n_words").alias("n_words")
    )


def _hit_words(spans: Column) -> Column:
    return F.array_distinct(F.flatten(F.transform(spans, lambda s: F.sequence(s["start"], s["start"] + s["length"] - 1))))


def judge(docs: DataFrame, items: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_hit, n_items, items, contaminated.

    Null and wordless texts have no words and are clean; with no items everything is clean.  Equal
    rows are judged alike; an empty table gives an empty result; other columns are not read.
    """
    found = hits(docs, items, text, window=window)
    per = staged(found.select("k1", "k2", F.size(_hit_words(F.col("spans"))).alias("n_hit"), "items"), "hit-texts")
    counted = docs.select(F.col(doc_id).alias("doc_id"), *_key(text), F.size(words(F.col(text))).cast("long").alias("n_words"))
    out = _join_texts(counted, per, "doc_id")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    named = F.coalesce("items", F.array().cast("array<string>"))
    return out.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(named).cast("long").alias("n_items"), named.alias("items"),
                      ((n_hit > 0) & (n_hit * LEAST_SHARE >= F.col("n_words"))).alias("contaminated"))


def remove_documents(docs: DataFrame, items: DataFrame, text: str = "text") -> DataFrame:
    """The rows of ``docs`` whose text is not contaminated, with their columns as they are.

    Null and wordless texts stay, as everything does when there are no items; equal rows go or stay
    together.  Columns named like those of the test items are no matter.
    """
    found = hits(docs, items, text)
    bad = found.where(F.size(_hit_words(F.col("spans"))) * LEAST_SHARE >= F.col("n_words"))
    bad = staged(bad.select(F.col("k1").alias("__k1"), F.col("k2").alias("__k2")), "contaminated")
    k1, k2 = _key(text)
    marked = docs.withColumns({"__k1": k1, "__k2": k2})
    return marked.join(_checked(bad, bad.count() * ROW_BYTES), ["__k1", "__k2"], "left_anti").drop("__k1", "__k2")


def remove_spans(docs: DataFrame, items: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with every hit word, and what stands between it and the next word, cut from the text.

    Null and clean texts, equal rows and further columns stay as they are; so does an empty table.
    """
    found = hits(docs, items, text).select(F.col("k1").alias("__k1"), F.col("k2").alias("__k2"), _hit_words(F.col("spans")).alias("__hit"))
    k1, k2 = _key(text)
    found = staged(found, "hit-words")
    held = found.agg(F.coalesce(F.sum(F.size("__hit") * 4 + F.lit(ROW_BYTES)), F.lit(0)).alias("b")).first()["b"]
    marked = docs.withColumns({"__k1": k1, "__k2": k2}).join(_checked(found, held), ["__k1", "__k2"], "left")
    lead = F.regexp_extract(text, f"^{BETWEEN}*", 0)
    parts = F.regexp_extract_all(F.col(text), F.lit(f"{WORD}+{BETWEEN}*"), F.lit(0))
    left = F.filter(parts, lambda _, i: ~F.array_contains(F.col("__hit"), i + 1))
    cut = F.when(F.col("__hit").isNull(), F.col(text)).otherwise(F.concat(lead, F.array_join(left, "")))
    return marked.withColumn(text, cut).select(*[F.col(f"`{c}`") for c in docs.columns])


def op3_decontaminate(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    out = judge(docs, items)
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), "contaminated")


_LETTERS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
ORACLE = f"""WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '{_LETTERS}') AS w FROM documents),
i AS (SELECT item_id, w, least(len(w), {WINDOW}) AS n FROM (SELECT item_id, regexp_extract_all(translate(text, '{UPPER}', '{LOWER}'), '{_LETTERS}') AS w FROM benchmark WHERE item_id IS NOT NULL AND text IS NOT NULL) WHERE len(w) > 0),
g AS (SELECT DISTINCT item_id, n, unnest(list_transform(range(1, len(w) - n + 2), lambda k: array_to_string(w[k:k + n - 1], ' '))) AS p FROM i),
s AS (SELECT doc_id, n, unnest(range(1, len(w) - n + 2)) AS k, w FROM d, (SELECT DISTINCT n FROM g) WHERE len(w) >= n),
t AS (SELECT doc_id, n, k, array_to_string(w[k:k + n - 1], ' ') AS p FROM s),
h AS (SELECT doc_id, n, k, item_id FROM t JOIN g USING (n, p)),
x AS (SELECT doc_id, count(DISTINCT spot) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + n)) AS spot FROM h) GROUP BY doc_id),
y AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS names FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM h) GROUP BY doc_id)
SELECT d.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(names, '')) AS items_sha256,
 (coalesce(n_hit, 0) > 0 AND {LEAST_SHARE} * coalesce(n_hit, 0) >= len(w)) AS contaminated FROM d LEFT JOIN x USING (doc_id) LEFT JOIN y USING (doc_id)"""
