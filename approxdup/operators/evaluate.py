"""Accuracy and cost measures."""

from __future__ import annotations

from collections.abc import Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import PipelineConfig
from ..runtime import staged
from .eliminate import group_pairs
from .scan import queue_scans

NO_LETTERS = r"\P{L}+"
ORDERS_AT_ONCE = 4  # orders of a sweep whose jobs run side by side, so that short jobs and last tasks leave no core idle
COMMON_MOST = 1_000_000  # so many common shingles are told apart at most: 16 bytes each in every task


def unordered(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.least("id1", "id2").alias("id1"), F.greatest("id1", "id2").alias("id2")).where("id1 < id2").distinct()


def closed_pairs(groups: DataFrame) -> DataFrame:
    """All pairs inside groups: the unit of pair-wise measures.  Its size is what the measure counts."""
    g = groups.select("record_id", "group_id")
    h = groups.select(F.col("record_id").alias("other"), "group_id")
    return g.join(h, "group_id").where("record_id < other").select(F.col("record_id").alias("id1"), F.col("other").alias("id2"))


def measures(identified: Column | int, correct: Column | int, actual: Column | int) -> list[Column]:
    """Recall, FP, FN and precision in percent; null where a denominator is zero."""
    i, c, a = (F.lit(x) if isinstance(x, int) else x for x in (identified, correct, actual))
    recall = F.when(a > 0, F.lit(100.0) * c / a)
    fp = F.when(i > 0, F.lit(100.0) * (i - c) / i)
    return [F.round(recall, 6).alias("recall"), F.round(fp, 6).alias("fp"), F.round(100 - recall, 6).alias("fn"), F.round(100 - fp, 6).alias("precision")]


def evaluate(predicted: DataFrame, truth: DataFrame, unit: str = "pair") -> DataFrame:
    """One row: unit, identified, correct, actual, recall, fp, fn, precision.

    ``pair``: (id1, id2) pairs; ``record``: the records that occur in any pair.
    """
    if unit == "pair":
        p, t, keys = unordered(predicted), unordered(truth), ["id1", "id2"]
    else:
        flat = lambda d: d.select(F.explode(F.array("id1", "id2")).alias("id")).distinct()
        p, t, keys = flat(predicted), flat(truth), ["id"]
    both = p.withColumn("p", F.lit(1)).join(t.withColumn("t", F.lit(1)), keys, "full_outer")
    n = both.agg(
        F.count_if(F.col("p").isNotNull()).alias("identified"), F.count_if(F.col("p").isNotNull() & F.col("t").isNotNull()).alias("correct"), F.count_if(F.col("t").isNotNull()).alias("actual")
    )
    return n.select(F.lit(unit).alias("unit"), "identified", "correct", "actual", *measures(F.col("identified"), F.col("correct"), F.col("actual")))


def evaluate_groups(predicted: DataFrame, truth: DataFrame, unit: str = "pair") -> DataFrame:
    """What ``evaluate`` says of the closed pairs of two groupings (record_id, group_id), without writing a pair."""
    one = predicted.select(F.lit(0).alias("case"), "record_id", "group_id")
    return evaluate_cases(one, truth, [0], unit).drop("case")


def evaluate_cases(predicted: DataFrame, truth: DataFrame, cases: Sequence[int], unit: str = "pair") -> DataFrame:
    """``evaluate_groups`` for each case of ``predicted`` (case, record_id, group_id), all in the same jobs.

    A group of n members holds n (n - 1) / 2 pairs, and so does what a found and a true group have in common.
    """
    p = predicted.select("case", "record_id", F.col("group_id").alias("p")).distinct()
    t = truth.select("record_id", F.col("group_id").alias("t")).distinct()
    counted = F.expr("n * (n - 1) div 2") if unit == "pair" else F.col("n")
    def counts(d: DataFrame, *by: str) -> DataFrame:
        n = d.groupBy(*by).agg(F.count(F.lit(1)).alias("n"))
        return n.where("n > 1") if unit != "pair" else n
    if unit != "pair":  # the records that occur in any pair
        p, t = p.join(counts(p, "case", "p"), ["case", "p"], "left_semi"), t.join(counts(t, "t"), "t", "left_semi")
    identified = counts(p, "case", "p").groupBy("case").agg(F.sum(counted).alias("identified"))
    both = p.join(t, "record_id").groupBy("case", "p", "t").agg(F.count(F.lit(1)).alias("n"))
    correct = both.groupBy("case").agg(F.sum(counted).alias("correct"))
    actual = counts(t, "t").agg(F.coalesce(F.sum(counted), F.lit(0)).cast("long").alias("actual"))
    every = p.sparkSession.range(1).select(F.explode(F.array(*[F.lit(c) for c in cases])).alias("case"))
    n = every.join(identified, "case", "left").join(correct, "case", "left").crossJoin(actual)  # a row for each case, and one
    n = n.select("case", *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("identified", "correct")], "actual")
    return n.select("case", F.lit(unit).alias("unit"), "identified", "correct", "actual", *measures(F.col("identified"), F.col("correct"), F.col("actual")))


def shingle_sets(docs: DataFrame, n: int = 5) -> DataFrame:
    """(doc_id, g): the different word n-grams of whole texts as sorted 64-bit hashes.

    A text of fewer words is one gram as a whole; texts without words, null ones too, share the empty one.
    """
    letters = F.trim(F.regexp_replace(F.lower(F.coalesce("text", F.lit(""))), NO_LETTERS, " "))
    words = F.when(letters != "", F.split(letters, " ")).otherwise(F.array().cast("array<string>"))
    # past the end there is nothing, which a hash passes over
    grams = F.transform(F.sequence(F.lit(0), F.greatest(F.size("w") - n, F.lit(0))), lambda i: F.xxhash64(*[F.get("w", i + k) for k in range(n)]))
    return docs.select("doc_id", words.alias("w")).select("doc_id", F.sort_array(F.array_distinct(grams)).alias("g"))


def _jaccard(a: str, b: str) -> Column:
    shared = F.size(F.array_intersect(a, b))
    return shared / (F.size(a) + F.size(b) - shared)


def same_texts(pairs: DataFrame, docs: DataFrame, least: float = 0.8, n: int = 5) -> DataFrame:
    """Those ``pairs`` (id1, id2, ...) of documents whose whole texts overlap by ``least`` in word n-grams."""
    ids = pairs.select(F.explode(F.array("id1", "id2")).alias("doc_id")).distinct()
    sets = staged(shingle_sets(docs.select("doc_id", "text").join(ids, "doc_id", "left_semi"), n), "texts")
    x, y = (sets.select(F.col("doc_id").alias(f"id{k}"), F.col("g").alias(f"__g{k}")) for k in (1, 2))
    return pairs.join(x, "id1").join(y, "id2").where(_jaccard("__g1", "__g2") >= least).drop("__g1", "__g2")


def common_shingles(sets: DataFrame, every: int = 16, often: int = 4) -> DataFrame:
    """(s, c): shingles that are ``often`` in one of ``every`` sets, and how often.

    They only say which shingles to look at last, so leaving one out costs time and changes no result.
    """
    some = sets.where(F.pmod(F.xxhash64("rep"), F.lit(every)) == 0).select(F.explode("g").alias("s"))
    return some.groupBy("s").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") >= often).orderBy(F.desc("c"), "s").limit(COMMON_MOST)


def rare_prefixes(sets: DataFrame, least: float, every: int = 16) -> DataFrame:
    """(rep, n, s, at, k, last): the first k = ``n - ceil(least * n) + 1`` of the n shingles of each set, ``at`` from 0.

    One order for all sets: the common shingles last, others by value.  ``last`` is the greatest of a
    set's first ones in that order.  Sets are sorted by value, so only those with a common shingle
    among their first are taken apart.
    """
    common = F.broadcast(staged(common_shingles(sets, every), "common"))  # at most COMMON_MOST rows
    k = (F.col("n") - F.ceil(F.col("n") * least) + 1).cast("int").alias("k")
    sized = sets.select("rep", "g", F.size("g").alias("n")).select("*", k)
    order = F.struct(F.coalesce("c", F.lit(0)).alias("c"), F.col("s").alias("s"))
    first = sized.select("rep", "n", "k", F.posexplode(F.slice("g", F.lit(1), F.col("k"))).alias("at", "s"), F.element_at("g", F.col("k")).alias("end"))
    touched = staged(first.join(common, "s", "left_semi").select("rep").distinct(), "touched")
    none = F.lit(0).cast("long").alias("c")
    plain = first.join(touched, "rep", "left_anti").select("rep", "n", "s", "at", "k", F.struct(none, F.col("end").alias("s")).alias("last"))
    apart = sized.join(touched, "rep", "left_semi").select("rep", "n", "k", F.explode("g").alias("s")).join(common, "s", "left").withColumn("order", order)
    apart = apart.withColumn("at", F.row_number().over(Window.partitionBy("rep").orderBy("order")) - 1).where("at < k")  # one set's shingles
    last = F.max("order").over(Window.partitionBy("rep")).alias("last")
    return plain.unionByName(apart.select("rep", "n", "s", "at", "k", last))


def overlap_sets(docs: DataFrame, n: int = 5, least: float = 0.8, every: int = 16) -> tuple[DataFrame, DataFrame]:
    """(rep1, rep2, jaccard) of different shingle sets that overlap by ``least``, and (doc_id, rep): whose set is whose.

    Documents with equal sets are one row under their least id.  Two sets can overlap that much only if
    they share one of their first ``size - ceil(least * size) + 1`` shingles in any one order and are of
    like sizes, so only those are joined.  What a pair shares up to its last shared one of these, and
    how much is left after it on either side, bounds the overlap; pairs that may reach it are compared whole.
    """
    keyed = shingle_sets(docs, n).select("doc_id", "g", F.xxhash64("g").alias("k1"), F.xxhash64(F.lit(1), "g").alias("k2"))
    keyed = staged(keyed, "shingles")
    members = keyed.select("doc_id", "k1", "k2", F.min("doc_id").over(Window.partitionBy("k1", "k2")).alias("rep"))  # numbers only
    members = staged(members.select("doc_id", "rep"), "members")
    sets = keyed.select(F.col("doc_id").alias("rep"), "g").join(members.where("doc_id <> rep").select(F.col("doc_id").alias("rep")), "rep", "left_anti")
    rare = staged(rare_prefixes(sets, least, every), "rare")
    like = F.least("a.n", "b.n") >= F.greatest("a.n", "b.n") * least
    met = rare.alias("a").join(rare.alias("b"), (F.col("a.s") == F.col("b.s")) & (F.col("a.rep") < F.col("b.rep")) & like)
    met = met.groupBy(F.col("a.rep").alias("rep1"), F.col("b.rep").alias("rep2"), F.col("a.n").alias("n1"), F.col("b.n").alias("n2")).agg(
        F.count(F.lit(1)).alias("shared"),
        F.least(F.any_value("a.n") - 1 - F.max("a.at"), F.any_value("b.n") - 1 - F.max("b.at")).alias("after"),
        # the first shingles of the side that ends earlier are all known: shared or not
        F.any_value(F.when(F.col("a.last") <= F.col("b.last"), F.col("a.n") - F.col("a.k")).otherwise(F.col("b.n") - F.col("b.k"))).alias("rest"),
    )
    most = F.col("shared") + F.least("after", "rest")
    met = staged(met.where(most >= F.lit(least / (1 + least)) * (F.col("n1") + F.col("n2")) - 1e-6).select("rep1", "rep2"), "met")
    x, y = (sets.select(F.col("rep").alias(f"rep{k}"), F.col("g").alias(f"g{k}")) for k in (1, 2))
    near = met.join(x, "rep1").join(y, "rep2").select("rep1", "rep2", _jaccard("g1", "g2").alias("jaccard")).where(F.col("jaccard") >= least)
    return staged(near, "near"), members


def overlap_groups(docs: DataFrame, n: int = 5, least: float = 0.8) -> DataFrame:
    """(record_id, group_id): closure of the overlap, without pairing the members of equal sets."""
    near, members = overlap_sets(docs, n, least)
    own = members.where("doc_id <> rep").select(F.col("rep").alias("id1"), F.col("doc_id").alias("id2"))
    return group_pairs(near.select(F.col("rep1").alias("id1"), F.col("rep2").alias("id2")).unionByName(own))


def overlap_truth(docs: DataFrame, n: int = 5, least: float = 0.8) -> DataFrame:
    """(id1, id2, jaccard) of documents whose word n-grams overlap by at least ``least`` (Jaccard).

    Every pair is written out, which is what pair-wise measures count: a yardstick for small inputs.
    """
    near, members = overlap_sets(docs, n, least)
    m = lambda k: members.select(F.col("rep").alias(f"rep{k}"), F.col("doc_id").alias("ab"[k - 1]))
    across = near.join(m(1), "rep1").join(m(2), "rep2").select("a", "b", "jaccard")
    within = m(1).join(m(2), F.col("rep1") == F.col("rep2")).where("a < b").select("a", "b", F.lit(1.0).alias("jaccard"))
    return across.unionByName(within).select(F.least("a", "b").alias("id1"), F.greatest("a", "b").alias("id2"), "jaccard")


def sweep(records: DataFrame, truth_groups: DataFrame, settings: Sequence[tuple[str, PipelineConfig]], unit: str = "pair") -> DataFrame:
    """One row for each setting: measures after grouping, comparisons and hits.

    Every setting has a queue of its own, since the queue depends on what matches.  Scans of one order run
    in the same tasks and judge their pairs together, orders run side by side, pairs of all settings are
    grouped in the same rounds, and settings that differ in their grouping only are one scan.  ``truth_groups``: (record_id, group_id).
    """
    from ..plans.pipeline import prepared_and_ordered

    truth = staged(truth_groups.select("record_id", "group_id"), "truth")
    orders: dict[tuple, tuple[PipelineConfig, dict[str, int]]] = {}  # how rows are ordered and stitched -> scans by what they do
    scans, cases, names = [], [], []  # cases: (scan, grouping)
    for name, cfg in settings:
        _, there = orders.setdefault((cfg.names, cfg.key, cfg.order, cfg.chunks, cfg.stitch, cfg.warmup), (cfg, {}))
        if (scan := there.get(does := repr((cfg.queue, cfg.match)))) is None:
            scan = there[does] = len(scans)
            scans.append((cfg.queue, cfg.match))
        if (scan, cfg.grouping) not in cases:
            cases.append((scan, cfg.grouping))
        names.append((name, cases.index((scan, cfg.grouping))))

    def scanned(cfg: PipelineConfig, mine: list[int]):
        return queue_scans(prepared_and_ordered(records, cfg, len(mine)), [scans[k] for k in mine], cfg.stitch, cfg.warmup)

    numbers = [list(there.values()) for _, there in orders.values()]
    with ThreadPoolExecutor(ORDERS_AT_ONCE) as pool:  # each call has its own copy of the session's properties
        jobs = [pool.submit(inheritable_thread_target(records.sparkSession)(scanned), cfg, mine) for (cfg, _), mine in zip(orders.values(), numbers, strict=True)]
        results = [job.result() for job in jobs]
    pairs = stats = None
    for mine, found in zip(numbers, results, strict=True):
        number = F.element_at(F.array(*[F.lit(k) for k in mine]), F.col("setting") + 1).alias("scan")
        p, s = found.pairs.select(number, "id1", "id2", "score"), found.stats.select(number, "comparisons", "hits")
        pairs, stats = (p, s) if pairs is None else (pairs.unionByName(p), stats.unionByName(s))
    groups = None
    for grouping in dict.fromkeys(g for _, g in cases):
        of_scan = {scan: k for k, (scan, g) in enumerate(cases) if g == grouping}
        case = F.create_map(*[F.lit(x) for item in of_scan.items() for x in item])[F.col("scan")].alias("case")
        g = group_pairs(pairs.where(F.col("scan").isin(*of_scan)).select(case, "id1", "id2", "score"), grouping, "case")
        groups = g if groups is None else groups.unionByName(g)
    measured = evaluate_cases(groups, truth, range(len(cases)), unit)
    work = stats.groupBy("scan").agg(F.sum("comparisons").alias("comparisons"), F.sum("hits").alias("hits"))
    of = records.sparkSession.range(1).select(F.explode(F.array(*[F.struct(F.lit(k).alias("place"), F.lit(n).alias("setting"), F.lit(c).alias("case"), F.lit(cases[c][0]).alias("scan")) for k, (n, c) in enumerate(names)])).alias("o")).select("o.*")
    out = of.join(measured, "case").join(work, "scan", "left").orderBy("place")  # a row for each setting
    return out.select("setting", *[c for c in measured.columns if c != "case"], *[F.coalesce(c, F.lit(0)).alias(c) for c in ("comparisons", "hits")])


def reduction(comparisons: Column, records: Column) -> Column:
    """Share of all pairs that was not compared."""
    return F.when(records > 1, 1 - comparisons / (records * (records - 1) / 2))


def redundancy(removed_rows: DataFrame, records: DataFrame) -> DataFrame:
    r = removed_rows.agg(F.count(F.lit(1)).alias("removed"))
    t = records.agg(F.count(F.lit(1)).alias("records"))
    return r.crossJoin(t).select("removed", "records", F.when(F.col("records") > 0, F.round(F.col("removed") / F.col("records"), 6)).alias("redundancy"))


def completeness(found: DataFrame, brute: DataFrame) -> DataFrame:
    """Share of the brute-force pairs that a scan found."""
    f, b = unordered(found), unordered(brute)
    n = b.withColumn("b", F.lit(1)).join(f.withColumn("f", F.lit(1)), ["id1", "id2"], "left").agg(F.count(F.lit(1)).alias("brute"), F.count("f").alias("found"))
    return n.select("found", "brute", F.when(F.col("brute") > 0, F.round(F.col("found") / F.col("brute"), 6)).alias("completeness"))


def with_threshold(cfg: PipelineConfig, t: float) -> PipelineConfig:
    return replace(cfg, match=replace(cfg.match, threshold=t))


def with_queue(cfg: PipelineConfig, size: int) -> PipelineConfig:
    return replace(cfg, queue=replace(cfg.queue, size=size))
