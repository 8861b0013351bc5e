"""Methods to compare with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import FIELDS, MatchConfig
from ..functions.kernels import Scoring, score_pairs
from .bounds import AllPairs, takes
from .criteria import Bounds, Matcher, Packed, combine, field_similarities, is_match, similar_column, year_match

COMPARED = ("sort_key", "author_text", "title", "proceeding", "year")


def _sides(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    name = dict(zip(COMPARED, (*FIELDS, "year"), strict=True))
    seq = [F.col("seq")] if "seq" in df.columns else []
    def side(n: str) -> DataFrame:
        return df.select(F.col("record_id").alias(f"id{n}"), *[F.col(c).alias(f"{name[c]}{n}") for c in COMPARED], *[c.alias(f"seq{n}") for c in seq])
    return side("1"), side("2")


def score_candidates(pairs: DataFrame, cfg: MatchConfig) -> DataFrame:
    """Candidate pairs with the five similarities and the score, cut at the threshold.

    Under the mean rule the short key is aligned first: a pair whose key and year leave no way to the
    threshold, were all other fields equal, is not aligned further.
    """
    if cfg.rule == "mean" and cfg.prune and cfg.empty == "zero":
        key = similar_column(F.col("key1"), F.col("key2"), cfg)
        pairs = pairs.where((key + year_match(F.col("year1"), F.col("year2")) + 3) / 5 >= cfg.threshold - 1e-9)
    s = field_similarities(pairs, cfg).withColumn("score", combine(cfg.rule, cfg.weights, cfg.field))
    return s.where(is_match(F.col("score"), cfg)).select("id1", "id2", *[f"s_{f}" for f in FIELDS], "s_year", "score")


BLOCK = 48_000  # records of one block; a task compares two blocks
JUDGED = 200_000  # pairs that are aligned together
PAIRS = "id1 long, id2 long, " + ", ".join(f"s_{f} double" for f in FIELDS) + ", s_year int, score double"


def all_pairs(prepared: DataFrame, cfg: MatchConfig = MatchConfig(), max_records: int = 20_000, blocks: int = 8) -> DataFrame:
    """Every record with every other, for small inputs: the exact yardstick of the queue.

    Quadratic by definition, so a guard refuses more than ``max_records``; block pairs spread the work.
    What two records share bounds all of their alignments, by products over blocks where such bounds hold,
    and only pairs whose bounds leave a way to the threshold are aligned.
    """
    n = prepared.count()
    if n > max_records:
        raise ValueError(f"{n} records make {n * (n - 1) // 2} pairs; all_pairs is for at most {max_records}")
    blocks = max(blocks, -(-n // BLOCK))
    rows = prepared.select("record_id", *[F.coalesce(c, F.lit("")).alias(c) for c in COMPARED[:-1]], F.col("year").cast("int").alias("year"))
    rows = rows.withColumn("block", F.pmod(F.xxhash64("record_id"), F.lit(blocks)).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    low, high = F.least("block", "other"), F.greatest("block", "other")
    # a block with itself is half the work and comes last
    rows = rows.withColumn("pair", F.when(low == high, blocks * (blocks - 1) // 2 + low).otherwise(F.floor(high * (high - 1) / 2) + low).cast("int")).withColumn("right", F.col("block") > F.col("other"))
    return rows.drop("block", "other").repartitionById(blocks * (blocks + 1) // 2, "pair").sortWithinPartitions("pair").mapInArrow(_compare_blocks(cfg), PAIRS)


def _compare_blocks(cfg: MatchConfig):
    """Arrow operator over rows sorted by ``pair``: the matches of two blocks, or inside one where no row is ``right``."""
    names = ["id1", "id2", *[f"s_{f}" for f in FIELDS], "s_year", "score"]
    kinds = [pa.int64(), pa.int64(), *[pa.float64()] * 4, pa.int32(), pa.float64()]

    def compare(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        matcher = Matcher(cfg)
        ids, right = rows["record_id"].to_numpy(), rows["right"].to_numpy()
        packed = Packed.of([rows[c].to_pylist() for c in COMPARED[:-1]], rows["year"].to_pylist())
        left, right = np.flatnonzero(~right), np.flatnonzero(right)
        right = right if len(right) else left
        held: list[tuple[np.ndarray, ...]] = []

        def judged() -> pa.RecordBatch:
            x, y, *most = (np.concatenate(side) for side in zip(*held, strict=True))
            held.clear()
            if most:
                at, sims, score = matcher.mean_matches(packed, x, y, *most)
            else:
                found, _, _ = matcher.judge_numbers(packed, x, y)
                at, sims, score = np.array(list(found), np.int64), np.array([v for _, v in found.values()]).reshape(-1, 5), np.array([s for s, _ in found.values()])
            a, b = ids[x[at]], ids[y[at]]
            out = [np.minimum(a, b), np.maximum(a, b), *sims.T[:4], sims[:, 4].astype(np.int32), score]
            return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c), t, from_pandas=True) for c, t in zip(out, kinds, strict=True)], names)

        def bounded() -> Iterator[tuple[np.ndarray, ...]]:
            if takes(cfg):
                yield from AllPairs(cfg, packed, left, right)
                return
            bounds = Bounds(matcher, packed, right)
            for place, i in enumerate(left.tolist()):
                others = bounds.open_to(i, place + 1 if right is left else 0)
                yield np.full(len(others), i), others

        for x, y, *most in bounded():
            other = ids[x] != ids[y]
            held.append((x[other], y[other], *(m[other] for m in most)))
            if sum(len(h[0]) for h in held) >= JUDGED:
                yield judged()
        if held:
            yield judged()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[pa.RecordBatch] = []
        for b in batches:
            at = b["pair"].to_numpy()
            edges = [0, *(np.flatnonzero(np.diff(at)) + 1).tolist(), len(at)]
            for i, j in zip(edges[:-1], edges[1:], strict=True):
                if parts and j > i and parts[0]["pair"][0] != b["pair"][i]:
                    yield from compare(pa.Table.from_batches(parts))
                    parts = []
                if j > i:
                    parts.append(b.slice(i, j - i))
        if parts:
            yield from compare(pa.Table.from_batches(parts))

    return run


def exact_dups(df: DataFrame, cols: list[str], id: str = "record_id") -> DataFrame:
    """(keep_id, copies) of every set of rows equal in ``cols`` with more than one member."""
    return df.groupBy(*cols).agg(F.min(id).alias("keep_id"), F.count(F.lit(1)).alias("copies")).where("copies > 1").select("keep_id", "copies")


def levenshtein_similarity(a: Column, b: Column) -> Column:
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest > 0, 1 - F.levenshtein(a, b) / longest).otherwise(F.lit(1.0))


def global_score(a: Column, b: Column, scoring: Scoring = Scoring()) -> Column:
    """Score of the best alignment of the whole strings."""

    @F.pandas_udf("long")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series(score_pairs(u.fillna("").tolist(), v.fillna("").tolist(), scoring, local=False))

    return run(a, b)


def qgram_jaccard(a: Column, b: Column, q: int = 2) -> Column:
    """Overlap of q-gram sets; two strings shorter than q compare as a whole."""
    def grams(c: Column) -> Column:
        n = F.greatest(F.length(c) - (q - 1), F.lit(1))
        return F.array_distinct(F.transform(F.sequence(F.lit(1), n), lambda i: F.substring(c, i, F.lit(q))))
    x, y = grams(a), grams(b)
    union = F.size(F.array_union(x, y))
    return F.when(union > 0, F.size(F.array_intersect(x, y)) / union).otherwise(F.lit(0.0))


def jaro_winkler_text(a: str, b: str, scale: float = 0.1, most: int = 4) -> float:
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    used, hits = [False] * len(b), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                hits.append((c, j))
                break
    m = len(hits)
    if not m:
        return 0.0
    other = [b[j] for j in range(len(b)) if used[j]]
    swaps = sum(c != d for (c, _), d in zip(hits, other, strict=True)) // 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    prefix = 0
    for c, d in zip(a[:most], b[:most], strict=False):
        if c != d:
            break
        prefix += 1
    return jaro + prefix * scale * (1 - jaro) if jaro > 0.7 else jaro


def restricted_transposition(a: str, b: str) -> int:
    """Edit distance in which two neighbouring symbols may also change places once."""
    before, last = None, list(range(len(b) + 1))
    for i, c in enumerate(a, 1):
        now = [i] + [0] * len(b)
        for j, d in enumerate(b, 1):
            now[j] = min(last[j] + 1, now[j - 1] + 1, last[j - 1] + (c != d))
            if i > 1 and j > 1 and c == b[j - 2] and a[i - 2] == d:
                now[j] = min(now[j], before[j - 2] + 1)
        before, last = last, now
    return last[-1]


def free_transposition(a: str, b: str) -> int:
    """Edit distance with transpositions of neighbours, between which further edits may fall."""
    far = len(a) + len(b)
    seen: dict[str, int] = {}
    h = [[far] * (len(b) + 2), [far, *range(len(b) + 1)]]
    for i, c in enumerate(a, 1):
        row, match = [far, i] + [0] * len(b), 0
        for j, d in enumerate(b, 1):
            k, m = seen.get(d, 0), match
            if c == d:
                match = j
            row[j + 1] = min(h[i][j] + (c != d), row[j] + 1, h[i][j + 1] + 1, h[k][m] + (i - k - 1) + 1 + (j - m - 1))
        h.append(row)
        seen[c] = i
    return h[-1][-1]


def jaro_winkler(a: Column, b: Column) -> Column:
    @F.pandas_udf("double")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series([jaro_winkler_text(x or "", y or "") for x, y in zip(u, v, strict=True)], dtype="float64")

    return run(a, b)


def transposition_distance(a: Column, b: Column, restricted: bool = False) -> Column:
    distance = restricted_transposition if restricted else free_transposition

    @F.pandas_udf("int")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series([distance(x or "", y or "") for x, y in zip(u, v, strict=True)], dtype="int32")

    return run(a, b)


def window_candidates(ordered: DataFrame, w: int = 10) -> DataFrame:
    """Pairs of records at most w - 1 ranks apart: an equi-join on rank buckets, then the exact gap."""
    a, b = _sides(ordered)
    b = b.withColumn("__bucket", F.floor(F.col("seq2") / w))
    a = a.withColumn("__bucket", F.explode(F.array(F.floor(F.col("seq1") / w), F.floor(F.col("seq1") / w) + 1)))
    return a.join(b, "__bucket").where((F.col("seq2") > F.col("seq1")) & (F.col("seq2") - F.col("seq1") < w)).drop("__bucket")


def window_pairs(ordered: DataFrame, w: int = 10, cfg: MatchConfig = MatchConfig()) -> DataFrame:
    return score_candidates(window_candidates(ordered, w), cfg)


def block_candidates(prepared: DataFrame, key: str = "sort_key") -> DataFrame:
    a, b = _sides(prepared.withColumn("sort_key", F.col(key)))
    return a.join(b, F.col("key1") == F.col("key2")).where("id1 < id2")


def block_pairs(prepared: DataFrame, key: str = "sort_key", cfg: MatchConfig = MatchConfig()) -> DataFrame:
    """Pairs with equal keys that match; the work is the sum of squared block sizes."""
    return score_candidates(block_candidates(prepared, key), cfg)
