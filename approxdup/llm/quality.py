"""Document quality by Bradley-Terry ranking.

Scores are linear in measures of a text's form.  They are learned from preference pairs (a document
labelled good over one labelled bad) by the logistic loss on feature differences; the decision is a
quantile of the training scores, and scores are mapped to 0..1 so that it falls on the threshold.
"""

from __future__ import annotations

import operator
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, StructField, StructType

from ..runtime import small_batches, staged
from .langid import fold_of

FOLDS, TEST_FOLD = 5, 0
THRESHOLD = 0.3
_LOWER, _UPPER, _DIGIT = bytes(range(97, 123)), bytes(range(65, 91)), bytes(range(48, 58))
_BLANK, _STOP, _CLAUSE = b" \t\n\r\x0b\x0c", b".?", b",;:'\"()-"
_OTHER = bytes(b for b in range(128) if b not in _LOWER + _UPPER + _DIGIT + _BLANK + _STOP + _CLAUSE)
FEATURES = (
    "letters", "upper", "digits", "blanks", "stops", "clauses", "symbols", "symbol_root", "high_bytes", "word_length", "long_words", "distinct_words", "top_word",
    "doubled_words", "doubled_root", "distinct_pairs", "distinct_lines", "stop_words", "symbol_words", "length",
)


@dataclass(frozen=True)
class QualitySpec:
    pairs: int = 60_000
    """Pairs by which tests estimate the loss; learning takes all."""
    steps: int = 400
    """At most so many passes; a dozen or two are enough as a rule."""
    ridge: float = 1e-4
    seed: int = 7


def features(text: str | None) -> np.ndarray:
    """Measures of the whole text; all zero without a word."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    if not words:
        return np.zeros(len(FEATURES))
    n, w = len(raw), len(words)
    count = lambda chars: n - len(raw.translate(None, chars))
    lower, upper, digits, blanks, stops, clauses, other = map(count, (_LOWER, _UPPER, _DIGIT, _BLANK, _STOP, _CLAUSE, _OTHER))
    high = n - lower - upper - digits - blanks - stops - clauses - other
    seen = Counter(words)
    doubled = sum(map(operator.eq, words, words[1:])) / w
    pairs = len(set(zip(words, words[1:], strict=False))) / max(1, w - 1)
    lines = [x for x in raw.split(b"\n") if x]
    lengths = np.fromiter(map(len, words), np.int64, w)
    bare = b" ".join(words).translate(None, _OTHER).split()
    return np.array([
        (lower + upper + high) / n, upper / max(1, lower + upper), digits / n, blanks / n, stops / w, clauses / w, other / n, (other / n) ** 0.5, high / n,
        lengths.mean() / 10, float((lengths > 20).mean()), len(seen) / w**0.85, max(seen.values()) / w, doubled, doubled**0.5, pairs, len(set(lines)) / max(1, len(lines)),
        float((lengths <= 3).mean()), (w - len(bare)) / w, np.log1p(w) / 10,
    ])


@dataclass(frozen=True)
class RankModel:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray
    cut: float
    slope: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        return np.concatenate([z, z * z / 6], 1) @ self.weight

    def score(self, x: np.ndarray) -> np.ndarray:
        offset = np.log(THRESHOLD / (1 - THRESHOLD))
        return 1.0 / (1.0 + np.exp(-np.clip(self.slope * (self.raw(x) - self.cut) + offset, -40, 40)))


FINE, COARSE, AROUND = 512, 32, 5.0  # bins of scores for the slope of the loss and for its curvature; standard deviations they span


def _spread(x: np.ndarray, mean: np.ndarray, scale: np.ndarray) -> np.ndarray:
    z = np.clip((x - mean) / scale, -6, 6)
    return np.concatenate([z, z * z / 6], 1)


def pair_sums(z: np.ndarray, y: np.ndarray, weight: np.ndarray, low: float, high: float) -> np.ndarray:
    """What documents add to the loss over all pairs: by label and bin of the score their number, scores, measures and squares."""
    d, s, out = z.shape[1], z @ weight, []
    at = np.clip(((s - low) / (high - low) * FINE).astype(np.int64), 0, FINE - 1)
    for label in (1, 0):
        k, zz = at[y == label], z[y == label]
        by_bin = np.zeros((FINE, d + 2))
        np.add.at(by_bin, k, np.column_stack([np.ones(len(k)), s[y == label], zz]))
        wide = k // (FINE // COARSE)
        out += [by_bin.ravel(), np.array([zz[wide == c].T @ zz[wide == c] for c in range(COARSE)]).ravel()]
    return np.concatenate(out)


def _learn(summed: Callable[[np.ndarray, float, float], np.ndarray], spec: QualitySpec) -> np.ndarray:
    """Weights that minimise the loss over all pairs of a good and a bad document, by damped Newton steps.

    A pair enters by the mean scores of its bins, so a pass over the documents is enough for all pairs.
    """
    d = 2 * len(FEATURES)
    weight, low, high = np.zeros(d), -1.0, 1.0
    best: tuple | None = None
    for _ in range(spec.steps):
        total = summed(weight, low, high)
        half = len(total) // 2
        sides = [(p[: FINE * (d + 2)].reshape(FINE, d + 2), p[FINE * (d + 2) :].reshape(COARSE, d, d)) for p in (total[:half], total[half:])]
        (g, gg), (b, bb) = sides
        mean = [x[:, 1] / np.maximum(x[:, 0], 1) for x, _ in sides]
        many = g[:, 0].sum() * b[:, 0].sum()
        gap = np.clip(mean[0][:, None] - mean[1][None, :], -500, 500)
        loss = float((np.logaddexp(0, -gap) * np.outer(g[:, 0], b[:, 0])).sum() / many + spec.ridge / 2 * weight @ weight)
        if best is not None and loss > best[0] + 1e-6:  # too far, and not by the bins alone: half of the step
            step = step / 2
            if np.abs(step).max() < 1e-4:
                weight = best[1]
                break
        else:
            p = 1.0 / (1.0 + np.exp(gap))
            slope = ((p @ b[:, 0]) @ g[:, 2:] - (g[:, 0] @ p) @ b[:, 2:]) / many - spec.ridge * weight
            bend = p * (1 - p)
            curve = np.zeros((d, d))
            for share, n, squares in ((bend @ b[:, 0], g[:, 0], gg), (g[:, 0] @ bend, b[:, 0], bb)):
                inside = n.reshape(COARSE, -1)
                per = (share * n).reshape(COARSE, -1).sum(1) / np.maximum(inside.sum(1), 1)
                curve += np.tensordot(per, squares, 1)
            cross = g[:, 2:].T @ bend @ b[:, 2:]
            curve = (curve - cross - cross.T) / many
            # bins of the two sums differ in width: what that leaves below nothing is cut off
            value, vector = np.linalg.eigh((curve + curve.T) / 2)
            step = vector @ ((vector.T @ slope) / (np.maximum(value, 0) + spec.ridge))
            best = loss, weight
            if float(step @ slope) < 1e-6:
                break
        weight = best[1] + step
        middle, squares = (g[:, 2:].sum(0) + b[:, 2:].sum(0)), gg.sum(0) + bb.sum(0)
        n = g[:, 0].sum() + b[:, 0].sum()
        centre, wide = float(middle @ weight / n), float(np.sqrt(max(weight @ squares @ weight / n - (middle @ weight / n) ** 2, 1e-12)))
        low, high = centre - AROUND * wide, centre + AROUND * wide
    return best[1]


def _slope(s: np.ndarray, sign: np.ndarray, times: np.ndarray, cut: float) -> float:
    """The slope alone is fitted: the cut keeps its place.  ``s`` stands for ``times`` documents."""
    slope, offset, n = 1.0, np.log(THRESHOLD / (1 - THRESHOLD)), times.sum()
    for _ in range(60):
        u = np.clip(slope * (s - cut) + offset, -40, 40)
        q = 1.0 / (1.0 + np.exp(sign * u))
        g, h = float((times * q * sign * (s - cut)).sum() / n), float((times * q * (1 - q) * (s - cut) ** 2).sum() / n) + 1e-6
        slope = float(np.clip(slope + np.clip(g / h, -0.5, 0.5), 0.05, 50.0))
    return slope


def _ranks(good: int, bad: int) -> tuple[int, int]:
    """Between which places of the sorted scores the cut lies: below it as many documents as are bad."""
    k = min(good + bad - 1, bad)
    return max(0, k - 1), k


def _constant(mean: np.ndarray, scale: np.ndarray, good: int) -> RankModel:
    """One class alone: nothing to rank, every document is of that class."""
    return RankModel(mean, scale, np.zeros(2 * len(FEATURES)), -2.0 if good else 2.0, 1.0)


def fit(x: np.ndarray, y: np.ndarray, spec: QualitySpec = QualitySpec()) -> RankModel:
    """Weights that minimise -log sigmoid(score(good) - score(bad)) over all pairs of the given rows."""
    d = len(FEATURES)
    if not len(x):
        return RankModel(np.zeros(d), np.ones(d), np.zeros(2 * d), 0.0, 1.0)
    mean, scale = x.mean(0), np.maximum(x.std(0), 1e-6)
    z, good, bad = _spread(x, mean, scale), int((y == 1).sum()), int((y == 0).sum())
    if not good or not bad:
        return _constant(mean, scale, good)
    weight = _learn(lambda w, low, high: pair_sums(z, y, w, low, high), spec)
    s = z @ weight
    order = np.sort(s)
    cut = float(order[list(_ranks(good, bad))].mean())
    return RankModel(mean, scale, weight, cut, _slope(s, np.where(y == 1, 1.0, -1.0), np.ones(len(s)), cut))


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", spec: QualitySpec = QualitySpec()) -> RankModel:
    """Ranking learned from all labelled documents outside the test fold.

    Null ids and labels other than 0 and 1 are left out, null texts have all-zero measures, repeated
    rows count as often as they stand there; without labels, or with one label alone, scores are
    constant.  The measures of the documents are stored; each step is a pass over those of labelled
    ones, of which the driver sees sums of a fixed size.
    """
    return train_measured(measured(docs.select("doc_id", "text").where(fold_of(F.col("doc_id"), FOLDS) != TEST_FOLD)), labels, label, spec)


def measured(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the measures ``x`` in place of the text: a row for each, stored.

    Measures are a few bytes where texts are long, so what joins and passes move is this table.
    """
    small_batches(docs.sparkSession)
    kept = [c for c in docs.columns if c != text]

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in batches:
            x = pa.array([features(t).tolist() for t in rb.column(len(kept)).to_pylist()], pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([*rb.columns[: len(kept)], x], [*kept, "x"])

    schema = StructType([*docs.select(*kept).schema.fields, StructField("x", ArrayType(DoubleType()))])
    return staged(docs.select(*kept, text).mapInArrow(measure, schema), "measures")


def train_measured(measures: DataFrame, labels: DataFrame, label: str = "quality", spec: QualitySpec = QualitySpec()) -> RankModel:
    """``train`` on documents whose measures are stored (doc_id, x): no text is read, and none is shuffled."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col(label).isin(0, 1) & (fold_of(F.col("doc_id"), FOLDS) != TEST_FOLD))
    known = known.groupBy(F.col("doc_id").alias("id")).agg(F.max(label).cast("int").alias("y"))
    stored = staged(measures.join(known, F.col("doc_id") == F.col("id")).select("y", "x"), "labelled")
    d = len(FEATURES)

    def summed(f: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray | None:
        """The sum of ``f(x, y)`` over the stored rows: one row of sums from each task."""
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = None
            for rb in batches:
                if rb.num_rows:
                    part = f(rb.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, d), rb.column(0).to_numpy(zero_copy_only=False))
                    total = part if total is None else total + part
            if total is not None:
                yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["v"])
        total = None
        for r in stored.mapInArrow(run, "v binary").collect():
            part = np.frombuffer(bytes(r["v"]))
            total = part if total is None else total + part
        return total

    first = summed(lambda x, y: np.concatenate([[(y == 1).sum(), (y == 0).sum()], x.sum(0)]))
    if first is None:
        return fit(np.zeros((0, d)), np.zeros(0), spec)
    good, bad = int(first[0]), int(first[1])
    mean = first[2:] / (good + bad)
    scale = np.maximum(np.sqrt(summed(lambda x, y: ((x - mean) ** 2).sum(0)) / (good + bad)), 1e-6)
    if not good or not bad:
        return _constant(mean, scale, good)
    weight = _learn(lambda w, low, high: summed(lambda x, y: pair_sums(_spread(x, mean, scale), y, w, low, high)), spec)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in batches:
            s = _spread(rb.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, d), mean, scale) @ weight
            yield pa.RecordBatch.from_arrays([rb.column(0), pa.array(s, pa.float64())], ["y", "s"])

    scores = staged(stored.mapInArrow(scored, "y int, s double"), "scores")
    cut = float(np.mean([_at_place(scores, k) for k in _ranks(good, bad)]))
    low, high = scores.agg(F.min("s"), F.max("s")).first()
    by = F.floor((F.col("s") - low) / max(high - low, 1e-300) * 4096)
    bins = scores.groupBy("y", by.alias("k")).agg(F.count(F.lit(1)).alias("n"), F.avg("s").alias("s")).orderBy("y", "k").collect()  # 8194 rows at most
    s, sign, times = (np.array(v, np.float64) for v in zip(*[(r["s"], 1.0 if r["y"] == 1 else -1.0, r["n"]) for r in bins], strict=True))
    return RankModel(mean, scale, weight, cut, _slope(s, sign, times, cut))


def _at_place(scores: DataFrame, k: int, most: int = 20_000) -> float:
    """The score at place ``k`` (from 0) of all, exactly: bins around it are narrowed until few values are left."""
    while True:
        low, high, n = scores.agg(F.min("s"), F.max("s"), F.count(F.lit(1))).first()
        if low == high:
            return low
        if n <= most:
            return sorted(r["s"] for r in scores.collect())[k]
        by = F.floor((F.col("s") - low) / (high - low) * 1024)
        for r in scores.groupBy(by.alias("k")).agg(F.count(F.lit(1)).alias("n"), F.min("s").alias("a"), F.max("s").alias("b")).orderBy("k").collect():
            if k < r["n"]:
                scores = scores.where(F.col("s").between(r["a"], r["b"]))
                break
            k -= r["n"]


def score(docs: DataFrame, model: RankModel, text: str = "text", out: str = "score") -> DataFrame:
    """``docs`` with column ``out``; null and wordless texts have the score of all-zero measures.

    A column of that name is replaced; equal texts score alike, and an empty table stays empty.
    """

    @F.pandas_udf("double")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            x = np.array([features(t if isinstance(t, str) else None) for t in texts]).reshape(-1, len(FEATURES))
            yield pd.Series(model.score(x), dtype="float64")

    return docs.withColumn(out, run(F.col(text)))


def score_measured(measures: DataFrame, model: RankModel, out: str = "score") -> DataFrame:
    """What ``score`` says, from stored measures ``x``; that column goes."""

    @F.pandas_udf("double")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for rows in batches:
            x = np.array(rows.tolist(), np.float64).reshape(-1, len(FEATURES))
            yield pd.Series(model.score(x), dtype="float64")

    return measures.withColumn(out, run(F.col("x"))).drop("x")


def op10_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    measures = measured(docs)  # once, for learning and for scores
    out = score_measured(measures, train_measured(measures, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return out.select("doc_id", (fold_of(F.col("doc_id"), FOLDS) == TEST_FOLD).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
