"""Toxicity by the nearest labelled examples under exact TF-IDF cosine over whole texts.

Every word of an example is a term; terms that point to toxic text weigh more, and so do the word
openings that do.  Rare terms are summed from the posting lists of an inverted index, the commonest by
one matrix product for many queries.  Block maxima then bound the k-th nearest from below, and only
blocks that reach this bound are read: the result is exact.  (Bounds taken before scoring, from the
maxima of each term, were measured and leave out too few blocks of whole vectors to pay.)  The
neighbours vote with the square of their cosine, drawn towards the share of toxic examples, and are
returned as evidence.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass
from itertools import batched

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import small_batches
from .labelled import labelled_sample
from .langid import fold_of

FOLDS, TEST_FOLD = 4, 2
THRESHOLD = 0.3
OPENINGS = 4, 8  # bytes, the least and the greatest
QUERIES = 64
HELD_TERMS = 1 << 20  # terms that a counting task holds before it sums them up
PIECE = 1 << 20  # bytes that are cut into words at a time
_SPACED = bytes(b if 97 <= b <= 122 or b >= 128 else 32 for b in range(256))


@dataclass(frozen=True)
class NeighbourSpec:
    neighbours: int = 15
    examples: int = 20_000
    """Labelled documents in the index (a bounded sample by hash, whole texts; the rarer label goes first)."""
    terms: int = 4096
    """Terms that may be weighted up; all other words keep their plain weight."""
    least: int = 3
    """Examples a term must occur in to be weighted up."""
    chi2: float = 15.0
    lift: float = 2.0
    boost: float = 0.25
    """Such a term weighs (its chi-squared / chi2) to this power times as much; chosen on training folds only."""
    block: int = 128
    shrink: float = 0.5


def _mixed(x: np.ndarray) -> np.ndarray:
    """Finaliser of 64-bit hashes (shifts and odd multipliers)."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> np.uint64(30))
        x = x * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(27)
        x *= np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


_PLACES = [np.empty(0, np.uint64)]


def _places(n: int) -> np.ndarray:
    """A 64-bit multiplier for each of the first ``n`` places of a word."""
    if len(_PLACES[0]) < n:
        with np.errstate(over="ignore"):
            _PLACES[0] = _mixed(np.arange(1, 2 * n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    return _PLACES[0]


class Words:
    """The words of some texts as 64-bit hashes, with the number of the text each stands in.

    A word's hash is the sum of its bytes times the multipliers of their places, so running sums give
    the hash of every opening too.
    """

    def __init__(self, raw: bytes, ends_of_texts: np.ndarray) -> None:
        b = np.frombuffer(raw, np.uint8)
        turns = np.flatnonzero(np.diff(b != 32, prepend=False))
        self.starts, ends = turns[0::2], turns[1::2]
        self.lengths = ends - self.starts
        self.text = np.searchsorted(ends_of_texts, self.starts, "right")
        begin = np.zeros(len(b), np.int64)
        begin[self.starts] = self.starts
        place = np.arange(len(b)) - np.maximum.accumulate(begin)
        place[b == 32] = 0
        gain = np.where(b == 32, 0, b).astype(np.uint64)
        with np.errstate(over="ignore"):
            gain *= _places(int(self.lengths.max(initial=1)))[place]
            self.sums = np.cumsum(gain, dtype=np.uint64)
            self.before = self.sums[self.starts] - gain[self.starts]
            self.hashes = _mixed(self.sums[ends - 1] - self.before).view(np.int64)

    def openings(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(word numbers, hashes) of the first ``n`` bytes of the longer words."""
        long_ = np.flatnonzero(self.lengths > n)
        with np.errstate(over="ignore"):
            return long_, _mixed(self.sums[self.starts[long_] + n - 1] - self.before[long_] + np.uint64(n) * np.uint64(0xC2B2AE3D27D4EB4F)).view(np.int64)


def words_of(texts: list[str]) -> Iterator[Words]:
    """Words of ``texts`` in pieces of about ``PIECE`` bytes; a text may go on in the next piece."""
    raws = [t.lower().encode("utf-8", "surrogatepass").translate(_SPACED) for t in texts]
    ends = np.cumsum([len(r) + 1 for r in raws])
    whole = b" ".join([*raws, b""])
    at = 0
    while at < len(whole):
        to = len(whole) if len(whole) - at <= PIECE else whole.rfind(b" ", at, at + PIECE) + 1 or whole.index(b" ", at + PIECE) + 1
        yield Words(whole[at:to], ends - at)
        at = to


class Vocabulary:
    """Terms by their 64-bit hashes (sorted), with weights; ``openings`` are those that are weighted up."""

    def __init__(self, hashes: np.ndarray, weight: np.ndarray, openings: np.ndarray) -> None:
        self.hashes, self.weight, self.openings = hashes, weight.astype(np.float32), np.sort(openings)
        self.maybe = np.zeros(1 << 16, bool)  # a first look that most openings do not pass
        self.maybe[self.openings & 0xFFFF] = True

    def counts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, term, times), by text and term, of all known terms."""
        keys: list[np.ndarray] = [np.empty(0, np.int64)]
        size = max(1, len(self.hashes))

        def known(text: np.ndarray, found: np.ndarray) -> None:
            at = np.minimum(np.searchsorted(self.hashes, found), size - 1)
            hit = self.hashes[at] == found
            keys.append(text[hit] * size + at[hit])

        for w in words_of(texts) if len(self.hashes) else ():
            known(w.text, w.hashes)
            for n in range(OPENINGS[0], OPENINGS[1] + 1) if len(self.openings) else ():
                who, found = w.openings(n)
                look = np.flatnonzero(self.maybe[found & 0xFFFF])
                look = look[np.isin(found[look], self.openings)]
                known(w.text[who[look]], found[look])
        key, n = np.unique(np.concatenate(keys), return_counts=True)
        return key // size, (key % size).astype(np.int32), n

    def vectors(self, texts: list[str]) -> list[tuple[np.ndarray, np.ndarray, int]]:
        """Term numbers, unit TF-IDF weights and the commonest term of each text (none: -1)."""
        text, at, n = self.counts(texts)
        weight = (1.0 + np.log(n)) * self.weight[at]
        norm = np.sqrt(np.bincount(text, weight * weight, len(texts)))
        weight /= norm[text]
        cut = np.searchsorted(text, np.arange(len(texts) + 1)).tolist()
        return [(at[i:j], weight[i:j], int(at[i + np.argmax(n[i:j])]) if i < j else -1) for i, j in zip(cut, cut[1:], strict=False)]


class BlockMaxIndex:
    """Posting lists of rare terms, and a table of the weights of common ones."""

    COMMON, SHARE = 512, 40  # at most so many terms, each in more than 1 of 40 examples, are common

    def __init__(self, term: np.ndarray, weight: np.ndarray, lengths: np.ndarray, terms: int, block: int) -> None:
        """Examples 0, 1, ... with ``lengths`` entries of ``term`` and ``weight`` each."""
        n = len(lengths)
        self.n, self.block, self.blocks = n, block, -(-n // block)
        size = np.bincount(term, minlength=terms)
        often = np.argsort(-size, kind="stable")[: self.COMMON]
        often = often[size[often] * self.SHARE > n]
        self.place = np.full(terms, -1, np.int16)
        self.place[often] = np.arange(len(often))
        self.many = len(often)
        doc = np.repeat(np.arange(n, dtype=np.min_scalar_type(max(n, 1))), lengths)
        common = self.place[term] >= 0
        self.common_place, self.common_doc, self.common_weight = self.place[term[common]], doc[common], weight[common]
        self.table: np.ndarray | None = None
        rare = np.flatnonzero(~common)
        rare = rare[np.argsort(term[rare], kind="stable")]
        self.doc, self.weight = doc[rare], weight[rare]
        size[often] = 0
        self.starts = np.concatenate([[0], np.cumsum(size)])

    def common_part(self, queries: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        """What the common terms add to the cosine, by query and example."""
        if self.table is None:  # made where it is used, so it does not travel; it takes the place of the entries
            self.table = np.zeros((self.many, self.blocks * self.block), np.float32)
            self.table[self.common_place, self.common_doc] = self.common_weight
            self.common_place = self.common_doc = self.common_weight = None
        q = np.zeros((len(queries), self.many), np.float32)
        for i, (at, weight) in enumerate(queries):
            place = self.place[at]
            q[i, place[place >= 0]] = weight[place >= 0]
        return q @ self.table

    def nearest(self, at: np.ndarray, weight: np.ndarray, k: int, common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Numbers and cosines of the k nearest examples, nearest first, equal ones by number."""
        common = self.common_part([(at, weight)])[0] if common is None else common
        rare = self.place[at] < 0
        lo = self.starts[at[rare]]
        n = self.starts[at[rare] + 1] - lo
        posting = np.repeat((lo - np.cumsum(n) + n).astype(np.int32), n)
        posting += np.arange(len(posting), dtype=np.int32)
        gain = np.repeat(weight[rare].astype(np.float32), n)
        gain *= self.weight[posting]
        score = np.bincount(self.doc[posting].astype(np.int64), gain.astype(np.float64), self.blocks * self.block) + common
        best = score.reshape(self.blocks, self.block).max(1)
        # k blocks reach the k-th greatest block maximum, so no example below it is among the k nearest
        worst = np.partition(best, -k)[-k] if self.blocks >= k else 0.0
        live = np.flatnonzero((best > 0) & (best >= worst))
        ids = (live[:, None] * self.block + np.arange(self.block)).ravel()
        ids = ids[(score[ids] > 0) & (score[ids] >= worst)]
        ids = ids[np.lexsort((ids, -score[ids]))[:k]]
        return ids, score[ids]


@dataclass
class NeighbourModel:
    vocabulary: Vocabulary
    index: BlockMaxIndex
    y: np.ndarray
    ids: np.ndarray
    times: np.ndarray
    base: float
    spec: NeighbourSpec

    def score(self, text: str | None) -> tuple[float, np.ndarray, np.ndarray]:
        return next(self.scores([text]))

    def scores(self, texts: Iterable[str | None]) -> Iterator[tuple[float, np.ndarray, np.ndarray]]:
        """Score, and numbers and cosines of the neighbours, of each text."""
        for some in batched(texts, QUERIES):
            made = [(at, weight) for at, weight, _ in self.vocabulary.vectors([t or "" for t in some])]
            common = self.index.common_part(made)
            for (at, weight), part in zip(made, common, strict=True):
                if not len(at) or not self.index.n:
                    yield self.base, np.empty(0, np.int64), np.empty(0)
                    continue
                near, sims = self.index.nearest(at, weight, self.spec.neighbours, part)
                vote = np.minimum(sims, 1.0) ** 2 * self.times[near]
                value = (float((vote * self.y[near]).sum()) + self.spec.shrink * self.base) / (float(vote.sum()) + self.spec.shrink)
                yield min(1.0, max(0.0, value)), near, sims


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", spec: NeighbourSpec = NeighbourSpec()) -> NeighbourModel:
    """Index of labelled examples over all their words; terms that point to label 1 weigh more (chi-squared and lift).

    Null ids and labels other than 0 and 1 are left out; where an id has several labels the greatest
    holds; null and wordless texts are examples without terms, which shape the base score alone.
    Without labels every score is the base score.
    """
    small_batches(docs.sparkSession)
    sample = labelled_sample(docs, labels, label, FOLDS, TEST_FOLD, spec.examples, rare_whole=True)
    size = {r["y"]: (r["n"], r["all"]) for r in sample.groupBy("y").agg(F.count(F.lit(1)).alias("n"), F.sum("times").alias("all")).collect()}
    (n1, all1), (n0, all0) = size.get(1, (0, 0.0)), size.get(0, (0, 0.0))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def summed() -> pa.RecordBatch:
            terms = np.concatenate(held) if held else np.empty(0, _TERM)
            held.clear()
            found, first, at = np.unique(terms["h"], return_index=True, return_inverse=True)
            toxic = np.bincount(at, terms["y"], len(found)).astype(np.int64)
            columns = found, terms["o"][first], toxic, np.bincount(at, minlength=len(found)) - toxic
            return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["h", "o", "d1", "d0"])

        for rb in batches:
            for i in range(0, rb.num_rows, QUERIES):
                held.append(_document_terms(rb.column(0).slice(i, QUERIES).to_pylist(), rb.column(1).slice(i, QUERIES).to_numpy()))
                if sum(map(len, held)) >= HELD_TERMS:
                    yield summed()
        yield summed()

    counts = sample.select("text", "y").mapInArrow(count, "h long, o byte, d1 long, d0 long").groupBy("h").agg(F.max("o").alias("o"), F.sum("d1").alias("d1"), F.sum("d0").alias("d0"))
    a, b = F.col("d1").cast("double"), F.col("d0").cast("double")
    n = float(n1 + n0)
    chi2 = n * F.pow(a * (n0 - b) - b * (n1 - a), F.lit(2)) / ((a + b) * (n - a - b) * n1 * n0 + 1e-9)
    ratio = ((a + 0.5) / (n1 + 1.0)) / ((b + 0.5) / (n0 + 1.0))
    told = counts.withColumns({"chi2": chi2, "up": (a + b >= spec.least) & (chi2 >= spec.chi2) & (ratio >= spec.lift) if n1 and n0 else F.lit(False)})
    told = told.where(F.col("up") | (F.col("o") == 0)).select("h", (F.col("d1") + F.col("d0")).cast("int").alias("n"), F.when(F.col("up"), F.col("chi2")).alias("chi2"), "o")
    vocabulary = _vocabulary(told.toArrow(), n, spec)  # words of at most about spec.examples texts
    spread = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in batches:
            made = []
            for i in range(0, rb.num_rows, QUERIES):
                for at, w, top in spread.value.vectors(rb.column(1).slice(i, QUERIES).to_pylist()):
                    made.append((top, at.tobytes(), w.astype(np.float32).tobytes()))
            yield pa.RecordBatch.from_arrays(
                [rb.column(0), rb.column(2), rb.column(3), pa.array([m[0] for m in made], pa.int32()), pa.array([m[1] for m in made], pa.binary()), pa.array([m[2] for m in made], pa.binary())], ["id", "y", "times", "top", "at", "w"]
            )

    found = sample.select(F.col("doc_id").cast("long").alias("doc_id"), "text", "y", "times").mapInArrow(vectors, "id long, y int, times double, top int, at binary, w binary").toArrow()
    spread.destroy()
    y, times, top, ids = (found[c].to_numpy() for c in ("y", "times", "top", "id"))
    order = np.lexsort((ids, top))  # texts with the same commonest word, mostly of one language, in one block
    bare, order = order[top[order] < 0], order[top[order] >= 0]
    found = found.select(["at", "w"]).take(order).combine_chunks()
    at, w = (np.frombuffer(c.buffers()[2], kind) if len(c) else np.empty(0, kind) for c, kind in ((found["at"].combine_chunks(), np.int32), (found["w"].combine_chunks(), np.float32)))
    lengths = pc.binary_length(found["at"]).to_numpy() // 4
    index = BlockMaxIndex(at, w, lengths, max(1, len(vocabulary.hashes)), spec.block)
    del found, at, w
    share = all1 / (all1 + all0) if n else 0.0
    base = (float((times[bare] * y[bare]).sum()) + share) / (float(times[bare].sum()) + 1.0)
    return NeighbourModel(vocabulary, index, y[order].astype(np.float64), ids[order], times[order], base, spec)


_TERM = np.dtype([("h", np.int64), ("o", np.int8), ("y", np.int8)])


def _document_terms(texts: list[str], y: np.ndarray) -> np.ndarray:
    """Every different term of each text: hash, bytes of the opening (0: a whole word), label."""
    parts = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64))]
    for w in words_of(texts):
        parts.append((w.text, np.zeros(len(w.text), np.int64), w.hashes))
        for n in range(OPENINGS[0], OPENINGS[1] + 1):
            who, found = w.openings(n)
            parts.append((w.text[who], np.full(len(who), n), found))
    text, n, h = (np.concatenate(c) for c in zip(*parts, strict=True))
    order = np.lexsort((h, text))
    text, n, h = text[order], n[order], h[order]
    new = np.flatnonzero((np.diff(text, prepend=-1) != 0) | (np.diff(h, prepend=0) != 0))
    out = np.empty(len(new), _TERM)
    out["h"], out["o"], out["y"] = h[new], n[new], y[text[new]]
    return out


def _vocabulary(told: pa.Table, n: float, spec: NeighbourSpec) -> Vocabulary:
    """All words, and the openings among the ``spec.terms`` strongest terms; those weigh more, by their chi-squared."""
    h, df, opening = told["h"].to_numpy(), told["n"].to_numpy(), told["o"].to_numpy() > 0
    chi2 = told["chi2"].to_numpy()  # NaN: not weighted up
    up = np.flatnonzero(~np.isnan(chi2))
    chosen = up[np.lexsort((h[up], -chi2[up]))[: spec.terms]]
    weight = np.log((1.0 + n) / (1.0 + df)) + 1.0
    weight[chosen] *= (chi2[chosen] / spec.chi2) ** spec.boost
    kept = ~opening
    kept[chosen] = True
    keep = np.flatnonzero(kept)
    keep = keep[np.argsort(h[keep], kind="stable")]
    return Vocabulary(h[keep], weight[keep], h[chosen][opening[chosen]])


def score(docs: DataFrame, model: NeighbourModel, text: str = "text", out: str = "score", evidence: str | None = None) -> DataFrame:
    """``docs`` with column ``out`` (0 to 1) and, if named, ``evidence``: (id, cosine) of the neighbours.

    Null and wordless texts, and texts without any word of an example, have the model's base score.  The model has a
    fixed size by its parameters.  Columns of the given names are replaced.
    """
    small_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)

    if evidence is None:

        @F.arrow_udf("double")
        def plain(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
            for texts in batches:
                yield pa.array((v for v, *_ in held.value.scores(t.as_py() for t in texts)), pa.float64())

        return docs.withColumn(out, plain(F.col(text)))

    @F.arrow_udf("s double, e array<struct<id:long,cosine:double>>")
    def full(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            got = list(held.value.scores(t.as_py() for t in texts))
            ends = np.cumsum([0, *(len(near) for _, near, _ in got)])
            ids = held.value.ids[np.concatenate([np.empty(0, np.int64), *(near for _, near, _ in got)])]
            sims = np.concatenate([np.empty(0), *(sims for *_, sims in got)])
            said = pa.StructArray.from_arrays([pa.array(ids, pa.int64()), pa.array(sims)], ["id", "cosine"])
            yield pa.StructArray.from_arrays([pa.array([g[0] for g in got], pa.float64()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), said)], ["s", "e"])

    return docs.withColumn("__v", full(F.col(text))).withColumns({out: F.col("__v.s"), evidence: F.col("__v.e")}).drop("__v")


def reject(docs: DataFrame, model: NeighbourModel, threshold: float = THRESHOLD, text: str = "text") -> DataFrame:
    """The rows of ``docs`` whose score stays below ``threshold``."""
    return score(docs, model, text, "__toxic").where(F.col("__toxic") < threshold).drop("__toxic")


def op9_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = score(docs, model, evidence="evidence")
    return out.select("doc_id", (fold_of(F.col("doc_id"), FOLDS) == TEST_FOLD).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "evidence")
