"""Language identification with bit-sliced Bloom filters over character n-grams.

All languages share one table: row r holds one bit for each language, so the AND of the few rows of an
n-gram is the mask of every language whose filter contains it.  A text's mask bits are summed up per
language, the sums are corrected for the false positives that each filter's fill predicts, and the
largest corrected sum decides.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import small_batches

UNKNOWN = "und"
FOLDS, TEST_FOLD = 4, 2


@dataclass(frozen=True)
class LangSpec:
    gram: int = 4
    per_language: int = 4000
    """Training documents of a language (a bounded sample by hash, whole texts)."""
    least: int = 2
    """Times an n-gram must occur in a language's sample."""
    rival: float = 0.25
    """Its relative frequency against that of the language where it is most frequent."""
    grams_per_language: int = 100_000
    """N-grams of a language at most, its most frequent first: what bounds the table and the driver."""
    hashes: int = 3
    rows_per_gram: int = 16
    step: int = 1 << 20


_LETTER: np.ndarray | None = None


def _letters() -> np.ndarray:
    global _LETTER
    if _LETTER is None:
        _LETTER = np.fromiter((chr(i).isalpha() for i in range(0x110000)), bool, 0x110000)
    return _LETTER


def gram_hashes(text: str, n: int, step: int) -> Iterator[np.ndarray]:
    """Hashes of the n-grams of letters and single blanks, in pieces of about ``step`` characters."""
    for at in range(0, len(text), step):
        code = np.frombuffer(text[max(0, at - n) : at + step].lower().encode("utf-32-le", "surrogatepass"), np.uint32)
        code = np.where(_letters()[code], code, np.uint32(32))
        blank = code == 32
        code = code[~(blank & np.concatenate([[False], blank[:-1]]))] if len(code) else code
        code = np.concatenate([[32] * (2 if not at else 0), code, [32] * (2 if at + step >= len(text) else 0)]).astype(np.uint64)
        if len(code) < n:
            continue
        with np.errstate(over="ignore"):
            h = code[: len(code) - n + 1].copy()
            for k in range(1, n):
                h *= np.uint64(0x9E3779B97F4A7C15)
                h += code[k : len(code) - n + 1 + k]
            h ^= h >> np.uint64(32)
            h *= np.uint64(0xBF58476D1CE4E5B9)
            h ^= h >> np.uint64(29)
        yield h


@dataclass(frozen=True)
class Filters:
    languages: tuple[str, ...]
    table: np.ndarray
    """(rows, words): bit l % 64 of word l // 64 is language l."""
    false: np.ndarray
    """Share of foreign n-grams that a language's filter takes for its own."""
    prior: np.ndarray
    spec: LangSpec

    def masks(self, h: np.ndarray) -> np.ndarray:
        out = None
        for k in range(self.spec.hashes):
            got = self.table[_row(h, k, len(self.table))]
            out = got if out is None else out & got
        return out

    def sums(self, text: str) -> tuple[np.ndarray, int]:
        hits, n = np.zeros(len(self.languages)), 0
        for h in gram_hashes(text, self.spec.gram, self.spec.step):
            masks = self.masks(h)
            n += len(h)
            if len(self.languages) <= 12:
                seen = np.bincount(masks[:, 0].astype(np.int64), minlength=1 << len(self.languages))
                for i in range(len(hits)):
                    hits[i] += seen[(np.arange(len(seen)) >> i & 1).astype(bool)].sum()
            else:
                for i in range(len(hits)):
                    hits[i] += int((masks[:, i // 64] >> np.uint64(i % 64) & np.uint64(1)).sum())
        return hits, n

    def predict(self, text: str | None) -> tuple[str, float]:
        """Ties go to the language with more training documents, then to the lesser name."""
        if not self.languages or not text or not any(map(str.isalpha, text)):
            return UNKNOWN, 0.0
        hits, n = self.sums(text)
        own = np.maximum(0.0, hits - n * self.false) / (1.0 - self.false)
        total = own.sum()
        if total <= 0:
            best = int(np.argmax(self.prior))
            return self.languages[best], float(self.prior[best])
        best = min(range(len(own)), key=lambda i: (-own[i], -self.prior[i], self.languages[i]))
        return self.languages[best], float(own[best] / total)


def _row(h: np.ndarray, k: int, rows: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = h * np.uint64((0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3)[k])
    return (x >> np.uint64(64 - rows.bit_length() + 1)).astype(np.int64)


def fold_of(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's text modulo ``folds``; a null id is in fold 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % folds, F.lit(0))


def train(docs: DataFrame, lang: str = "lang", doc_id: str = "doc_id", text: str = "text", spec: LangSpec = LangSpec()) -> Filters:
    """Filters from rows with text and language; which of them are used depends on their ids' hashes alone."""
    rows = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull())
    counts = {r[lang]: r["n"] for r in rows.groupBy(lang).agg(F.count(F.lit(1)).alias("n")).collect()}
    names = tuple(sorted(counts))
    if not names:
        return Filters((), np.zeros((1, 1), np.uint64), np.zeros(0), np.zeros(0), spec)
    number = {x: i for i, x in enumerate(names)}
    share = F.create_map(*[F.lit(v) for x in names for v in (x, min(1.0, spec.per_language / counts[x]))])
    chosen = rows.where((F.xxhash64(doc_id) / 2.0**64 + 0.5) <= share[F.col(lang)]).select(F.col(lang).alias("lang"), F.col(text).alias("text"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in batches:
            by: dict[int, list[np.ndarray]] = {}
            for x, t in zip(rb.column(0).to_pylist(), rb.column(1).to_pylist(), strict=True):
                by.setdefault(number[x], []).extend(gram_hashes(t, spec.gram, spec.step))
            for i, hs in by.items():
                h, n = np.unique(np.concatenate([np.empty(0, np.uint64), *hs]), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(h), i, np.int32)), pa.array(h.view(np.int64)), pa.array(n)], ["l", "h", "n"])

    grams = chosen.mapInArrow(count, "l int, h long, n long").groupBy("l", "h").agg(F.sum("n").alias("n"))
    totals = {r["l"]: r["t"] for r in grams.groupBy("l").agg(F.sum("n").alias("t")).collect()}
    size = F.create_map(*[F.lit(v) for l, t in totals.items() for v in (l, float(t))]) if totals else None
    kept = []
    if totals:
        rated = grams.withColumn("f", F.col("n") / size[F.col("l")])
        top = rated.groupBy("h").agg(F.max("f").alias("top"), F.collect_list(F.struct("l", "f", "n")).alias("of"))  # one entry a language
        own = top.select("h", "top", F.filter("of", lambda x: (x["n"] >= spec.least) & (x["f"] >= spec.rival * F.col("top"))).alias("of")).where(F.size("of") > 0)
        flat = own.select("h", F.explode("of").alias("x")).select("h", "x.l", "x.f")
        best = F.row_number().over(Window.partitionBy("l").orderBy(F.desc("f"), "h"))  # n-grams of a bounded sample
        flat = flat.withColumn("place", best).where(F.col("place") <= spec.grams_per_language)
        kept = flat.groupBy("h").agg(F.array_sort(F.collect_list("l")).alias("ls")).collect()
    per = np.zeros(len(names), np.int64)
    for r in kept:
        per[r["ls"]] += 1
    rows_ = 1 << int(max(1024, spec.rows_per_gram * int(per.max(initial=1))) - 1).bit_length()
    table = np.zeros((rows_, -(-len(names) // 64)), np.uint64)
    h = np.array([r["h"] for r in kept], np.int64).view(np.uint64)
    bits = np.zeros((len(kept), table.shape[1]), np.uint64)
    for i, r in enumerate(kept):
        for x in r["ls"]:
            bits[i, x // 64] |= np.uint64(1 << (x % 64))
    for k in range(spec.hashes):
        np.bitwise_or.at(table, _row(h, k, rows_), bits)
    fill = np.array([(table[:, i // 64] >> np.uint64(i % 64) & np.uint64(1)).mean() for i in range(len(names))])
    prior = np.array([counts[x] for x in names], np.float64)
    return Filters(names, table, np.minimum(fill**spec.hashes, 0.99), prior / prior.sum(), spec)


def predict(docs: DataFrame, filters: Filters, text: str = "text") -> DataFrame:
    """``docs`` with ``lang_pred`` and ``score``; columns of those names are replaced.

    Texts that are null or have no letter are ``und`` with score 0.  Whole texts are read in pieces.
    Equal rows are told alike; an empty table gives an empty result.  The size of the
    table is bounded by ``grams_per_language`` and the number of languages; it is broadcast to the workers.
    """
    small_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(filters)

    @F.pandas_udf("lang_pred string, score double")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for texts in batches:
            yield pd.DataFrame([held.value.predict(t if isinstance(t, str) else None) for t in texts], columns=["lang_pred", "score"])

    got = docs.withColumn("__p", run(F.col(text)))
    keep = [F.col(f"`{c}`") for c in docs.columns if c not in ("lang_pred", "score")]
    return got.select(*keep, F.col("__p.lang_pred").alias("lang_pred"), F.col("__p.score").alias("score"))


def op8_langid(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    filters = train(docs.where(fold_of(F.col("doc_id"), FOLDS) != TEST_FOLD))
    out = predict(docs.select("doc_id", "text"), filters)
    return out.select("doc_id", (fold_of(F.col("doc_id"), FOLDS) == TEST_FOLD).alias("held_out"), "lang_pred", "score")
