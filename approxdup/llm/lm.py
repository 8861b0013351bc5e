"""Deleted-interpolation language model over word n-grams.

P_k(w | h) = l * c(h w) / c(h) + (1 - l) * P_{k-1}(w | h'), with l chosen by the frequency bucket of the
context h, down to the uniform 1 / (V + 1), whose extra place is for words never seen.  Counts cover
every training document.  The l are learned by expectation-maximisation on a held-out fold of the
training documents whose own counts are deleted meanwhile; the scores then use all training counts.

Counting moves whole sorted key lists instead of rows.  A task turns a run of documents into one
*batch*: the different n-grams of the batch, hashed to 64 bits and sorted, cut by key range and
compressed.  A range is summed up in one place, which answers each batch with the totals in the order
the batch asked.  Batches are rebuilt from the same input when the answers are used, and every answer
is checked against the keys it belongs to.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import partitions_for, staged

FOLDS, TEST_FOLD, DEV_FOLD = 7, 2, 3
BINS_PER_OCTAVE, OCTAVES = 8, 48
BUCKETS = 41


@dataclass(frozen=True)
class LmSpec:
    order: int = 2
    batch_tokens: int = 1_500_000
    """Tokens of a batch; up to four times as many where key ranges are so many that a range's share of a batch is small."""
    range_keys: int = 2_000_000
    em_rounds: int = 50


# ---- packing ---------------------------------------------------------------------------------


def _pack(a: np.ndarray) -> bytes:
    """Bytes of equal rank side by side, then zstd."""
    flat = np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T if len(a) else np.empty((0, 0), np.uint8)
    return zstandard.compress(np.ascontiguousarray(flat).tobytes(), 1)


def _unpack(b: bytes, kind: type, n: int) -> np.ndarray:
    width = np.dtype(kind).itemsize
    raw = np.frombuffer(zstandard.decompress(b, max_output_size=max(1, n * width)), np.uint8)
    return np.ascontiguousarray(raw.reshape(width, n).T).view(kind).reshape(n) if n else np.empty(0, kind)


def _mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """64-bit hash of an ordered pair (a finaliser of shifts and odd multipliers)."""
    with np.errstate(over="ignore"):
        x = a * np.uint64(0x9E3779B97F4A7C15) + b
        x ^= x >> np.uint64(30)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(27)
        x *= np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


END = np.uint64(0xE17A1465C0F5A1D3)  # the hash of the end token, which also stands before a text


# ---- batches ---------------------------------------------------------------------------------


class Batch:
    """Word hashes and the token sequence of a run of documents; token 0 is the end."""

    def __init__(self, number: int) -> None:
        self.number, self.ids, self.seq, self.docs = number, {}, [], []

    def add(self, doc_id: int | None, remainder: int, text: str | None) -> None:
        words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
        ids = self.ids
        self.seq += [ids.setdefault(w, len(ids) + 1) for w in words]
        self.seq.append(0)
        self.docs.append((doc_id, remainder, len(words) + 1))

    def arrays(self) -> dict[str, np.ndarray]:
        hashes = np.fromiter((xxhash.xxh64_intdigest(w) for w in self.ids), np.uint64, len(self.ids))
        return {
            "hashes": np.concatenate([np.array([END]), hashes]),
            "seq": np.array(self.seq, np.int32),
            "lengths": np.array([n for _, _, n in self.docs], np.int64),
            "remainders": np.array([r for _, r, _ in self.docs], np.int8),
        }


def _batches(rows: Iterator[pa.RecordBatch], spec: LmSpec, only_dev: bool) -> Iterator[Batch]:
    """Batches of this task; documents of the held-out fold have batches of their own (odd numbers)."""
    part = TaskContext.get().partitionId()
    made, open_ = [0, 0], [None, None]
    for rb in rows:
        ids, rests, texts = (rb.column(i) for i in range(3))
        for doc_id, rest, text in zip(ids.to_pylist(), rests.to_pylist(), texts, strict=True):
            dev = int(rest == DEV_FOLD)
            if only_dev and not dev:
                continue
            if open_[dev] is None:
                open_[dev] = Batch((part << 32) + 2 * made[dev] + dev)
                made[dev] += 1
            open_[dev].add(doc_id, rest, text.as_py())
            if len(open_[dev].seq) >= spec.batch_tokens:
                yield open_[dev]
                open_[dev] = None
    yield from (b for b in open_ if b is not None)


def grams(a: dict[str, np.ndarray], order: int) -> list[np.ndarray]:
    """Hashes of the 1..order-grams ending at each token; a text starts after end tokens."""
    seq, hashes = a["seq"], a["hashes"]
    words = hashes[seq]
    start = np.concatenate([[True], seq[:-1] == 0])
    out = [_mix(np.full(1, 1, np.uint64), words)]
    context = words
    for _ in range(order - 1):
        # what stood before, one token further back each time
        before = np.concatenate([[END], context[:-1]])
        before = np.where(start, END, before)
        context = _mix(before, words)
        out.append(context)
    return out


def _weights(a: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    rest = np.repeat(a["remainders"], a["lengths"])
    return (rest != TEST_FOLD) & (rest != DEV_FOLD), rest == DEV_FOLD


# ---- counting --------------------------------------------------------------------------------

ASK = "p int, o int, m long, n int, tag long, keys binary, kept binary, held binary"
ANSWER = "m long, o int, p int, n int, tag long, kept binary, held binary, different long, kept_sum long, held_sum long, bins binary"


def _edges(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Where sorted keys cross from one of ``ranges`` equal ranges into the next."""
    cuts = np.array([(i << 64) // ranges for i in range(1, ranges)], np.uint64)
    return np.concatenate([[0], np.searchsorted(keys, cuts, "left"), [len(keys)]])


def _tag(keys: np.ndarray) -> int:
    return int(np.bitwise_xor.reduce(keys)).__xor__(len(keys)) & ((1 << 62) - 1) if len(keys) else 0


def _ask(spec: LmSpec, ranges: int):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in _batches(rows, spec, only_dev=False):
            a = batch.arrays()
            kept, held = _weights(a)
            for o, g in enumerate(grams(a, spec.order), 1):
                keys, at = np.unique(g, return_inverse=True)
                sums = [np.bincount(at, w, len(keys)).astype(np.uint32) for w in (kept, held)]
                edges = _edges(keys, ranges)
                out = []
                for p in np.flatnonzero(np.diff(edges)).tolist():
                    i, j = edges[p], edges[p + 1]
                    k = keys[i:j]
                    out.append((p, o, batch.number, int(j - i), _tag(k), _pack(np.diff(k, prepend=np.uint64(0))), _pack(sums[0][i:j]), _pack(sums[1][i:j])))
                for i in range(0, len(out), 256):
                    yield pa.RecordBatch.from_pylist(
                        [dict(zip(("p", "o", "m", "n", "tag", "keys", "kept", "held"), r, strict=True)) for r in out[i : i + 256]], schema=_ASK
                    )

    return run


_ASK = pa.schema([("p", pa.int32()), ("o", pa.int32()), ("m", pa.int64()), ("n", pa.int32()), ("tag", pa.int64()), ("keys", pa.binary()), ("kept", pa.binary()), ("held", pa.binary())])
_ANSWER = pa.schema(
    [("m", pa.int64()), ("o", pa.int32()), ("p", pa.int32()), ("n", pa.int32()), ("tag", pa.int64()), ("kept", pa.binary()), ("held", pa.binary()),
     ("different", pa.int64()), ("kept_sum", pa.int64()), ("held_sum", pa.int64()), ("bins", pa.binary())]
)


def _answer(t: pa.Table) -> pa.Table:
    """Totals of one key range, in the order in which each batch asked; one more row holds sums."""
    t = t.combine_chunks()
    ns = t.column("n").to_pylist()
    col = {c: t.column(c).to_pylist() for c in ("m", "tag", "keys", "kept", "held")}
    keys = np.concatenate([np.cumsum(_unpack(b, np.uint64, n), dtype=np.uint64) for b, n in zip(col["keys"], ns, strict=True)])
    kept = np.concatenate([_unpack(b, np.uint32, n) for b, n in zip(col["kept"], ns, strict=True)])
    held = np.concatenate([_unpack(b, np.uint32, n) for b, n in zip(col["held"], ns, strict=True)])
    col["keys"] = None
    different, at = np.unique(keys, return_inverse=True)
    del keys
    kept_all = np.bincount(at, kept, len(different)).astype(np.uint64)
    held_all = np.bincount(at, held, len(different)).astype(np.uint64)
    o, p = t.column("o")[0].as_py(), t.column("p")[0].as_py()
    rows, i = [], 0
    for m, n, tag in zip(col["m"], ns, col["tag"], strict=True):
        part = at[i : i + n]
        rows.append({"m": m, "o": o, "p": p, "n": n, "tag": tag, "kept": _pack(kept_all[part]), "held": _pack(held_all[part])})
        i += n
    by_bin = np.bincount(_bin(kept_all), held_all, BINS) if o == 1 else np.zeros(0)
    rows.append({"m": -1, "o": o, "p": p, "different": int(((kept_all + held_all) > 0).sum()), "kept_sum": int(kept_all.sum()), "held_sum": int(held_all.sum()),
                 "bins": by_bin.astype(np.float64).tobytes()})
    return pa.Table.from_pylist(rows, schema=_ANSWER)


# ---- learning the weights --------------------------------------------------------------------

BINS = 2 * OCTAVES * BINS_PER_OCTAVE + 2


def _bin(x: np.ndarray) -> np.ndarray:
    """Bin 0: nothing; else fine logarithmic bins, OCTAVES to either side of one."""
    x = np.asarray(x, np.float64)
    with np.errstate(divide="ignore"):
        b = np.floor(np.log2(x) * BINS_PER_OCTAVE + 0.5)
    return np.where(x > 0, np.clip(b, -OCTAVES * BINS_PER_OCTAVE, OCTAVES * BINS_PER_OCTAVE) + OCTAVES * BINS_PER_OCTAVE + 1, 0).astype(np.int64)


def _middle() -> np.ndarray:
    mid = 2.0 ** ((np.arange(BINS) - 1 - OCTAVES * BINS_PER_OCTAVE) / BINS_PER_OCTAVE)
    mid[0] = 0.0
    return mid


def em(weight: np.ndarray, ratio: np.ndarray, rounds: int) -> float:
    """Mixture weight of the sharper model; ``ratio``: its probability over the smoother one's."""
    total, lam = weight.sum(), 0.5
    if not total:
        return 0.0
    for _ in range(rounds):
        lam = float((weight * (lam * ratio / (lam * ratio + 1.0 - lam))).sum() / total)
    return min(lam, 1.0 - 1e-6)


def bucket_of(count: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.where(count > 0, np.minimum(np.floor(np.log2(np.maximum(count, 1))) + 1, BUCKETS - 1), 0).astype(np.int64)


@dataclass(frozen=True)
class Weights:
    tokens: int
    different: int
    kept: int
    levels: tuple[tuple[float, ...], ...]
    """levels[0]: one weight for single words; levels[k]: one for each bucket of (k+1)-gram contexts."""


def _counts_of(a: dict, answers: pa.Table, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(kept, held) totals at every token, for each order, from the answers to this batch."""
    t = answers.sort_by([("o", "ascending"), ("p", "ascending")]).to_pylist()
    out = []
    for o, g in enumerate(grams(a, order), 1):
        keys, at = np.unique(g, return_inverse=True)
        mine = [r for r in t if r["o"] == o]
        i = 0
        for r in mine:
            if _tag(keys[i : i + r["n"]]) != r["tag"]:
                raise RuntimeError("the input was not read the same way twice; write it to files first")
            i += r["n"]
        if i != len(keys):
            raise RuntimeError("answers are missing for a batch")
        kept = np.concatenate([_unpack(r["kept"], np.uint64, r["n"]) for r in mine])
        held = np.concatenate([_unpack(r["held"], np.uint64, r["n"]) for r in mine])
        out.append((kept[at].astype(np.float64), held[at].astype(np.float64)))
    return out


def _contexts(a: dict, counts: list[np.ndarray]) -> list[np.ndarray]:
    """Count of the context of each token, for orders 2 and up."""
    seq = a["seq"]
    start = np.concatenate([[True], seq[:-1] == 0])
    ends = counts[0][seq == 0][0]
    out = []
    for k in range(1, len(counts)):
        c = np.concatenate([[0.0], counts[k - 1][:-1]])
        out.append(np.where(start, ends, c))
    return out


def _probability(counts: list[np.ndarray], contexts: list[np.ndarray], total: float, w: Weights) -> list[np.ndarray]:
    """P_1, P_2, ... at every token, as far as ``w.levels`` go."""
    lam = w.levels[0][0]
    p = [lam * counts[0] / max(1.0, total) + (1 - lam) / (w.different + 1)]
    for k, level in enumerate(w.levels[1:], 1):
        c = contexts[k - 1]
        lam = np.where(c > 0, np.asarray(level)[bucket_of(c)], 0.0)
        p.append(lam * np.divide(counts[k], c, out=np.zeros_like(c), where=c > 0) + (1 - lam) * p[-1])
    return p


DOCS = "m long, ids binary, nulls binary, docs int, tokens int, words int, hashes binary, seq binary, lengths binary, remainders binary"
_DOCS = pa.schema([("m", pa.int64()), ("ids", pa.binary()), ("nulls", pa.binary()), ("docs", pa.int32()), ("tokens", pa.int32()), ("words", pa.int32()), *((c, pa.binary()) for c in ("hashes", "seq", "lengths", "remainders"))])


def _send(spec: LmSpec, only_dev: bool):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in _batches(rows, spec, only_dev):
            a = b.arrays()
            ids = np.array([0 if d is None else d for d, _, _ in b.docs], np.int64)
            nulls = np.array([d is None for d, _, _ in b.docs], np.int8)
            row = {"m": b.number, "ids": _pack(ids), "nulls": _pack(nulls), "docs": len(ids), "tokens": len(a["seq"]), "words": len(a["hashes"])}
            yield pa.RecordBatch.from_pylist([row | {k: _pack(v) for k, v in a.items()}], schema=_DOCS)

    return run


def _received(t: pa.Table) -> tuple[dict, np.ndarray, np.ndarray]:
    r = t.to_pylist()[0]
    a = {"hashes": _unpack(r["hashes"], np.uint64, r["words"]), "seq": _unpack(r["seq"], np.int32, r["tokens"]),
         "lengths": _unpack(r["lengths"], np.int64, r["docs"]), "remainders": _unpack(r["remainders"], np.int8, r["docs"])}
    return a, _unpack(r["ids"], np.int64, r["docs"]), _unpack(r["nulls"], np.int8, r["docs"]).astype(bool)


def _learn(level: int, w: Weights, order: int):
    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return pa.table({"bucket": pa.array([], pa.int32()), "bin": pa.array([], pa.int32()), "n": pa.array([], pa.int64())})
        a, _, _ = _received(docs)
        kept = [k for k, _ in _counts_of(a, answers, order)]
        contexts = _contexts(a, kept)
        below = _probability(kept, contexts, w.kept, w)[level - 1]
        c = contexts[level - 1]
        f = np.divide(kept[level], c, out=np.zeros_like(c), where=c > 0)
        cell = bucket_of(c) * BINS + _bin(f / below)
        cells, n = np.unique(cell[c > 0], return_counts=True)
        return pa.table({"bucket": pa.array(cells // BINS, pa.int32()), "bin": pa.array(cells % BINS, pa.int32()), "n": pa.array(n, pa.int64())})

    return run


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def _score(w: Weights, order: int):
    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
        kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]
        if not docs.num_rows:
            return pa.table([pa.array([], k) for k in kinds], names)
        a, ids, nulls = _received(docs)
        counts = [k + h for k, h in _counts_of(a, answers, order)]
        p = _probability(counts, _contexts(a, counts), w.tokens, w)[-1]
        ends = np.cumsum(a["lengths"])
        starts = ends - a["lengths"]
        base = np.log10((counts[0] + 1.0) / (w.tokens + w.different + 1.0))
        values = [pa.array(ids, mask=nulls), a["remainders"] == TEST_FOLD, a["lengths"], np.add.reduceat(counts[0] > 0, starts, dtype=np.int64),
                  np.full(len(ids), w.tokens, np.int64), np.add.reduceat(base, starts), np.add.reduceat(np.log10(p), starts)]
        return pa.table([v if isinstance(v, pa.Array) else pa.array(v, k) for v, k in zip(values, kinds, strict=True)], names)

    return run


def train_and_score(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", spec: LmSpec = LmSpec()) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    ``docs`` must read the same way twice (a table of files); an error tells when it does not.  Null
    and empty texts are one end token.  A null id counts as a training document.  Equal rows score
    equally.  Without training documents every probability is uniform.
    """
    fold = F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % FOLDS, F.lit(0)).cast("int")
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), fold.alias("r"), F.col(text).alias("text"))
    octets = docs.agg(F.sum(F.octet_length(text))).first()[0] or 0
    ranges = partitions_for(docs.sparkSession, octets / 8 * spec.order, spec.range_keys)
    # rows exchanged are one for each batch and range that have keys in common, so never more than the
    # different n-grams of the batches: in proportion to the input, with more keys a row in larger batches
    spec = replace(spec, batch_tokens=min(max(spec.batch_tokens, 64 * ranges), 4 * spec.batch_tokens))
    asked = rows.mapInArrow(_ask(spec, ranges), ASK)
    counts = staged(asked.groupBy("p", "o").applyInArrow(_answer, ANSWER), "lm-counts")
    sums = counts.where("m = -1")
    n = {r["o"]: r for r in sums.groupBy("o").agg(*[F.sum(c).alias(c) for c in ("different", "kept_sum", "held_sum")]).collect()}
    one = n.get(1)
    kept, held, different = (one["kept_sum"], one["held_sum"], one["different"]) if one else (0, 0, 0)
    bins = np.zeros(BINS)
    for r in sums.where("o = 1").select("bins").toLocalIterator():  # a fixed-size histogram for each range
        bins += np.frombuffer(r["bins"], np.float64)
    first = em(bins, _middle() / max(1, kept) * (different + 1), spec.em_rounds)
    w = Weights(kept + held, different, kept, ((first,),))
    answers = counts.where("m >= 0").select("m", "o", "p", "n", "tag", "kept", "held")
    for level in range(1, spec.order):
        dev = rows.mapInArrow(_send(spec, only_dev=True), DOCS)
        asked_dev = answers.where("m % 2 = 1")
        found = dev.groupBy("m").cogroup(asked_dev.groupBy("m")).applyInArrow(_learn(level, w, spec.order), "bucket int, bin int, n long")
        table = np.zeros((BUCKETS, BINS))
        for r in found.groupBy("bucket", "bin").agg(F.sum("n").alias("n")).collect():  # BUCKETS * BINS cells at most
            table[r["bucket"], r["bin"]] = r["n"]
        every = em(table.sum(0), _middle(), spec.em_rounds)
        level_weights = [em(t, _middle(), spec.em_rounds) if t.sum() else every for t in table]
        level_weights[0] = 0.0
        w = Weights(w.tokens, w.different, w.kept, (*w.levels, tuple(level_weights)))
    sent = rows.mapInArrow(_send(spec, only_dev=False), DOCS)
    return sent.groupBy("m").cogroup(answers.groupBy("m")).applyInArrow(_score(w, spec.order), SCORES)


def op6_lm(spark, sf_dir: str) -> DataFrame:
    return train_and_score(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
