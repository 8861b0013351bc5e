"""The five matching criteria, their bounds and the decision rules."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import FIELDS, MatchConfig
from ..functions.kernels import Strings, is_plain, score_pairs, similarity

CRITERIA = (*FIELDS, "year")


def year_match(a: Column, b: Column) -> Column:
    """1 for equal years, 0 otherwise; two missing years do not match."""
    return F.when(F.coalesce(a == b, F.lit(False)), F.lit(1)).otherwise(F.lit(0))


def similar_column(a: Column, b: Column, cfg: MatchConfig = MatchConfig()) -> Column:
    """Normalised local alignment of two string columns (Arrow batches)."""

    @F.pandas_udf("double")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        x, y = u.fillna("").tolist(), v.fillna("").tolist()
        return pd.Series(similarity(score_pairs(x, y, cfg.scoring), x, y, cfg.scoring.match, cfg.empty))

    return run(a, b)


def best_pairing(a: Sequence[str], b: Sequence[str], cfg: MatchConfig) -> np.ndarray:
    """Similarity of author lists (", " between authors): the mean over the shorter list of each author's best partner.

    Of lists of one length the first counts as the shorter; an empty side is treated as in any field.
    """
    lists = [(u.split(", "), v.split(", ")) if u and v else ([], []) for u, v in zip(a, b, strict=True)]
    sides = [(x, y) if len(x) <= len(y) else (y, x) for x, y in lists]
    u = [p for x, y in sides for p in x for _ in y]
    v = [q for x, y in sides for _ in x for q in y]
    flat = similarity(score_pairs(u, v, cfg.scoring), u, v, cfg.scoring.match, cfg.empty)
    out = similarity(np.zeros(len(a)), a, b, cfg.scoring.match, cfg.empty)
    at = 0
    for i, (x, y) in enumerate(sides):
        if x:
            out[i] = flat[at : at + len(x) * len(y)].reshape(len(x), len(y)).max(1).mean()
            at += len(x) * len(y)
    return out


def _similar(name: str, x: Sequence[str], y: Sequence[str], cfg: MatchConfig) -> np.ndarray:
    if name == "author" and cfg.authors == "best_pairing":
        return best_pairing(x, y, cfg)
    return similarity(score_pairs(x, y, cfg.scoring), x, y, cfg.scoring.match, cfg.empty)


def field_similarities(pairs: DataFrame, cfg: MatchConfig = MatchConfig(), left: str = "1", right: str = "2") -> DataFrame:
    """``pairs`` with s_key, s_author, s_title, s_proceeding (one Arrow step for all four) and s_year.

    Fields are read from columns named field + suffix, such as ``title1`` and ``title2``.
    """

    @F.pandas_udf("s_key double, s_author double, s_title double, s_proceeding double")
    def run(k1: pd.Series, k2: pd.Series, a1: pd.Series, a2: pd.Series, t1: pd.Series, t2: pd.Series, p1: pd.Series, p2: pd.Series) -> pd.DataFrame:
        out = {}
        for name, u, v in zip(FIELDS, (k1, a1, t1, p1), (k2, a2, t2, p2), strict=True):
            x, y = u.fillna("").tolist(), v.fillna("").tolist()
            out[f"s_{name}"] = _similar(name, x, y, cfg)
        return pd.DataFrame(out)

    s = run(*[F.col(f + side) for f in FIELDS for side in (left, right)])
    out = pairs.withColumn("__s", s)
    return out.withColumns({f"s_{f}": F.col(f"__s.s_{f}") for f in FIELDS} | {"s_year": year_match(F.col("year" + left), F.col("year" + right))}).drop("__s")


def combine(rule: str = "mean", weights: dict[str, float] | None = None, field: str = "title", prefix: str = "s_") -> Column:
    """The score of a similarity vector.  NaN similarities (skipped fields) are left out; none left gives 0."""
    cols = {c: F.col(prefix + c).cast("double") for c in CRITERIA}
    used = {c: ~F.isnan(v) & v.isNotNull() for c, v in cols.items()}
    if rule == "single":
        return F.when(used[field], cols[field]).otherwise(0.0)
    if rule in ("mean", "weighted"):
        w = {c: (weights or {}).get(c, 0.0) if rule == "weighted" else 1.0 for c in CRITERIA}
        total = sum((F.when(used[c], cols[c] * w[c]).otherwise(0.0) for c in CRITERIA), F.lit(0.0))
        mass = sum((F.when(used[c], F.lit(w[c])).otherwise(0.0) for c in CRITERIA), F.lit(0.0))
        return F.when(mass > 0, total / mass).otherwise(0.0)
    kept = [F.when(used[c], cols[c]) for c in CRITERIA]
    return F.coalesce(F.least(*kept) if rule == "all" else F.greatest(*kept), F.lit(0.0))


def is_match(score: Column, cfg: MatchConfig) -> Column:
    return score >= cfg.threshold if cfg.threshold_op == "ge" else score > cfg.threshold


def similar(a: Column, b: Column, threshold: float) -> Column:
    """Similarity at least ``threshold``; the cheap bound stands before the alignment.

    A common symbol is worth ``match`` at most, so the shorter side must share that many symbols:
    first an expression on the JVM, then the Arrow function on what is left.
    """
    chars = lambda c: F.array_distinct(F.split(c, ""))
    shared = F.size(F.array_intersect(chars(a), chars(b)))
    return (shared > 0) & (similar_column(a, b) >= threshold)


# ---- the same rules inside the scan ----------------------------------------------------------


def rule_score(sims: Sequence[float], cfg: MatchConfig) -> float:
    """``sims``: key, author, title, proceeding, year; NaN is skipped."""
    named = {c: s for c, s in zip(CRITERIA, sims, strict=True) if s == s}
    if not named:
        return 0.0
    if cfg.rule == "single":
        return named.get(cfg.field, 0.0)
    if cfg.rule in ("mean", "weighted"):
        w = {c: cfg.weights.get(c, 0.0) if cfg.rule == "weighted" else 1.0 for c in named}
        mass = sum(w.values())
        return sum(w[c] * s for c, s in named.items()) / mass if mass > 0 else 0.0
    return min(named.values()) if cfg.rule == "all" else max(named.values())


def matches(score: float, cfg: MatchConfig) -> bool:
    return score >= cfg.threshold if cfg.threshold_op == "ge" else score > cfg.threshold


class Record:
    """Compared fields of one record."""

    __slots__ = ("cluster", "fields", "id", "seq", "year")

    def __init__(self, id: int, seq: int, fields: tuple[str, str, str, str], year: int | None, cluster: int | None = None) -> None:
        self.id, self.seq, self.fields, self.year, self.cluster = id, seq, fields, year, cluster


class Packed:
    """The compared fields of records, coded once for many pairs."""

    def __init__(self, records: Sequence[Record]) -> None:
        self._code([[r.fields[f] for r in records] for f in range(len(FIELDS))], [r.year for r in records])

    @classmethod
    def of(cls, fields: Sequence[Sequence[str]], years: Sequence[int | None]) -> "Packed":
        """From the fields and years themselves, one list for each field."""
        out = cls.__new__(cls)
        out._code(fields, years)
        return out

    def _code(self, fields: Sequence[Sequence[str]], years: Sequence[int | None]) -> None:
        self.fields = [Strings(f) for f in fields]
        self.dated = np.array([y is not None for y in years], np.bool_)
        self.year = np.array([y or 0 for y in years], np.int64)


#: the order in which a scan aligns the fields: the shortest first, titles last
ALIGNED = tuple(FIELDS.index(f) for f in ("key", "author", "proceeding", "title"))


class Matcher:
    """Similarity vectors of pairs of records, with exact early stops; many pairs are aligned together."""

    def __init__(self, cfg: MatchConfig) -> None:
        self.cfg = cfg
        s = cfg.scoring
        # bounds hold where a symbol pair is worth `match` at most and gaps cost
        self.bounded = cfg.prune and s.subst is None and s.match > 0 >= s.mismatch and s.gap >= 0 and cfg.empty != "skip"
        self.weights = np.array([cfg.weights.get(c, 0.0) for c in CRITERIA])

    def _may_match(self, sims: np.ndarray) -> np.ndarray:
        """Which rows of upper bounds leave a way to the threshold."""
        return self.may_match(sims.T)

    def may_match(self, sims: np.ndarray, room: float = 1e-9) -> np.ndarray:
        """Which columns of upper bounds, one row for each criterion, leave a way to the threshold."""
        rule = self.cfg.rule
        if rule == "single":
            score = sims[CRITERIA.index(self.cfg.field)]
        elif rule == "mean":
            score = sims.mean(0)
        elif rule == "weighted":
            score = self.weights @ sims / max(self.weights.sum(), 1e-300)
        else:
            score = sims.min(0) if rule == "all" else sims.max(0)
        # a rounding's worth of room: the bound must not cut what the sum would let through
        return score >= self.cfg.threshold - room

    def judge(self, pairs: Sequence[tuple[Record, Record]]) -> list[tuple[tuple[float, list[float]] | None, int, int]]:
        """((score, similarities) if it matches else None, fields aligned, cells) of each pair."""
        if not pairs:
            return []
        n = len(pairs)
        found, aligned, cells = self.judge_numbers(Packed([r for side in zip(*pairs, strict=True) for r in side]), np.arange(n), np.arange(n, 2 * n))
        return [(found.get(i), k, c) for i, (k, c) in enumerate(zip(aligned.tolist(), cells.tolist(), strict=True))]

    def judge_numbers(self, records: Packed, left: np.ndarray, right: np.ndarray) -> tuple[dict[int, tuple[float, list[float]]], np.ndarray, np.ndarray]:
        """Of the pairs of the records number ``left`` and ``right``: place -> (score, similarities) of those that match, and fields aligned and cells of all."""
        live, sims, aligned, cells = self._aligned(records, left, right)
        found = {}
        for i, row in zip(live.tolist(), sims.tolist(), strict=True):
            s = rule_score(row, self.cfg)
            if matches(s, self.cfg):
                found[i] = (s, row)
        return found, aligned, cells

    def mean_matches(self, records: Packed, left: np.ndarray, right: np.ndarray, most: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(places, similarities, scores) of the pairs that match under the mean rule; ``most``: bounds of the similarities."""
        live, sims, _, _ = self._aligned(records, left, right, most)
        score, lost = np.zeros(len(sims)), np.zeros(len(sims))
        for x in sims.T:  # with what rounding loses, as Python's sum does it in ``rule_score``
            t = score + x
            lost += np.where(np.abs(score) >= np.abs(x), (score - t) + x, (x - t) + score)
            score = t
        score = (score + lost) / len(CRITERIA)
        hit = score >= self.cfg.threshold if self.cfg.threshold_op == "ge" else score > self.cfg.threshold
        return live[hit], sims[hit], score[hit]

    def _aligned(self, records: Packed, left: np.ndarray, right: np.ndarray, most: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Places and similarities of the pairs that no bound rules out, and fields aligned and cells of all."""
        sims = np.ones((len(left), 5)) if most is None else most.astype(np.float64)
        sims[:, 4] = (records.year[left] == records.year[right]) & records.dated[left]
        aligned, cells = np.zeros(len(left), np.int64), np.zeros(len(left), np.int64)
        live = np.arange(len(left))
        if self.bounded:
            live = live[self._may_match(sims)]
        for place, f in enumerate(ALIGNED):
            strings = records.fields[f]
            a, b = strings.index[left[live]], strings.index[right[live]]
            sims[live, f] = self._similar(f, strings, a, b)
            aligned[live] += 1
            cells[live] += strings.length[a] * strings.length[b]
            if self.bounded:
                live = live[self._may_match(sims[live])]
                if place == 0 and most is None:  # the key is short; before anything longer is aligned all bounds must leave a way
                    for g in ALIGNED[1:]:
                        # shared symbols bound an alignment of whole strings, not a pairing of their parts
                        if FIELDS[g] == "author" and self.cfg.authors == "best_pairing":
                            continue
                        other = records.fields[g]
                        sims[live, g] = self._bound(other, other.index[left[live]], other.index[right[live]])
                        live = live[self._may_match(sims[live])]
        if not np.isnan(sims[live]).any():  # the sum itself is for those near the threshold or above
            live = live[self._may_match(sims[live])]
        return live, sims[live], aligned, cells

    def _bound(self, strings: Strings, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """No local alignment matches more symbols than the strings share."""
        short = np.minimum(strings.length[a], strings.length[b])
        out = np.minimum(1.0, strings.shared(a, b) / np.maximum(short, 1))
        out[short == 0] = 0.0
        if self.cfg.empty == "both_one":
            out[(strings.length[a] == 0) & (strings.length[b] == 0)] = 1.0
        return out

    def _similar(self, f: int, strings: Strings, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if FIELDS[f] == "author" and self.cfg.authors == "best_pairing" or not is_plain(self.cfg.scoring) or self.cfg.empty != "zero":
            x, y = [strings.words[i] for i in a.tolist()], [strings.words[i] for i in b.tolist()]
            return _similar(FIELDS[f], x, y, self.cfg)
        short = np.minimum(strings.length[a], strings.length[b])
        return strings.local_scores(a, b, self.cfg.scoring) / (self.cfg.scoring.match * np.maximum(short, 1.0))

    def against(self, r: Record, others: Sequence[Record]) -> list[tuple[float, list[float]] | None]:
        """(score, similarities) of ``r`` with each of ``others`` that matches, else None."""
        return [got for got, _, _ in self.judge([(r, o) for o in others])]


class Bounds:
    """Which records of a fixed list one record may match, from the symbols they share, without a pair written."""

    def __init__(self, matcher: Matcher, records: Packed, others: np.ndarray) -> None:
        self.matcher, self.records, self.others = matcher, records, others
        self.fields = [f for f in range(len(FIELDS)) if not (FIELDS[f] == "author" and matcher.cfg.authors == "best_pairing")]
        if not matcher.bounded:
            return
        # symbols down, records across: a pass over one symbol is a pass over memory
        self.counts = {f: np.ascontiguousarray(records.fields[f].counts()[records.fields[f].index[others]].T) for f in self.fields}
        self.length = {f: records.fields[f].length[records.fields[f].index[others]].astype(np.float32) for f in self.fields}
        self.year, self.dated = records.year[others], records.dated[others]
        self.least: dict[tuple[int, int, int], np.ndarray] = {}

    def open_to(self, i: int, start: int) -> np.ndarray:
        """Numbers of those of the list from ``start`` on that record ``i`` may match."""
        if not self.matcher.bounded:
            return self.others[start:]
        sims = np.ones((5, len(self.others) - start), np.float32)
        sims[4] = (self.year[start:] == self.records.year[i]) & self.dated[start:] & self.records.dated[i]
        for f in self.fields:
            strings = self.records.fields[f]
            word = int(strings.index[i])
            mine = strings.counts()[word]
            shared = np.zeros(sims.shape[1], np.uint16)
            for v in np.flatnonzero(mine).tolist():
                at = f, v, int(mine[v])
                if at not in self.least:
                    self.least[at] = np.minimum(self.counts[f][v], np.full(len(self.others), mine[v])).astype(np.uint16)
                shared += self.least[at][start:]
            short = np.minimum(self.length[f][start:], np.float32(strings.length[word]))
            np.divide(shared, np.maximum(short, np.float32(1)), out=sims[f])
            sims[f][short == 0] = 0.0
            if self.matcher.cfg.empty == "both_one" and not strings.length[word]:
                sims[f][self.length[f][start:] == 0] = 1.0
        # the sums are of single precision, so a little more room than their rounding takes
        return self.others[start:][self.matcher.may_match(sims, 1e-5)]
