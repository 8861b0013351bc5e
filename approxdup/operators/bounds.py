"""Bounds on the scores of all pairs of two sets of records, by matrix products of what their strings share.

A local alignment is a chain of runs of equal symbols, and whatever parts two runs costs one gap or mismatch at
least.  A run of r symbols is r - 1 shared bigrams.  So with M shared symbols and G shared bigrams (repeats counted),
`match` a and the cheaper of gap and mismatch c, a score is at most (a - c) M + c (G + 1).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from ..config import FIELDS, MatchConfig
from ..functions.kernels import Strings, is_plain
from .criteria import CRITERIA, Packed

KEY, AUTHOR, TITLE, PROCEEDING = (FIELDS.index(f) for f in ("key", "author", "title", "proceeding"))
#: columns for symbols and for bigrams of a field; fewer columns only loosen the bound
NARROW = {KEY: (24, 40), AUTHOR: (40, 56)}  # of a product for every pair
MIDDLE = {KEY: (64, 96), AUTHOR: (64, 128), PROCEEDING: (96, 192), TITLE: (128, 256)}  # for every pair of one year
WIDE = {KEY: (64, 192), AUTHOR: (128, 256), PROCEEDING: (128, 384), TITLE: (192, 512)}  # for pairs that the product leaves
DOWN, ACROSS, FEW = 384, 768, 128  # pairs of one product, at most: what the cache holds
KINDS, REPEATS = 16, 32  # bits of a kind, and how often it may occur before it counts as the time before
STRINGS = 4096  # counted at once
OPENED = 100_000  # pairs that are looked at one by one together
ROOM = 1e-4  # more than the rounding of single precision


class Columns:
    """What n strings have of ``kind``, as bits: two strings have no more in common than they have bits in common and the
    lesser of what is left out.

    The second time that a kind occurs in a string is a kind of its own, and so on. The most frequent have a column
    each, all others are dealt over the rest; a string that has two of one column leaves one out.
    """

    def __init__(self, owner: np.ndarray, kind: np.ndarray, n: int) -> None:
        both = np.sort((owner << KINDS) + (kind & (1 << KINDS) - 1))
        first = np.flatnonzero(np.diff(both, prepend=-1))
        again = np.arange(len(both)) - np.repeat(first, np.diff(first, append=len(both)))
        kind = (both & (1 << KINDS) - 1) * REPEATS + np.minimum(again, REPEATS - 1)
        often = np.bincount(kind)
        place = np.empty(len(often), np.int32)
        place[np.argsort(-often, kind="stable")] = np.arange(len(often))
        self.n, self.owner, self.place, self.kinds = n, (both >> KINDS).astype(np.int32), place[kind], len(often)
        self.all = np.bincount(self.owner, minlength=n).astype(np.int32)
        self.edges = np.searchsorted(self.owner, np.arange(0, n + STRINGS, STRINGS)).tolist()

    def bits(self, most: int) -> tuple[np.ndarray, np.ndarray]:
        """(packed bits of ``most`` columns, how many are left out) of each string."""
        own = most * 3 // 5
        to = np.arange(self.kinds, dtype=np.int32)
        to = np.where(to < own, to, own + (to - own) % (most - own))
        bits, left = np.zeros((self.n, -(-most // 64) * 8), np.uint8), self.all.copy()
        for k, (i, j) in enumerate(zip(self.edges[:-1], self.edges[1:], strict=True)):
            some = slice(k * STRINGS, min(self.n, (k + 1) * STRINGS))
            there = np.zeros((some.stop - some.start, most), np.bool_)
            there.reshape(-1)[(self.owner[i:j] - some.start) * most + to[self.place[i:j]]] = True
            bits[some, : -(-most // 8)] = np.packbits(there, axis=1)
            left[some] -= there.sum(1, dtype=np.int32)
        return bits, left


def counted(strings: Strings) -> tuple[Columns, Columns]:
    """Symbols and bigrams of the strings."""
    n, codes = len(strings.words), strings.codes[:-2].astype(np.int64)
    owner = np.repeat(np.arange(n), strings.length)
    inside = owner[1:] == owner[:-1]
    return Columns(owner, codes, n), Columns(owner[1:][inside], (codes[:-1] * strings.symbols + codes[1:])[inside], n)


class Shared:
    """What strings share at most, weighted as a score over ``match``: for the product of a left and a right row, or pair by pair."""

    def __init__(self, parts: tuple[Columns, Columns], most: tuple[int, int], weights: tuple[float, float]) -> None:
        self.weights, self.most = weights, most
        self.bits, self.left = zip(*(part.bits(m) for part, m in zip(parts, most, strict=True)), strict=True)
        self.words: list[np.ndarray] = []

    def rows(self, which: np.ndarray, weighted: bool) -> np.ndarray:
        """Rows of the strings ``which``; the lesser of what two leave out is at most the product of the roots."""
        out = []
        for bits, left, most, w in zip(self.bits, self.left, self.most, self.weights, strict=True):
            part = np.column_stack([np.unpackbits(bits[which], axis=1, count=most), np.sqrt(left[which], dtype=np.float32)])
            out.append(part * np.float32(w) if weighted else part)
        return np.hstack(out)

    def pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The weighted sum for the strings number ``a`` and ``b``."""
        if not self.words:  # words down, strings across
            self.words = [np.ascontiguousarray(bits.view(np.uint64).T) for bits in self.bits]
        out = np.zeros(len(a), np.float32)
        for words, left, w in zip(self.words, self.left, self.weights, strict=True):
            n = np.minimum(left[a], left[b])
            for word in words:
                n += np.bitwise_count(word[a] & word[b])
            out += np.float32(w) * n
        return out


def takes(cfg: MatchConfig) -> bool:
    """Whether these bounds hold: the mean of plain alignments of whole strings."""
    return cfg.prune and cfg.rule == "mean" and cfg.empty == "zero" and cfg.authors == "joined" and is_plain(cfg.scoring)


def _hits(scores: np.ndarray, least: float, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows and columns of the scores from ``least`` on; eight at a time are passed over."""
    np.greater_equal(scores, np.float32(least), out=flags)
    eights = np.flatnonzero(flags.reshape(-1).view(np.uint64))
    k, bit = np.nonzero(flags.reshape(-1, 8)[eights])
    return np.divmod(eights[k] * 8 + bit, scores.shape[1])


class AllPairs:
    """The pairs of two sets of records, or within one, that bounds leave a way to the threshold."""

    def __init__(self, cfg: MatchConfig, records: Packed, left: np.ndarray, right: np.ndarray) -> None:
        """``right`` is ``left`` itself for the pairs within one set."""
        s = cfg.scoring
        cost = min(-s.mismatch, s.gap, s.match)
        self.weights = (s.match - cost) / s.match, cost / s.match
        self.records, self.alone = records, right is left
        self.index = [f.index for f in records.fields]
        length = [f.length[f.index] for f in records.fields]
        self.length = [np.maximum(n, 1).astype(np.float32) for n in length]
        # lists of like lengths, so that one length stands for all of a product
        order = lambda rows: rows[np.lexsort((length[AUTHOR][rows], length[KEY][rows]))]
        self.left = order(left)
        self.right = self.left if self.alone else order(right)
        self.total = 5 * cfg.threshold - ROOM
        parts = [counted(f) for f in records.fields]
        self.narrow, self.middle, self.wide = ({f: Shared(parts[f], most, self.weights) for f, most in sizes.items()} for sizes in (NARROW, MIDDLE, WIDE))

    def __iter__(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(left, right, bounds of their five similarities)"""
        for same, pairs in ((1, self._equal_years()), (0, self._other_years())):
            held, many = [], 0
            for pair in pairs:
                held.append(pair)
                many += len(pair[0])
                if many >= OPENED:
                    yield self._open(*map(np.concatenate, zip(*held, strict=True)), same)
                    held, many = [], 0
            if held:
                yield self._open(*map(np.concatenate, zip(*held, strict=True)), same)

    def _open(self, a: np.ndarray, b: np.ndarray, same: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Those of the pairs that the bounds of all fields leave a way."""
        sums, sims, rest = np.full(len(a), same, np.float32), [], len(FIELDS)
        for f, shared in self.wide.items():
            got = (shared.pairs(self.index[f][a], self.index[f][b]) + np.float32(self.weights[1])) / np.minimum(self.length[f][a], self.length[f][b])
            np.minimum(got, np.float32(1), out=got)
            sums += got
            rest -= 1
            keep = np.flatnonzero(sums + np.float32(rest) >= np.float32(self.total))
            a, b, sums, sims = a[keep], b[keep], sums[keep], [s[keep] for s in (*sims, got)]
        sims = np.column_stack([*(sims[list(self.wide).index(f)] for f in range(len(FIELDS))), np.full(len(a), same)])
        if same:
            return a, b, sims
        r = self.records
        other = (r.year[a] != r.year[b]) | ~r.dated[a] | ~r.dated[b]
        return a[other], b[other], sims[other]

    def _edges(self, rows: np.ndarray, most: int) -> list[int]:
        """Where products begin and end: at other lengths, unless few rows have one, and after ``most`` rows."""
        other = np.zeros(len(rows), np.bool_)
        for f in self.narrow:
            other[1:] |= np.diff(self.length[f][rows]) != 0
        out = [0]
        for at in [*np.flatnonzero(other).tolist(), len(rows)]:
            while at - out[-1] > most:
                out.append(out[-1] + most)
            if at - out[-1] >= FEW:
                out.append(at)
        return out if out[-1] == len(rows) else [*out, len(rows)]

    def _products(self, rows: list[int], columns: list[int]) -> Iterator[tuple[slice, slice, np.ndarray, np.ndarray]]:
        """(rows, columns, space for their scores, flags) of one product after another."""
        space, flags = np.empty(DOWN * ACROSS, np.float32), np.empty(DOWN * ACROSS, np.bool_)
        for i, k in zip(rows[:-1], rows[1:], strict=True):
            for j, m in zip(columns[:-1], columns[1:], strict=True):
                if not self.alone or m > i + 1:
                    size = (k - i) * (m - j)
                    yield slice(i, k), slice(j, m), space[:size].reshape(k - i, m - j), flags[: -(-size // 8) * 8]

    def _hits(self, scores: np.ndarray, least: float, flags: np.ndarray, down: slice, across: slice) -> tuple[np.ndarray, np.ndarray]:
        """Rows and columns of the scores from ``least`` on, within one set of the half above the diagonal; eight at a time are passed over."""
        flags[scores.size :] = False
        np.greater_equal(scores, np.float32(least), out=flags[: scores.size].reshape(scores.shape))
        eights = np.flatnonzero(flags.view(np.uint64) != 0)
        k, bit = np.nonzero(flags.reshape(-1, 8)[eights])
        i, j = np.divmod(eights[k] * 8 + bit, scores.shape[1])
        i, j = i + down.start, j + across.start
        if not self.alone:
            return i, j
        upper = i < j
        return i[upper], j[upper]

    def _equal_years(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of one year, year by year: products of all fields."""
        r = self.records
        of = lambda rows: {int(y): rows[r.dated[rows] & (r.year[rows] == y)] for y in np.unique(r.year[rows][r.dated[rows]])}
        lefts, rights = of(self.left), of(self.right)
        part = np.empty(DOWN * ACROSS, np.float32)
        for year in lefts.keys() & rights.keys():
            a, b = lefts[year], lefts[year] if self.alone else rights[year]
            x = {f: s.rows(self.index[f][a], True) for f, s in self.middle.items()}
            y = {f: s.rows(self.index[f][b], False).T for f, s in self.middle.items()}
            u, v = ([1 / n[rows] for n in self.length] for rows in (a, b))
            for down, across, scores, flags in self._products([*range(0, len(a), DOWN), len(a)], [*range(0, len(b), ACROSS), len(b)]):
                scores[:] = 1
                one = part[: scores.size].reshape(scores.shape)
                for f in self.middle:
                    np.dot(x[f][down], y[f][:, across], out=one)
                    one += np.float32(self.weights[1])
                    one *= np.maximum(u[f][down, None], v[f][across])
                    np.minimum(one, np.float32(1), out=one)
                    scores += one
                i, j = self._hits(scores, self.total, flags, down, across)
                yield a[i], b[j]

    def _other_years(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs of any years: one product of the two short fields, as if the others were equal."""
        short = list(self.narrow)
        x, y = ([s.rows(self.index[f][rows], weighted) for f, s in self.narrow.items()] for rows, weighted in ((self.left, True), (self.right, False)))
        which = np.repeat(np.arange(len(short)), [part.shape[1] for part in x])
        x, y = np.hstack(x), np.hstack(y).T
        edges = self._edges(self.left, DOWN), self._edges(self.right, ACROSS)
        # the shortest of the rows and of the columns of every product
        n, m = ([dict(zip(at, np.minimum.reduceat(self.length[f][rows], at[:-1]), strict=False)) for f in short] for rows, at in zip((self.left, self.right), edges, strict=True))
        for down, across, scores, flags in self._products(*edges):
            shortest = np.array([min(p[down.start], q[across.start]) for p, q in zip(n, m, strict=True)], np.float32)
            np.dot(x[down] / shortest[which], y[:, across], out=scores)
            i, j = self._hits(scores, self.total - (len(FIELDS) - len(short)) - self.weights[1] * float((1 / shortest).sum()), flags, down, across)
            yield self.left[i], self.right[j]
