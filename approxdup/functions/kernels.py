"""Local and global alignment kernels on batches of string pairs."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Scoring:
    match: int = 2
    mismatch: int = -1
    gap: int = 1
    """Cost of a gap symbol (the first one, where ``gap_extend`` is given)."""
    gap_extend: int | None = None
    subst: Callable[[str, str], int] | None = None
    """Weight of a pair of symbols in place of match and mismatch."""


def _codes(words: Sequence[str], pad: int) -> np.ndarray:
    out = np.full((len(words), max(map(len, words), default=0)), pad, np.int32)
    for i, w in enumerate(words):
        if w:
            out[i, : len(w)] = np.frombuffer(w.encode("utf-32-le", "surrogatepass"), np.int32)
    return out


def _pair_weights(a: np.ndarray, b: np.ndarray, s: Scoring) -> np.ndarray:
    if s.subst is None:
        return np.where(a == b, s.match, s.mismatch).astype(np.int32)
    out = np.full(np.broadcast(a, b).shape, -(1 << 20), np.int32)
    aa, bb = np.broadcast_arrays(a, b)
    for i in np.argwhere((aa >= 0) & (bb >= 0)):
        out[tuple(i)] = s.subst(chr(aa[tuple(i)]), chr(bb[tuple(i)]))
    return out


def _block(a: Sequence[str], b: Sequence[str], s: Scoring, local: bool) -> np.ndarray:
    """Scores of a block of pairs of like lengths: one step a symbol of ``a``, all pairs at once.

    With a linear gap a row needs no loop from left to right: the best of floor, diagonal and above
    is taken first, and the running maximum of it plus the gap of its column gives the rest.
    """
    x, y = _codes(a, -1), _codes(b, -2)
    n, m = y.shape[1], x.shape[1]
    la, lb = np.array([len(w) for w in a]), np.array([len(w) for w in b])
    rows = np.arange(len(a))
    if s.gap_extend is not None:
        return _block_affine(x, y, la, lb, s, local)
    slope = s.gap * np.arange(n + 1, dtype=np.int32)
    h = np.zeros((len(a), n + 1), np.int32) if local else np.tile(-slope, (len(a), 1))
    best = np.zeros(len(a), np.int32) if local else np.where(la == 0, h[rows, lb], 0)
    for i in range(m):
        w = _pair_weights(x[:, i : i + 1], y, s)
        c = np.empty_like(h)
        c[:, 0] = 0 if local else -s.gap * (i + 1)
        np.maximum(h[:, :-1] + w, h[:, 1:] - s.gap, out=c[:, 1:])
        if local:
            np.maximum(c, 0, out=c)
        h = np.maximum.accumulate(c + slope, 1) - slope
        if local:
            # padding never matches, so a row past the end cannot exceed what came before
            np.maximum(best, h.max(1), out=best)
        else:
            best = np.where(la == i + 1, h[rows, lb], best)
    return best


def _block_affine(x: np.ndarray, y: np.ndarray, la: np.ndarray, lb: np.ndarray, s: Scoring, local: bool) -> np.ndarray:
    low = -(1 << 20)
    n, m, rows = y.shape[1], x.shape[1], np.arange(len(x))
    ext = s.gap_extend
    edge = np.concatenate([[0], -(s.gap + ext * np.arange(n))]).astype(np.int32)
    h = np.zeros((len(x), n + 1), np.int32) if local else np.tile(edge, (len(x), 1))
    up = np.full((len(x), n + 1), low, np.int32)
    best = np.zeros(len(x), np.int32) if local else np.where(la == 0, h[rows, lb], 0)
    slope = ext * np.arange(n + 1, dtype=np.int32)
    for i in range(m):
        up = np.maximum(h - s.gap, up - ext)
        c = up.copy()
        c[:, 1:] = np.maximum(c[:, 1:], h[:, :-1] + _pair_weights(x[:, i : i + 1], y, s))
        if local:
            np.maximum(c, 0, out=c)
        # a gap to the right opens at s.gap and goes on at ext
        run = np.maximum.accumulate(c + slope, 1)
        c[:, 1:] = np.maximum(c[:, 1:], run[:, :-1] - slope[:-1] - s.gap)
        h = c
        best = np.maximum(best, h.max(1)) if local else np.where(la == i + 1, h[rows, lb], best)
    return best


CELLS = 1 << 16  # cells of one anti-diagonal of a block: what the fast cache holds
LOOKED_AT = 40  # symbols from which on a string is searched for the other before they are aligned
STEP_CELLS = 8000  # cells that take as long as the calls of one step


def _blocks(short: np.ndarray, long: np.ndarray) -> list[np.ndarray]:
    """Numbers of pairs of like lengths, block by block.

    A block is filled up to its longest strings, and a step costs its calls besides its cells: pairs lie on
    a grid of both lengths, and neighbours on it are one block where filling costs less than further steps.
    """
    if not len(short):
        return []
    band = lambda n: (np.log2(np.maximum(n, 1)) * 4).astype(np.int64)
    at = band(long) * 256 + band(short)
    order = np.argsort(at, kind="stable")
    edges = np.flatnonzero(np.diff(at[order], prepend=-1, append=-1))
    cost = lambda m, n, k: (m + n) * STEP_CELLS * -(-k * m // CELLS) + m * n * k
    blocks: list[tuple[int, int, int]] = []  # longest of either side, pairs
    for i, j in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
        new = int(short[order[i:j]].max()), int(long[order[i:j]].max()), j - i
        while blocks:
            m, n, k = blocks[-1]
            both = max(m, new[0]), max(n, new[1]), k + new[2]
            if cost(*both) > cost(m, n, k) + cost(*new):
                break
            blocks.pop()
            new = both
        blocks.append(new)
    out, i = [], 0
    for m, _, k in blocks:
        most = max(64, CELLS // max(1, m))
        out += [order[j : min(j + most, i + k)] for j in range(i, i + k, most)]
        i += k
    return out


class Strings:
    """Different strings as one run of symbol codes, for scores and bounds of many pairs at once."""

    def __init__(self, words: Sequence[str]) -> None:
        at: dict[str, int] = {}
        self.index = np.array([at.setdefault(w, len(at)) for w in words], np.int64)
        self.words = list(at)
        self.length = np.array([len(w) for w in self.words], np.int64)
        self.start = np.cumsum(self.length) - self.length
        raw = np.frombuffer("".join(self.words).encode("utf-32-le", "surrogatepass"), np.uint32)
        there = np.zeros(int(raw.max(initial=0)) + 1, np.bool_)
        there[raw] = True
        codes = (np.cumsum(there) - 1)[raw]
        self.symbols = int(there.sum())
        self.kind = np.uint8 if self.symbols < 254 else np.uint16 if self.symbols < 65534 else np.uint32
        # the run ends with the two fillings, which equal no symbol and not each other
        self.codes = np.append(codes, [self.symbols, self.symbols + 1]).astype(self.kind)
        self._counts: np.ndarray | None = None

    def counts(self) -> np.ndarray:
        """How often each string has each symbol."""
        if self._counts is None:
            n = np.bincount(np.repeat(np.arange(len(self.words)), self.length) * self.symbols + self.codes[:-2], minlength=len(self.words) * self.symbols)
            self._counts = n.reshape(len(self.words), self.symbols).astype(np.uint8 if n.max(initial=0) < 256 else np.uint32)
        return self._counts

    def shared(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Symbols that the strings number ``a`` and ``b`` have in common, repeats counted."""
        n = self.counts()
        out = np.zeros(len(a), np.int64)
        for k in range(0, len(a), 8192):
            out[k : k + 8192] = np.minimum(n[a[k : k + 8192]], n[b[k : k + 8192]]).sum(1, dtype=np.int64)
        return out

    def _rows(self, which: np.ndarray, wide: int, fill: int, backwards: bool) -> np.ndarray:
        """Symbols down, strings across."""
        at = np.arange(wide)[::-1, None] if backwards else np.arange(wide)[:, None]
        return self.codes[np.where(at < self.length[which], self.start[which] + at, len(self.codes) - 2 + fill)]

    def local_scores(self, a: np.ndarray, b: np.ndarray, s: Scoring) -> np.ndarray:
        """Local alignment scores of the strings number ``a`` and ``b``; equal pairs are aligned once."""
        swap = self.length[a] > self.length[b]
        short, long = np.where(swap, b, a), np.where(swap, a, b)
        pairs, back = np.unique(short * len(self.words) + long, return_inverse=True)
        short, long = np.divmod(pairs, len(self.words)) if len(pairs) else (short, long)
        out = s.match * self.length[short]
        inside = (short == long) | (self.length[short] == 0)
        # of two short strings the alignment itself is as fast
        long_ones = np.flatnonzero(~inside & (self.length[long] > LOOKED_AT))
        inside[long_ones] = [self.words[u] in self.words[v] for u, v in zip(short[long_ones].tolist(), long[long_ones].tolist(), strict=True)]
        todo = np.flatnonzero(~inside)
        for part in _blocks(self.length[short[todo]], self.length[long[todo]]):
            out[todo[part]] = self._diagonals(short[todo[part]], long[todo[part]], s)
        return out[back]

    def _diagonals(self, a: np.ndarray, b: np.ndarray, s: Scoring) -> np.ndarray:
        """A block of pairs by anti-diagonals: a step is one pass over symbols down and pairs across, without a loop to the right.

        Cells hold the score plus ``floor``, so that no unsigned cell falls below nothing.
        """
        m, n = int(self.length[a].max()), int(self.length[b].max())
        x, y = self._rows(a, m, 0, False), self._rows(b, n, 1, True)
        floor, gain = max(-s.mismatch, s.gap), s.match - s.mismatch
        top = floor + s.match * m + gain
        kind = np.uint8 if top < 256 else np.uint16 if top < 65536 else np.int64
        h, h1, h2 = (np.full((m + 1, len(a)), floor, kind) for _ in range(3))
        best, floors = (np.full((m + 1, len(a)), floor, kind) for _ in range(2))
        spare, equal = np.empty((m + 1, len(a)), kind), np.empty((m + 1, len(a)), np.bool_)
        for d in range(2, m + n + 1):
            lo, hi = max(1, d - n), min(m, d - 1)
            c, t, e = h[lo : hi + 1], spare[: hi - lo + 1], equal[: hi - lo + 1]
            np.equal(x[lo - 1 : hi], y[n - d + lo : n - d + hi + 1], out=e)
            np.multiply(e.view(np.uint8), kind(gain), out=t, dtype=kind)
            np.add(t, h2[lo - 1 : hi], out=t)
            np.maximum(h1[lo - 1 : hi], h1[lo : hi + 1], out=c)
            if s.gap == -s.mismatch:
                np.maximum(c, t, out=c)
                np.subtract(c, kind(s.gap), out=c)
            else:
                np.subtract(c, kind(s.gap), out=c)
                np.subtract(t, kind(-s.mismatch), out=t)
                np.maximum(c, t, out=c)
            np.maximum(c, floors[: hi - lo + 1], out=c)  # an array: with a number it takes ten times as long
            np.maximum(best[lo : hi + 1], c, out=best[lo : hi + 1])
            h, h1, h2 = h2, h, h1
        return best.max(0).astype(np.int64) - floor


def is_plain(s: Scoring, local: bool = True) -> bool:
    """Whether the fast kernel holds: a match is worth something, all else costs or is free, gaps are linear."""
    return local and s.subst is None and s.gap_extend is None and s.mismatch <= 0 <= s.gap and s.match > 0


def score_pairs(a: Sequence[str], b: Sequence[str], s: Scoring = Scoring(), local: bool = True, block: int = 512) -> np.ndarray:
    """Alignment scores of pairs; like lengths are worked on together."""
    if is_plain(s, local):
        both = Strings([*a, *b])
        return both.local_scores(both.index[: len(a)], both.index[len(a) :], s)
    out = np.zeros(len(a), np.int64)
    plain = local and s.subst is None and s.mismatch <= 0 <= s.gap and s.match > 0
    todo = []
    for i, (u, v) in enumerate(zip(a, b, strict=True)):
        if len(u) > len(v) and s.subst is None:
            u, v = v, u
        if plain and (not u or u in v):
            out[i] = s.match * len(u)
        else:
            todo.append((len(v), len(u), i, u, v))
    todo.sort(key=lambda t: (t[0], t[1]))
    for k in range(0, len(todo), block):
        part = todo[k : k + block]
        out[[t[2] for t in part]] = _block([t[3] for t in part], [t[4] for t in part], s, local)
    return out


def similarity(score: np.ndarray, a: Sequence[str], b: Sequence[str], match: int = 2, empty: str = "zero") -> np.ndarray:
    """Score over ``match`` times the shorter length; empty sides give 0, NaN (``skip``), or 1 if both are (``both_one``)."""
    short = np.array([min(len(u), len(v)) for u, v in zip(a, b, strict=True)], np.float64)
    out = np.divide(score, match * short, out=np.zeros(len(short)), where=short > 0)
    if empty == "skip":
        out[short == 0] = np.nan
    elif empty == "both_one":
        out[[not u and not v for u, v in zip(a, b, strict=True)]] = 1.0
    return out


def matrix(a: str, b: str, s: Scoring = Scoring()) -> np.ndarray:
    """The whole score matrix: ``b`` down, ``a`` across."""
    h = np.zeros((len(b) + 1, len(a) + 1), np.int64)
    weight = s.subst or (lambda c, d: s.match if c == d else s.mismatch)
    for i, d in enumerate(b, 1):
        for j, c in enumerate(a, 1):
            h[i, j] = max(0, h[i - 1, j - 1] + weight(c, d), h[i - 1, j] - s.gap, h[i, j - 1] - s.gap)
    return h


def alignment(a: str, b: str, s: Scoring = Scoring(), trace: str = "predecessor") -> tuple[str, str, str]:
    """Gapped strings and operations (m match or mismatch, d down, i right) of one best local alignment.

    ``predecessor`` follows the recurrence backwards; ``greedy`` steps to the largest neighbour.  Ties
    go diagonal, down, right in both.
    """
    h = matrix(a, b, s)
    weight = s.subst or (lambda c, d: s.match if c == d else s.mismatch)
    i, j = np.unravel_index(int(h.argmax()), h.shape)
    x, y, ops = [], [], []
    while h[i, j] > 0 and i and j:
        if trace == "greedy":
            near = ((h[i - 1, j - 1], 2, "m"), (h[i - 1, j], 1, "d"), (h[i, j - 1], 0, "i"))
            op = max(near)[2]
        elif h[i, j] == h[i - 1, j - 1] + weight(a[j - 1], b[i - 1]):
            op = "m"
        elif h[i, j] == h[i - 1, j] - s.gap:
            op = "d"
        else:
            op = "i"
        x.append("-" if op == "d" else a[j - 1])
        y.append("-" if op == "i" else b[i - 1])
        ops.append(op)
        i, j = i - (op != "i"), j - (op != "d")
    return "".join(reversed(x)), "".join(reversed(y)), "".join(reversed(ops))
