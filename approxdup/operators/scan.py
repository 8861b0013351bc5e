"""Scan of ordered records with a bounded priority queue, serial in meaning and parallel in execution.

Each range partition (chunk) is scanned in one pass from an incoming queue.  The first guess of that
queue comes from the last rows of the chunk before; the outgoing queue of every chunk is then compared
with the next one's guess, and only chunks whose guess was wrong are scanned again, up to where their
queue is what it was before.  A chunk depends on its rows and its incoming queue alone, so when all
guesses hold the result is that of one serial scan over the table.
"""

from __future__ import annotations

import json
from bisect import bisect_left
from collections import deque
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..config import FIELDS, MatchConfig, QueueConfig
from ..runtime import staged
from .criteria import Matcher, Packed, Record, matches

STATS = ("records", "comparisons", "field_alignments", "dp_cells", "pushes", "evictions", "skips", "hits")
PAIR_COLUMNS = ["id1", "id2", "seq1", "seq2", "s_key", "s_author", "s_title", "s_proceeding", "s_year", "score"]
_OUT = pa.schema(
    [("kind", pa.string()), ("setting", pa.int32()), ("chunk_id", pa.int32()), ("segment", pa.int32()), ("id1", pa.int64()), ("id2", pa.int64()), ("seq1", pa.int64()), ("seq2", pa.int64())]
    + [(f"s_{f}", pa.float64()) for f in FIELDS] + [("s_year", pa.int32()), ("score", pa.float64())]
    + [(s, pa.int64()) for s in STATS] + [("state", pa.string()), ("came_from", pa.string()), ("went_to", pa.string())]
)
OUT = ("kind string, setting int, chunk_id int, segment int, id1 long, id2 long, seq1 long, seq2 long, s_key double, s_author double, s_title double, s_proceeding double, s_year int, score double, "
       + ", ".join(f"{s} long" for s in STATS) + ", state string, came_from string, went_to string")
REHEARSALS = 2
STEP = 96  # records looked ahead when a pair is missing later on
WALKS = 4  # goes over all coming records, after which those still asking for unknown pairs are taken in runs of WALKED
WALKED = 1024
SEGMENT = 1024  # rows after which a chunk notes its queue, so that a second scan can stop where nothing changes any more
AHEAD = 8192  # most records whose pairs are judged together, before the queue asks for them
AHEAD_PAIRS = 80_000  # so many pairs at about, however long the queue
SETTLED = 10  # queue lengths of warm-up rows after which a guessed queue has nearly always become the serial one


class Entry:
    """A place in the queue: a record, or the latest representatives of a cluster."""

    __slots__ = ("cluster", "members")

    def __init__(self, members: list[Record], cluster: int | None) -> None:
        self.members, self.cluster = members, cluster


class Ahead:
    """Pairs of coming records, judged before queues ask for them.

    Scans of the same rows that differ in their queues or thresholds share one: it judges at the least
    of their thresholds, and each scan takes the scores that reach its own.  Aligned fields and cells
    are those of that judgement.
    """

    def __init__(self, matcher: Matcher) -> None:
        self.matcher = matcher
        self.at: dict[int, int] = {}  # place in the line by object: ``held`` keeps all of them until the next call
        self.near: dict[int, dict[int, tuple]] = {}  # place -> matches among the places from ``low`` on, all of which were judged
        self.low: list[int] = []
        self.start: list[int] = []
        self.work: tuple[list[int], list[int]] = [], []  # aligned fields and cells of those pairs, a run for each place
        self.far: dict[tuple[int, int], tuple] = {}
        self.held: list[Record] = []
        self.ids: set[int] = set()
        self.wide: dict[int, dict[int, tuple]] = {}  # as ``near`` for pairs before ``low`` that walks have asked for
        self.codes, self.codes_work = np.empty(0, np.int64), np.empty((2, 0), np.int64)  # those pairs, sorted, and their fields and cells
        self.known: set[int] = set()  # those pairs again

    def expect(self, scans: list[QueueScan], coming: list[Record]) -> None:
        """Judge in a few goes the pairs that the queues of ``scans`` will ask for when ``coming`` is fed.

        Whether two records match does not depend on the queue, so this changes no result.  First come
        the pairs of a queue without matches; then the feed is rehearsed, taking unknown pairs for
        unmatched, and what was asked for is judged.  Where a pair is still missing when it is asked for,
        the next few records are rehearsed again from there.
        """
        self.line_up(scans, coming)
        for s in scans:
            s._rehearse(self.coming)

    def line_up(self, scans: list[QueueScan], coming: list[Record]) -> None:
        """Judge the pairs that queues without matches will ask for."""
        before = sorted({id(m): m for s in scans for e in s.queue for m in e.members}.values(), key=lambda m: m.seq)
        self.held = line = [*before, *coming]
        self.at, self.near, self.far = {id(r): i for i, r in enumerate(line)}, {}, {}
        packed, n = Packed(line), len(before)
        place = np.arange(n, len(line))
        low = np.maximum(0, place - max(s.cfg.most for s in scans))
        start = np.cumsum(place - low) - (place - low)
        right = np.repeat(place, place - low)
        left = np.arange(len(right)) - np.repeat(start - low, place - low)
        found, aligned, cells = self.matcher.judge_numbers(packed, left, right)
        for k, got in found.items():
            self.near.setdefault(int(right[k]), {})[int(left[k])] = got
        self.low, self.start = [*[0] * n, *low.tolist()], [*[0] * n, *start.tolist()]
        self.work = aligned.tolist(), cells.tolist()
        self.packed, self.coming, self.ids = packed, n, {r.id for r in coming}
        self.lows, self.starts, self.near_work = low, start, np.stack([aligned, cells])
        self.wide, self.known, self.codes, self.codes_work = {}, set(), np.empty(0, np.int64), np.empty((2, 0), np.int64)
        for s in scans:
            s.places = [self.at[id(e.members[0])] for e in s.queue]
            s.ids = {e.members[0].id for e in s.queue}
            s.walked = None

    def unknown(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Which of these pairs no one has judged."""
        far = np.flatnonzero(left < self.lows[right - self.coming])
        code = right[far] * len(self.held) + left[far]
        at = np.searchsorted(self.codes, code)
        return far[self.codes[np.minimum(at, len(self.codes) - 1)] != code] if len(self.codes) else far

    def judge_wide(self, left: np.ndarray, right: np.ndarray) -> None:
        found, aligned, cells = self.matcher.judge_numbers(self.packed, left, right)
        for k, got in found.items():
            self.wide.setdefault(int(right[k]), {})[int(left[k])] = got
        new = right * len(self.held) + left
        self.known.update(new.tolist())
        codes = np.append(self.codes, new)
        order = np.argsort(codes, kind="stable")
        self.codes, self.codes_work = codes[order], np.hstack([self.codes_work, np.stack([aligned, cells])])[:, order]

    def work_of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Fields aligned and cells of judged pairs."""
        low, out = self.lows[right - self.coming], np.zeros((2, len(left)), np.int64)
        near = left >= low
        out[:, near] = self.near_work[:, (self.starts[right - self.coming] + left - low)[near]]
        out[:, ~near] = self.codes_work[:, np.searchsorted(self.codes, (right * len(self.held) + left)[~near])]
        return out


@dataclass
class Walked:
    """What came of feeding the coming records to a scan: sums up to each of them, and the matches of those that match."""

    line: np.ndarray  # places of the queue before, then of all that went into it
    pushed: np.ndarray
    compared: np.ndarray
    evicted: np.ndarray
    aligned: np.ndarray
    cells: np.ndarray
    hits: list[int]
    found: dict[int, list[tuple[int, tuple]]]


class QueueScan:
    """The scan itself; entry 0 of ``queue`` has the highest priority."""

    def __init__(self, queue_cfg: QueueConfig, match_cfg: MatchConfig, ahead: Ahead | None = None) -> None:
        self.cfg, self.match = queue_cfg, match_cfg
        self.ahead = ahead or Ahead(Matcher(match_cfg))
        self.matcher = self.ahead.matcher
        self.stricter = match_cfg.threshold > self.matcher.cfg.threshold
        self.queue: list[Entry] = []
        # entries of one record each, never moved: places in the line and ids of the queue say all of it
        self.plain = queue_cfg.membership == "identity" and queue_cfg.on_match == "all" and queue_cfg.entry == "record" and not queue_cfg.promote
        self.places: list[int] = []
        self.ids: set[int] = set()
        self.asked: list[tuple[Record, Record]] | None = None
        self.walked: Walked | None = None
        self.stats = dict.fromkeys(STATS, 0)

    def expect(self, coming: list[Record]) -> None:
        self.ahead.expect([self], coming)

    def _rehearse(self, first: int) -> None:
        """Feed a copy of this scan with the records from place ``first`` on and judge together what it asks for."""
        ahead = self.ahead
        for step in range(REHEARSALS if first == ahead.coming else 1):
            trial = QueueScan.__new__(QueueScan)
            trial.__dict__ |= self.__dict__ | {"stats": dict.fromkeys(STATS, 0), "asked": [], "places": [*self.places], "ids": {*self.ids}}
            trial.queue = [Entry(list(e.members), e.cluster) for e in self.queue]
            for r in ahead.held[first : len(ahead.held) if first == ahead.coming else first + STEP]:
                trial.feed(r)
            if not trial.asked:
                break
            pairs = [(ahead.at[id(o)], ahead.at[id(r)]) for r, o in trial.asked]
            found, aligned, cells = self.matcher.judge_numbers(ahead.packed, *np.array(pairs).T)
            ahead.far |= {p: (found.get(k), f, c) for k, (p, f, c) in enumerate(zip(pairs, aligned.tolist(), cells.tolist(), strict=True))}

    def _reached(self, got: tuple | None) -> bool:
        return got is not None and (not self.stricter or matches(got[0], self.match))

    def _beyond(self, i: int, places: list[int]) -> list[tuple | None]:
        """What is known of the pairs of place ``i`` with ``places`` before ``low``: (match or None, fields, cells), or None."""
        far = self.ahead.far
        beyond = [far.get((j, i)) for j in places]
        if self.asked is None and self.cfg.on_match == "all" and None in beyond:
            self._rehearse(i)  # the rehearsals have gone another way by now: look ahead again from here
            beyond = [far.get((j, i)) for j in places]
        if self.asked is None:
            self.stats["field_alignments"] += sum(got[1] for got in beyond if got)
            self.stats["dp_cells"] += sum(got[2] for got in beyond if got)
        return beyond

    def _count_near(self, i: int, places: list[int]) -> None:
        base = self.ahead.start[i] - self.ahead.low[i]
        aligned, cells = self.ahead.work
        self.stats["field_alignments"] += sum([aligned[base + j] for j in places])
        self.stats["dp_cells"] += sum([cells[base + j] for j in places])

    def _fresh(self, r: Record, others: list[Record], numbers: list[int]) -> list[tuple[int, tuple[float, list[float]]]]:
        """Those of ``others`` that match, judged now, under their ``numbers``; a rehearsal asks for them only."""
        if self.asked is not None:
            self.asked += [(r, o) for o in others]
            return []
        new = []
        for k, (got, aligned, cells) in zip(numbers, self.matcher.judge([(r, o) for o in others]), strict=True):
            self.stats["field_alignments"] += aligned
            self.stats["dp_cells"] += cells
            if self._reached(got):
                new.append((k, got))
        return new

    def _judge(self, r: Record, others: list[Record]) -> list[tuple[int, tuple[float, list[float]]]]:
        """(number, (score, similarities)) of those ``others`` that match."""
        i = self.ahead.at.get(id(r))
        if i is None:
            return self._fresh(r, others, list(range(len(others))))
        places = [self.ahead.at[id(o)] for o in others]
        low, near = self.ahead.low[i], self.ahead.near.get(i, {})
        out = [(k, near[j]) for k, j in enumerate(places) if j in near and self._reached(near[j])] if near else []
        if self.asked is None:
            self._count_near(i, [j for j in places if j >= low])
        far = [k for k, j in enumerate(places) if j < low]
        if not far:
            return out
        beyond = self._beyond(i, [places[k] for k in far])
        out += [(k, got[0]) for k, got in zip(far, beyond, strict=True) if got and self._reached(got[0])]
        left = [k for k, got in zip(far, beyond, strict=True) if not got]
        if left:
            out += self._fresh(r, [others[k] for k in left], left)
        return sorted(out, key=lambda x: x[0])

    def _feed_by_place(self, r: Record, i: int) -> list[tuple[Record, float, list[float]]]:
        """``feed`` where the queue is ``places``, falling: only pairs judged as matches and those before ``low`` are looked at."""
        stats, places = self.stats, self.places
        stats["records"] += 1
        if r.id in self.ids:
            stats["skips"] += 1
            return []
        n = len(places)
        stats["comparisons"] += n
        low, near, out = self.ahead.low[i], self.ahead.near.get(i), []
        if near:
            held = {*places}
            out = [(places.index(j), got) for j, got in near.items() if j in held and self._reached(got)]
        k = n
        while k and places[k - 1] < low:
            k -= 1
        if self.asked is None:
            self._count_near(i, places[:k])
        if k < n:
            beyond = self._beyond(i, places[k:])
            out += [(k + x, got[0]) for x, got in enumerate(beyond) if got and self._reached(got[0])]
            left = [k + x for x, got in enumerate(beyond) if not got]
            if left:
                out += self._fresh(r, [self.queue[x].members[0] for x in left], left)
        if out:
            stats["hits"] += len(out)
            return [(self.queue[x].members[0], *got) for x, got in sorted(out, key=lambda x: x[0])]
        self.queue.insert(0, Entry([r], r.cluster))
        places.insert(0, i)
        self.ids.add(r.id)
        stats["pushes"] += 1
        if n + 1 > self.cfg.most:
            self.ids.discard(self.queue.pop().members[0].id)
            places.pop()
            stats["evictions"] += 1
        return []

    def walk(self) -> bool:
        """Take all coming records at once, as feeding one after another would; False where only that will do.

        A queue of single records that never move holds the last ``most`` records that matched nothing, so
        only those with a judged match are looked at one by one.  Pairs that are asked for and were not
        judged are judged together, and the walk goes on from the first record that asked for one.
        """
        ahead = self.ahead
        n, end = ahead.coming, len(ahead.held)
        if not self.plain or len(self.ids | ahead.ids) < len(self.ids) + end - n:
            return False
        own = np.array(self.places[::-1], np.int64)
        hits: list[int] = []
        found: dict[int, list[tuple[int, tuple]]] = {}
        at, goes, guess, before = n, 0, True, True
        reach = {True: float(WALKED), False: float(WALKED)}  # how far a go has come lately after one that guessed or did not
        while at < end:
            to = end if goes < WALKS else min(end, at + WALKED)
            self._match_places(at, to, own, hits, found, guess)
            left, right = self._asked_for(at, to, own, hits)
            new = ahead.unknown(left, right)
            if not len(new):
                at = to
                continue
            ahead.judge_wide(left[new], right[new])
            came, at, goes = at, int(right[new].min()), goes + 1
            reach[before] += 0.3 * (at - came - reach[before])
            before, guess = guess, (reach[True] >= reach[False]) != (goes % 16 == 0)  # now and then the other way
            k = bisect_left(hits, at)
            for i in hits[k:]:
                del found[i]
            del hits[k:]
        left, right = self._asked_for(n, end, own, hits)
        free = self._free(end, hits)
        total = lambda x: np.append(0, np.cumsum(x)).astype(np.int64)
        compared = np.bincount(right - n, minlength=end - n)
        aligned, cells = (np.bincount(right - n, w, end - n) for w in ahead.work_of(left, right))
        line = np.append(own, n + np.flatnonzero(free))
        self.walked = Walked(line, total(free), total(compared), total(free & (compared == self.cfg.most)), total(aligned), total(cells), hits, found)
        return True

    def _free(self, end: int, hits: list[int]) -> np.ndarray:
        """Which of the coming records before place ``end`` match nothing."""
        out = np.ones(end - self.ahead.coming, np.bool_)
        out[np.array(hits, np.int64) - self.ahead.coming] = False
        return out

    def _match_places(self, at: int, to: int, own: np.ndarray, hits: list[int], found: dict, guess: bool) -> None:
        """Add to ``hits`` and ``found`` the places from ``at`` to before ``to`` that match one in the queue, by the judged pairs.

        With ``guess`` a place with pairs not judged yet and a match among the latest that matched something
        themselves is taken to match as they did, until its pairs are judged: the queue then stays near
        the true one.
        """
        ahead, size = self.ahead, len(self.ahead.held)
        near, wide, n = ahead.near, ahead.wide, ahead.coming
        free = n + np.flatnonzero(self._free(at, hits))
        queue, matched = deque(np.append(own, free).tolist(), maxlen=self.cfg.most), {*hits}
        for i in range(at, to):
            some, more = near.get(i), wide.get(i)
            if not some and not more:
                queue.append(i)
                continue
            known = {**(some or {}), **(more or {})}
            mine = [(j, known[j]) for j in reversed(queue) if j in known and self._reached(known[j])]
            if mine or guess and any(j in matched and self._reached(got) for j, got in known.items()) and any(j < ahead.lows[i - n] and i * size + j not in ahead.known for j in queue):
                hits.append(i)
                matched.add(i)
                found[i] = mine
            else:
                queue.append(i)

    def _asked_for(self, at: int, to: int, own: np.ndarray, hits: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """The pairs that the places from ``at`` to before ``to`` are compared in, latest first: places in the queue, places."""
        free = self._free(to, hits)
        line = np.append(own, self.ahead.coming + np.flatnonzero(free))
        rank = (len(own) + np.cumsum(free) - free)[at - self.ahead.coming :]
        turn = rank[:, None] - 1 - np.arange(self.cfg.most)
        there = turn >= 0
        return line[turn[there]], np.repeat(np.arange(at, to), there.sum(1))

    def take(self, lo: int, hi: int) -> list[tuple[Record, list[tuple[Record, float, list[float]]]]]:
        """Feed the coming records from number ``lo`` to before ``hi``: those that match, with their matches."""
        held, n, w = self.ahead.held, self.ahead.coming, self.walked
        if w is None:
            return [(r, found) for r in held[n + lo : n + hi] if (found := self.feed(r))]
        for name, sums in (("comparisons", w.compared), ("field_alignments", w.aligned), ("dp_cells", w.cells), ("pushes", w.pushed), ("evictions", w.evicted)):
            self.stats[name] += int(sums[hi] - sums[lo])
        self.stats["records"] += hi - lo
        hits = w.hits[bisect_left(w.hits, n + lo) : bisect_left(w.hits, n + hi)]
        self.stats["hits"] += sum(len(w.found[i]) for i in hits)
        last = len(w.line) - int(w.pushed[-1] - w.pushed[hi])
        self.places = w.line[max(0, last - self.cfg.most) : last][::-1].tolist()
        self.queue = [Entry([held[j]], held[j].cluster) for j in self.places]
        self.ids = {held[j].id for j in self.places}
        return [(held[i], [(held[j], *got) for j, got in w.found[i]]) for i in hits]

    def _known(self, r: Record) -> bool:
        if self.cfg.membership == "identity":
            return any(m.id == r.id for e in self.queue for m in e.members)
        if self.cfg.membership == "content":
            return any(m.fields == r.fields and m.year == r.year for e in self.queue for m in e.members)
        return r.cluster is not None and any(m.cluster == r.cluster for e in self.queue for m in e.members)

    def feed(self, r: Record) -> list[tuple[Record, float, list[float]]]:
        """Take the next record; the queued records it matches, best priority first."""
        if self.plain and (i := self.ahead.at.get(id(r))) is not None:
            return self._feed_by_place(r, i)
        self.stats["records"] += 1
        if self._known(r):
            self.stats["skips"] += 1
            return []
        found, hit_entries = [], []
        if self.cfg.on_match == "all":
            flat = [(e, m) for e in self.queue for m in e.members]
            self.stats["comparisons"] += len(flat)
            for k, got in self._judge(r, [m for _, m in flat]):
                e, m = flat[k]
                found.append((m, *got))
                if e not in hit_entries:
                    hit_entries.append(e)
        else:
            for e in self.queue:
                for m in e.members:
                    self.stats["comparisons"] += 1
                    got = self._judge(r, [m])
                    if got:
                        found.append((m, *got[0][1]))
                        hit_entries.append(e)
                        break
                if found:
                    break
        if found:
            self.stats["hits"] += len(found)
            e = hit_entries[0]
            if self.cfg.entry == "cluster":
                e.members = [r, *e.members][: self.cfg.representatives]
            if self.cfg.promote:
                self.queue.remove(e)
                self.queue.insert(0, e)
        else:
            self.queue.insert(0, Entry([r], r.cluster))
            self.stats["pushes"] += 1
            if len(self.queue) > self.cfg.most:
                self.queue.pop()
                self.stats["evictions"] += 1
        return found

    def state(self) -> str:
        return json.dumps([[[m.id, m.seq, list(m.fields), m.year, m.cluster] for m in e.members] for e in self.queue], ensure_ascii=True)

    def restore(self, state: str) -> None:
        self.queue = []
        for members in json.loads(state):
            rs = [Record(i, s, tuple(f), y, c) for i, s, f, y, c in members]
            self.queue.append(Entry(rs, rs[0].cluster))

    def reset_stats(self) -> None:
        self.stats = dict.fromkeys(STATS, 0)


def signature(state: str) -> str:
    return xxhash.xxh3_128_hexdigest(state)


def scans_of(settings: list[tuple[QueueConfig, MatchConfig]], which: Iterable[int]) -> dict[int, QueueScan]:
    """A scan for each of the settings numbered ``which``; those that differ in queue or threshold only judge their pairs together."""
    shared: dict[str, list[int]] = {}
    for k in which:
        shared.setdefault(repr(replace(settings[k][1], threshold=0.0)), []).append(k)
    out = {}
    for together in shared.values():
        ahead = Ahead(Matcher(min((settings[k][1] for k in together), key=lambda m: m.threshold)))
        out |= {k: QueueScan(*settings[k], ahead) for k in together}
    return out


def scan_chunks(settings: list[tuple[QueueConfig, MatchConfig]]):
    """Arrow operator over rows sorted by (chunk_id, seq): headers with incoming queues (seq -1), warm-up rows, the chunk.

    A chunk with headers is scanned by the settings that they name, one without by all settings.  A header
    also brings the queues that the scan before it had after each segment: where one is met again the
    rest of that scan holds, and this one stops.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk, rows, done, begun = None, [], 0, False
        scans: dict[int, QueueScan] = {}
        came_from: dict[int, str] = {}
        headers: dict[int, dict] = {}
        ahead = min(AHEAD, max(1024, AHEAD_PAIRS // max(q.most for q, _ in settings)))
        coming: list[tuple[Record, bool]] = []

        def begin() -> None:
            nonlocal begun
            begun = True
            scans.update(scans_of(settings, sorted(headers) or range(len(settings))))
            for k, header in headers.items():
                scans[k].restore(header["queue"])

        def note(k: int, segment: int) -> bool:
            """The end of a segment; whether the scan before was in the same state there."""
            went_to = signature(scans[k].state())
            rows.append({"kind": "stat", "setting": k, "chunk_id": chunk, "segment": segment, "went_to": went_to, **scans[k].stats})
            scans[k].reset_stats()
            return k in headers and headers[k]["marks"].get(str(segment)) == went_to

        def leave(k: int, segment: int, state: str) -> None:
            rows.append({"kind": "queue", "setting": k, "chunk_id": chunk, "segment": segment, "state": state, "came_from": came_from.get(k) or signature("[]"), "went_to": signature(state)})

        def feed() -> None:
            nonlocal done
            if not begun:
                begin()
            line, warm, groups = [r for r, _ in coming], sum(w for _, w in coming), {}
            for scan in scans.values():
                groups.setdefault(id(scan.ahead), []).append(scan)
            for together in groups.values():
                together[0].ahead.line_up(together, line)
                for scan in together:
                    if not scan.walk():
                        scan._rehearse(scan.ahead.coming)
            cuts = [warm, *range(warm + SEGMENT - done % SEGMENT, len(line), SEGMENT), len(line)]  # warm-up rows come first
            for k, scan in [*scans.items()]:
                scan.take(0, warm)
                if warm < len(line) and k not in came_from:
                    came_from[k] = signature(scan.state())
                    scan.reset_stats()
                for lo, hi in zip(cuts, cuts[1:], strict=False):
                    found, segment = scan.take(lo, hi), (done + lo - warm) // SEGMENT
                    rows.extend({"kind": "pair", "setting": k, "chunk_id": chunk, "segment": segment, "id1": m.id, "id2": r.id, "seq1": m.seq, "seq2": r.seq, "score": score, "s_year": int(sims[4])}
                                | {f"s_{f}": None if s != s else s for f, s in zip(FIELDS, sims, strict=False)} for r, matched in found for m, score, sims in matched)
                    if hi > lo and (done + hi - warm) % SEGMENT == 0 and note(k, segment):
                        leave(k, segment, headers[k]["end"])
                        del scans[k]
                        break
            done += len(line) - warm
            coming.clear()

        def end() -> None:
            nonlocal done, begun
            if chunk is None:
                return
            if coming or not begun:
                feed()
            for k, scan in scans.items():
                segment = max(0, done - 1) // SEGMENT
                if done % SEGMENT or not done:
                    note(k, segment)
                leave(k, segment, scan.state())
            for d in (scans, came_from, headers):
                d.clear()
            done, begun = 0, False

        for b in batches:
            cols = {n: b.column(i).to_pylist() for i, n in enumerate(b.schema.names)}
            for i in range(b.num_rows):
                c = cols["chunk_id"][i]
                if c != chunk:
                    end()
                    chunk = c
                if cols["header"][i] is not None:
                    headers[cols["setting"][i]] = json.loads(cols["header"][i])
                    continue
                if begun and not scans:  # what follows is known
                    continue
                r = Record(cols["record_id"][i], cols["seq"][i], tuple(cols[f][i] or "" for f in FIELDS), cols["year"][i], cols["cluster_id"][i])
                coming.append((r, cols["warm"][i]))
                if len(coming) >= (SEGMENT if headers else ahead):
                    feed()
                if len(rows) >= 4096:
                    yield pa.RecordBatch.from_pylist(rows, schema=_OUT)
                    rows.clear()
        end()
        if rows:
            yield pa.RecordBatch.from_pylist(rows, schema=_OUT)

    return run


@dataclass(frozen=True)
class ScanResult:
    pairs: DataFrame
    stats: DataFrame
    rounds: int
    scanned_chunks: int


def _compared(ordered: DataFrame) -> DataFrame:
    cols = ["chunk_id", "seq", "record_id", F.col("sort_key").alias("key"), F.col("author_text").alias("author"), "title", "proceeding", "year"]
    cluster = F.col("cluster_id").cast("long") if "cluster_id" in ordered.columns else F.lit(None).cast("long")
    return ordered.select(*cols, cluster.alias("cluster_id"), "next_chunk", "to_end")


def queue_scan(ordered: DataFrame, queue_cfg: QueueConfig = QueueConfig(), match_cfg: MatchConfig = MatchConfig(), stitch: str = "exact", warmup: int = 2, max_rounds: int = 50) -> ScanResult:
    """Pairs and scan statistics of ``ordered`` (from ``order_records``, which stores what it returns)."""
    scan = queue_scans(ordered, [(queue_cfg, match_cfg)], stitch, warmup, max_rounds)
    return replace(scan, pairs=scan.pairs.drop("setting"), stats=scan.stats.drop("setting"))


def queue_scans(ordered: DataFrame, settings: list[tuple[QueueConfig, MatchConfig]], stitch: str = "exact", warmup: int = 2, max_rounds: int = 50) -> ScanResult:
    """Scans of the same rows under several settings: pairs and statistics with ``setting``, the number in the list.

    ``stitch='exact'``: as one serial scan; after ``max_rounds`` the chunks left are finished one after
    another; ``warmup`` is the least warm-up in queue lengths, 0 for none.  ``stitch='none'``: every chunk starts with an empty queue.  A round is one job over the
    chunks whose incoming queue changed, each under the settings for which it did and up to the segment
    after which its queue is what it was before.  Which they are, and the queues handed on, is worked out on one row for each chunk and setting; only numbers of chunks
    come to the driver, and no plan grows with them.
    """
    rows = _compared(ordered)
    fields = [c for c in rows.columns if c not in ("next_chunk", "to_end")]
    none = [F.lit(None).cast("string").alias("header"), F.lit(None).cast("int").alias("setting")]
    plain = rows.select(*fields, F.lit(False).alias("warm"), *none)
    parts = max(1, (rows.agg(F.max("chunk_id")).first()[0] or 0) + 1)

    def scanned(source: DataFrame) -> DataFrame:
        dealt = source.repartitionById(parts, "chunk_id").sortWithinPartitions("chunk_id", "seq")
        return staged(dealt.mapInArrow(scan_chunks(settings), OUT), "scan")

    first = plain
    if stitch == "exact" and warmup:
        ends = rows.where(F.col("next_chunk").isNotNull() & (F.col("to_end") <= max(warmup, SETTLED) * max(q.size for q, _ in settings)))
        ends = ends.withColumn("chunk_id", F.col("next_chunk")).select(*fields, F.lit(True).alias("warm"), *none)
        first = plain.unionByName(ends)
    final = scanned(first)
    rounds, done = 1, final.where("kind = 'queue'").count()
    while stitch == "exact":
        by_chunk = Window.partitionBy("setting").orderBy("chunk_id")  # one row for each chunk
        queues = final.where("kind = 'queue'").select("setting", "chunk_id", "came_from", F.lag("went_to").over(by_chunk).alias("due"), F.lag("state").over(by_chunk).alias("handed"), F.col("state").alias("end"))
        wrong = queues.where("came_from <> due").select("setting", "chunk_id", "handed", "end")
        if rounds >= max_rounds:  # everything before the first is final: go on serially from there
            wrong = wrong.withColumn("nth", F.row_number().over(by_chunk)).where("nth = 1").drop("nth")
        wrong = staged(wrong, "wrong")
        again = wrong.count()
        if not again:
            break
        todo = F.broadcast(wrong.select("chunk_id").distinct())  # at most one number for each chunk
        blank = [F.lit(None).cast(t).alias(n) for n, t in plain.dtypes if n not in ("setting", "chunk_id", "seq", "warm", "header")]
        marks = final.where("kind = 'stat'").join(F.broadcast(wrong.select("setting", "chunk_id")), ["setting", "chunk_id"], "left_semi")
        marks = marks.groupBy("setting", "chunk_id").agg(F.map_from_entries(F.collect_list(F.struct("segment", "went_to"))).alias("marks"))  # of one chunk
        header = F.to_json(F.struct(F.col("handed").alias("queue"), "marks", "end")).alias("header")
        heads = wrong.join(marks, ["setting", "chunk_id"]).select("setting", "chunk_id", F.lit(-1).cast("long").alias("seq"), *blank, F.lit(False).alias("warm"), header)
        fresh = scanned(plain.join(todo, "chunk_id", "left_semi").unionByName(heads))
        redone = F.broadcast(fresh.where("kind = 'queue'").select("setting", "chunk_id", F.col("segment").alias("upto")))
        final = final.join(redone, ["setting", "chunk_id"], "left").where("upto is null or (kind <> 'queue' and segment > upto)").select(*fresh.columns).unionByName(fresh)
        rounds, done = rounds + 1, done + again
    pairs = final.where("kind = 'pair'").select("setting", "chunk_id", *PAIR_COLUMNS)
    stats = final.where("kind = 'stat'").groupBy("setting", "chunk_id").agg(*[F.sum(s).alias(s) for s in STATS])
    return ScanResult(pairs, stats, rounds, done)


def total_stats(stats: DataFrame) -> DataFrame:
    return stats.agg(F.count(F.lit(1)).alias("chunks"), *[F.coalesce(F.sum(s), F.lit(0)).alias(s) for s in STATS])
