"""Embedding near-duplicates by an inverted multi-index.

Two codebooks, one for each half of the (unit) vectors, form a product grid of cells.  Every vector is
kept in its nearest cell and, as a query, visits cells in the order of the summed half distances, as
many as a calibration on bounded samples needs for the target recall; what it meets is verified by
the cosine in double precision.  Equal vectors are one member with a multiplicity.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import connected
from ..runtime import default_partitions, staged
from .simhash import _merge


@dataclass(frozen=True)
class IndexSpec:
    cosine: float = 0.9
    recall: float = 0.99
    """Aim for pairs just at the threshold, the hardest ones."""
    sample: int = 20_000
    """Vectors that the codebooks are fitted on, at least (a bounded sample by hash); all vectors are indexed."""
    most_sample: int = 200_000
    """The sample grows with the root of the number of vectors, so that cells keep their size, up to this."""
    cell_members: int = 12
    part_members: int = 20_000
    rounds: int = 8


@dataclass
class Grid:
    halves: tuple[np.ndarray, np.ndarray]
    offset: int
    visits: int = 1
    ranks: np.ndarray = field(default_factory=lambda: np.zeros((1, 2), np.int64))

    def distances(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        cut = unit.shape[1] // 2
        return tuple((c * c).sum(1) - 2.0 * (v @ c.T) for v, c in zip((unit[:, :cut], unit[:, cut:]), self.halves, strict=True))

    def visited(self, unit: np.ndarray) -> np.ndarray:
        """The ``visits`` nearest cells of each vector, nearest first.

        The t nearest sums of two sorted lists lie at ranks (a, b) with (a + 1)(b + 1) <= t: the
        frontier of the multi-sequence traversal, taken for a whole block of vectors at once.
        """
        first, second = self.distances(unit)
        one, two = np.argsort(first, 1, kind="stable"), np.argsort(second, 1, kind="stable")
        a, b = self.ranks[:, 0], self.ranks[:, 1]
        sums = np.take_along_axis(first, one, 1)[:, a] + np.take_along_axis(second, two, 1)[:, b]
        near = np.argsort(sums, 1, kind="stable")[:, : self.visits]
        cells = one[:, a] * len(self.halves[1]) + two[:, b]
        return (np.take_along_axis(cells, near, 1) + self.offset).astype(np.int64)

    def set_visits(self, visits: int) -> None:
        k1, k2 = len(self.halves[0]), len(self.halves[1])
        self.visits = visits = min(visits, k1 * k2)
        self.ranks = np.array([(a, b) for a in range(min(k1, visits)) for b in range(min(k2, visits // (a + 1)))], np.int64)


def _centres(x: np.ndarray, k: int, rounds: int) -> np.ndarray:
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(rounds):
        near = np.concatenate([np.argmin((c * c).sum(1) - 2.0 * (x[i : i + 2048] @ c.T), 1) for i in range(0, len(x), 2048)])
        n = np.bincount(near, minlength=k)
        s = np.stack([np.bincount(near, x[:, d], k) for d in range(x.shape[1])], 1) if x.shape[1] else np.zeros((k, 0))
        c = np.where(n[:, None] > 0, s / np.maximum(n, 1)[:, None], c)
    return c


def _unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    x = x / np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def sample_size(members: int, spec: IndexSpec) -> int:
    """Eight vectors for each centre of a codebook that gives cells of ``cell_members``, within the bounds."""
    return int(min(spec.most_sample, max(spec.sample, 8 * (members / spec.cell_members) ** 0.5)))


def fit(sample: np.ndarray, members: int, spec: IndexSpec, offset: int) -> Grid:
    """Codebooks for vectors of one length, and how many cells a query visits."""
    x = _unit(sample)
    k = int(np.clip(round((members / spec.cell_members) ** 0.5), 1, max(1, len(x) // 8)))
    cut = x.shape[1] // 2
    grid = Grid((_centres(x[:, :cut], k, spec.rounds), _centres(x[:, cut:], k, spec.rounds)), offset)
    rng = np.random.default_rng(0)
    a = x[np.linspace(0, len(x) - 1, min(len(x), 1500)).astype(int)]
    side = rng.normal(size=a.shape)
    side -= (side * a).sum(1, keepdims=True) * a
    norm = np.sqrt((side * side).sum(1, keepdims=True))
    side = np.divide(side, norm, out=np.zeros_like(side), where=norm > 1e-12)
    b = _unit(spec.cosine * a + (1 - spec.cosine**2) ** 0.5 * side)
    visits = 1
    while True:
        grid.set_visits(visits)
        va, vb = grid.visited(a), grid.visited(b)
        met = (va == vb[:, :1]).any(1) | (vb == va[:, :1]).any(1)
        if met.mean() >= spec.recall or grid.visits < visits:
            return grid
        visits *= 2


_ROUTED = pa.schema([("part", pa.int64()), ("kind", pa.int32()), ("id", pa.int64()), ("mult", pa.int64()), ("cell", pa.int64()), ("cells", pa.binary()), ("vec", pa.binary())])
ROUTED = "part long, kind int, id long, mult long, cell long, cells binary, vec binary"


def _route(grids: dict[int, Grid], busy: dict[int, int], parts: int, spec: IndexSpec):
    """Members to the part of their cell, queries to the parts of the cells they visit.

    Cells with one centre of the first half lie together, up to a quarter of a part, since a query
    visits many such: its vector travels once to each part.
    """

    def part_of(cell: np.ndarray, block: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            x = cell.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + block.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
            x ^= x >> np.uint64(29)
            x *= np.uint64(0xBF58476D1CE4E5B9)
        return ((x >> np.uint64(33)) % np.uint64(parts)).astype(np.int64)

    together = max(1, spec.part_members // (4 * spec.cell_members))

    def group_of(grid: Grid, cell: np.ndarray) -> np.ndarray:
        k = len(grid.halves[1])
        first, second = np.divmod(cell - grid.offset, k)
        return grid.offset + first * -(-k // together) + second // together

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in rows:
            for at in range(0, whole.num_rows, 512):
                rb = whole.slice(at, 512)
                ids, mult = rb.column(0).to_numpy(), rb.column(1).to_numpy()
                vectors = rb.column(2)
                dims = np.array([len(v) for v in vectors])
                out = []
                for d in np.unique(dims).tolist():
                    rows_ = np.flatnonzero(dims == d)
                    raw = np.array([vectors[i].as_py() for i in rows_.tolist()], np.float64)
                    visited = grids[d].visited(_unit(raw))
                    for i, v, cells in zip(rows_.tolist(), raw, visited, strict=True):
                        me, n, vec = int(ids[i]), int(mult[i]), v.tobytes()
                        home = int(cells[0])
                        blocks = busy.get(home, 1)
                        mine = np.array([me % blocks])
                        out.append((int(part_of(group_of(grids[d], cells[:1]), mine)[0]), 0, me, n, home, cells.tobytes(), vec))
                        if busy and (many := [c for c in cells.tolist() if c in busy]):
                            all_cells = np.concatenate([cells, *[np.full(busy[c] - 1, c) for c in many]])
                            block = np.concatenate([np.zeros(len(cells), np.int64), *[np.arange(1, busy[c]) for c in many]])
                        else:
                            all_cells, block = cells, np.zeros(len(cells), np.int64)
                        to = part_of(group_of(grids[d], all_cells), block)
                        order = np.argsort(to, kind="stable")
                        to, all_cells = to[order], all_cells[order]
                        cut = np.flatnonzero(np.diff(to)) + 1
                        for p, cs in zip(to[np.concatenate([[0], cut])].tolist(), np.split(all_cells, cut), strict=True):
                            out.append((p, 1, me, n, home, np.unique(cs).tobytes(), vec))
                if out:
                    cols = list(zip(*out, strict=True))
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, _ROUTED, strict=True)], schema=_ROUTED)

    return run


class _Part:
    """The members of one part by cell; queries are matched in blocks."""

    def __init__(self, rows: list[pa.RecordBatch]) -> None:
        t = pa.Table.from_batches(rows).combine_chunks() if rows else _ROUTED.empty_table()
        self.cell = t.column("cell").to_numpy()
        order = np.argsort(self.cell, kind="stable")
        t, self.cell = t.take(pa.array(order)), self.cell[order]
        self.id, self.mult = t.column("id").to_numpy(), t.column("mult").to_numpy()
        self.visits = [np.frombuffer(b, np.int64) for b in t.column("cells").to_pylist()]
        self.rows = [np.frombuffer(b, np.float64) for b in t.column("vec").to_pylist()]

    def match(self, q: pa.RecordBatch, cosine: float) -> Iterator[pa.RecordBatch]:
        """Counts (a, null, n) and a forest of links (a, b, null) between this part and the queries."""
        n = q.num_rows
        cells = [np.frombuffer(b, np.int64) for b in q.column("cells").to_pylist()]
        who, what = np.repeat(np.arange(n), [len(c) for c in cells]), np.concatenate(cells)
        order = np.argsort(what, kind="stable")
        who, what = who[order], what[order]
        ids, home, mult = q.column("id").to_numpy(), q.column("cell").to_numpy(), q.column("mult").to_numpy()
        vecs = [np.frombuffer(b, np.float64) for b in q.column("vec").to_pylist()]
        starts = np.flatnonzero(np.concatenate([[True], what[1:] != what[:-1]]))
        found_q, found_m = [], []
        for i, j in zip(starts.tolist(), [*starts[1:].tolist(), len(what)], strict=True):
            lo, hi = np.searchsorted(self.cell, what[i], "left"), np.searchsorted(self.cell, what[i], "right")
            if lo == hi:
                continue
            left = _unit(np.stack([vecs[k] for k in who[i:j].tolist()]))
            for m in range(lo, hi, 4096):
                right = _unit(np.stack(self.rows[m : min(m + 4096, hi)]))
                a, b = np.nonzero(left @ right.T >= cosine)
                keep = ids[who[i:j][a]] != self.id[m + b]
                found_q.append(who[i:j][a[keep]])
                found_m.append(m + b[keep])
        a = np.concatenate([np.empty(0, np.int64), *found_q]).astype(np.int64)
        b = np.concatenate([np.empty(0, np.int64), *found_m]).astype(np.int64)
        if not len(a):
            return
        # a pair that is met from both sides counts where the lesser id asks
        counted = ids[a] < self.id[b]
        for k in np.flatnonzero(~counted).tolist():
            counted[k] = home[a[k]] not in self.visits[b[k]]
        gain_q = np.bincount(a[counted], self.mult[b[counted]], n)
        gain_m = np.bincount(b[counted], mult[a[counted]], len(self.id))
        qs, ms = np.flatnonzero(gain_q), np.flatnonzero(gain_m)
        yield _gains(np.concatenate([ids[qs], self.id[ms]]), np.concatenate([gain_q[qs], gain_m[ms]]).astype(np.int64))
        names, at = np.unique(np.concatenate([ids[a], self.id[b]]), return_inverse=True)
        label = np.arange(len(names))
        _merge(label, at[: len(a)].copy(), at[len(a) :].copy())
        child = np.flatnonzero(label != np.arange(len(label)))
        yield pa.RecordBatch.from_arrays([pa.array(names[child]), pa.array(names[label[child]]), pa.nulls(len(child), pa.int64())], schema=_MET)


MET = "a long, b long, n long"
_MET = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("n", pa.int64())])


def _gains(ids: np.ndarray, n: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(ids), pa.nulls(len(ids), pa.int64()), pa.array(n)], schema=_MET)


def _meet(cosine: float):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, members, ready = None, [], None
        for whole in rows:
            parts, kinds = whole.column("part").to_numpy(), whole.column("kind").to_numpy()
            turn = np.flatnonzero((np.diff(parts) != 0) | (np.diff(kinds) != 0)) + 1
            for i, j in zip([0, *turn.tolist()], [*turn.tolist(), whole.num_rows], strict=True):
                if i == j:
                    continue
                if parts[i] != part:
                    part, members, ready = parts[i], [], None
                if kinds[i] == 0:
                    members.append(whole.slice(i, j - i))
                    continue
                ready = ready or _Part(members)
                for k in range(i, j, 2048):
                    yield from ready.match(whole.slice(k, min(2048, j - k)), cosine)

    return run


def near_vectors(rows: DataFrame, vec_id: str = "vec_id", embedding: str = "embedding", spec: IndexSpec = IndexSpec()) -> DataFrame:
    """One row per row of ``rows``: vec_id, n_links, component_id, kept.

    Null, empty, zero and non-finite vectors link with nothing, nor do vectors without an id (whose
    component is null and which are kept) or vectors of different lengths.  Equal rows are linked
    with each other.  Ids are long.
    """
    spark = rows.sparkSession
    good = F.forall(embedding, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    sound = F.col(embedding).isNotNull() & (F.size(embedding) > 0) & F.coalesce(good, F.lit(False)) & F.exists(embedding, lambda x: x != 0) & F.col(vec_id).isNotNull()
    base = rows.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).alias("e"), F.coalesce(sound, F.lit(False)).alias("sound"))
    keys = [F.xxhash64("e").alias("k1"), F.xxhash64(F.lit(1), "e").alias("k2")]  # the literal first: it seeds the second hash
    live = base.where("sound").select("vec_id", "e", *keys)
    members = staged(live.groupBy("k1", "k2").agg(F.min("vec_id").alias("id"), F.count(F.lit(1)).alias("mult"), F.first("e").alias("e")), "vectors")
    sizes = {r["d"]: r["n"] for r in members.groupBy(F.size("e").alias("d")).agg(F.count(F.lit(1)).alias("n")).collect()}
    grids: dict[int, Grid] = {}
    offset = 0
    for d, n in sorted(sizes.items()):
        size = sample_size(n, spec)
        share = min(1.0, size / n)
        chosen = members.where((F.size("e") == d) & ((F.col("k1") / 2.0**64 + 0.5) <= share)).orderBy("k1", "k2").select("e").limit(2 * size)
        found = chosen.toArrow()["e"].combine_chunks()  # in one order, so reruns fit the same grid
        sample = found.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, d)
        grids[d] = fit(sample if len(sample) else np.ones((1, d)), n, spec, offset)
        offset += len(grids[d].halves[0]) * len(grids[d].halves[1])
    total = sum(sizes.values())
    parts = max(default_partitions(spark), -(-total // spec.part_members))
    narrow = members.select("id", "mult", "e")
    busy = _busy(narrow, grids, spec)
    routed = narrow.mapInArrow(_route(grids, busy, parts, spec), ROUTED).repartition(parts, "part").sortWithinPartitions("part", "kind")
    met = staged(routed.mapInArrow(_meet(spec.cosine), MET), "met")
    gained = met.where("b is null").groupBy(F.col("a").alias("id")).agg(F.sum("n").alias("more"))
    comp = connected(met.where("b is not null").select("a", "b"))
    per = members.select("k1", "k2", "id", "mult").join(gained, "id", "left").join(comp, F.col("id") == F.col("node"), "left")
    per = per.select("k1", "k2", (F.coalesce("more", F.lit(0)) + F.col("mult") - 1).alias("n_links"), F.coalesce("root", "id").alias("component_id"))
    linked = live.select("vec_id", "k1", "k2").join(per, ["k1", "k2"]).select("vec_id", "n_links", "component_id")
    alone = base.where("not sound").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def _busy(members: DataFrame, grids: dict[int, Grid], spec: IndexSpec) -> dict[int, int]:
    """Blocks of the cells with more members than a part should hold: one in ``part_members`` rows at most."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rb in rows:
            homes = []
            for at in range(0, rb.num_rows, 2048):
                vectors = rb.column(2).slice(at, 2048)
                dims = np.array([len(v) for v in vectors])
                for d in np.unique(dims).tolist():
                    raw = np.array([vectors[i].as_py() for i in np.flatnonzero(dims == d).tolist()], np.float64)
                    first, second = grids[d].distances(_unit(raw))
                    homes.append(first.argmin(1) * len(grids[d].halves[1]) + second.argmin(1) + grids[d].offset)
            cells, n = np.unique(np.concatenate(homes), return_counts=True) if homes else (np.empty(0, np.int64), np.empty(0, np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(cells.astype(np.int64)), pa.array(n.astype(np.int64))], ["cell", "n"])

    found = members.mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).where(F.col("n") > spec.part_members)
    return {r["cell"]: -(-r["n"] // spec.part_members) for r in found.collect()}


def op2_vectors(spark, sf_dir: str) -> DataFrame:
    return near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding"))


#: all pairs by their cosine: what the index finds when it loses nothing
ORACLE = """WITH RECURSIVE v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
ok AS (SELECT * FROM v WHERE e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_cosine_similarity(a.e, b.e) >= 0.9),
r AS (SELECT a AS vec_id, b AS other FROM l UNION SELECT r.vec_id, l.b FROM r JOIN l ON l.a = r.other),
c AS (SELECT vec_id, least(vec_id, min(other)) AS component_id FROM r GROUP BY vec_id),
n AS (SELECT a AS vec_id, count(*) AS n_links FROM l GROUP BY a)
SELECT vec_id, coalesce(n_links, 0) AS n_links, coalesce(component_id, vec_id) AS component_id, (coalesce(component_id, vec_id) = vec_id) AS kept FROM v LEFT JOIN n USING (vec_id) LEFT JOIN c USING (vec_id)"""
