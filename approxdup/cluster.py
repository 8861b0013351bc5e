"""Connected components of link tables by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import discard, staged


def _least(pairs: DataFrame, by: list[str]) -> DataFrame:
    """``pairs`` (at, to) joined with the least neighbour of each ``at``, itself included."""
    least = pairs.groupBy(*by, "at").agg(F.min("to").alias("m")).select(*by, "at", F.least("at", "m").alias("m"))
    return pairs.join(least, [*by, "at"])


def _round(edges: DataFrame, by: list[str]) -> DataFrame:
    # every node hands its larger neighbours to its least one ...
    both = edges.select(*by, F.col("a").alias("at"), F.col("b").alias("to")).unionByName(edges.select(*by, F.col("b").alias("at"), F.col("a").alias("to")))
    large = _least(both, by).where("to > at").select(*by, F.col("to").alias("at"), F.col("m").alias("to")).where("at <> to").distinct()
    # ... then its smaller ones and itself
    small = _least(large, by)
    handed = small.select(*by, F.explode(F.array(F.struct(F.col("to").alias("b"), F.col("m").alias("a")), F.struct(F.col("at").alias("b"), F.col("m").alias("a")))).alias("e"))
    return handed.select(*by, "e.a", "e.b").where("a <> b").distinct()


def _mark(edges: DataFrame, by: list[str]) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64(*by, "a", "b"))).first())


def connected(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60, by: str | None = None) -> DataFrame:
    """(node, root): every node with an edge to another node, and the least node it reaches.

    Null ends and self loops are left out.  The state of a round is written to the shared folder, so
    lineage stays short; rounds grow with the logarithm of the longest chain.  No task holds a
    component: least neighbours are pre-aggregated and joined.  ``by``: a column whose values are link
    tables of their own, all worked out in the same rounds; it comes along.
    """
    keys = [by] if by else []
    now = edges.select(*keys, F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where(f"{a} is not null and {b} is not null and {a} <> {b}").distinct()
    now = staged(now, "edges")
    mark = _mark(now, keys)
    if mark[0] == 0:
        return now.select(*keys, F.col("b").alias("node"), F.col("a").alias("root"))
    for _ in range(max_rounds):
        last, now = now, staged(_round(now, keys), "edges")
        discard(last)
        before, mark = mark, _mark(now, keys)
        if before == mark:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(*keys, F.col("a").alias("node"), F.col("a").alias("root")).distinct()
    return now.select(*keys, F.col("b").alias("node"), F.col("a").alias("root")).unionByName(roots)
