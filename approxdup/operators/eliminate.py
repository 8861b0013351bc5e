"""Groups of duplicate pairs, survivors, removal and merging."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..cluster import connected


def group_pairs(pairs: DataFrame, grouping: str = "closure", by: str | None = None) -> DataFrame:
    """(record_id, group_id) of every record in a pair.

    ``closure``: connected components, named by the least id.  ``star``: each later record joins the
    group of the best-scored record it matched (ties to the smaller id); a matched record that itself
    joined elsewhere keeps its own place, so stars do not chain.

    ``by``: a column whose values are tables of pairs of their own; it comes along.
    """
    keys = [by] if by else []
    if grouping == "closure":
        return connected(pairs, "id1", "id2", by=by).select(*keys, F.col("node").alias("record_id"), F.col("root").alias("group_id"))
    joined = pairs.groupBy(*keys, F.col("id2").alias("record_id")).agg(F.min_by("id1", F.struct(-F.col("score"), F.col("id1"))).alias("group_id"))
    heads = joined.select(*keys, F.col("group_id").alias("record_id")).distinct().join(joined.select(*keys, "record_id"), [*keys, "record_id"], "left_anti")
    return joined.unionByName(heads.withColumn("group_id", F.col("record_id")))


def group_lists(groups: DataFrame) -> DataFrame:
    return groups.groupBy("group_id").agg(F.array_sort(F.collect_list("record_id")).alias("members"))


def survivor_order(survivor: str, id: str = "record_id", year: str = "year", recency: str | None = None, columns: list[str] | None = None) -> list[Column]:
    """Ordering whose first row of a group stays; ties go to the smallest id."""
    tie = F.col(id).asc()
    if survivor == "max_year":
        return [F.col(year).desc_nulls_last(), tie]
    if survivor == "first":
        return [F.col("seq").asc_nulls_last(), tie]
    if survivor == "complete":
        filled = sum((F.when(F.col(c).isNotNull() & (F.col(c).cast("string") != ""), 1).otherwise(0) for c in columns or []), F.lit(0))
        return [filled.desc(), tie]
    if survivor == "quality":
        return [F.col("quality").desc_nulls_last(), tie]
    if survivor == "latest":
        return [F.col(recency).desc_nulls_last(), tie]
    raise ValueError(survivor)


def rank_members(records: DataFrame, groups: DataFrame, order: list[Column], id: str = "record_id") -> DataFrame:
    """groups with each member's place in its group; ``records`` needs the ordering's columns only."""
    w = Window.partitionBy("group_id").orderBy(*order)
    return groups.join(records, id).withColumn("place", F.row_number().over(w))


def removed(records: DataFrame, groups: DataFrame, survivor: str = "max_year", **kw) -> DataFrame:
    """(removed_id, survivor_id): every member but the one that stays."""
    ranked = rank_members(records, groups, survivor_order(survivor, **kw))
    best = F.first("record_id").over(Window.partitionBy("group_id").orderBy("place"))
    return ranked.withColumn("survivor_id", best).where("place > 1").select(F.col("record_id").alias("removed_id"), "survivor_id")


def clean(records: DataFrame, gone: DataFrame, id: str = "record_id") -> DataFrame:
    """``records`` without the removed ids: the only step that moves the full width."""
    return records.join(gone.select(F.col("removed_id").alias(id)), id, "left_anti")


def merge_groups(records: DataFrame, groups: DataFrame, rules: dict[str, str]) -> DataFrame:
    """One record of each group out of all members: rules are longest, mode, max, min or union (arrays)."""
    j = records.join(groups, "record_id")
    aggs = []
    for col, rule in rules.items():
        c = F.col(col)
        agg = {
            "longest": lambda c=c: F.max_by(c, F.struct(F.length(c), c)),
            "mode": lambda c=c: F.mode(c, True),
            "max": lambda c=c: F.max(c),
            "min": lambda c=c: F.min(c),
            "union": lambda c=c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c)))),
        }[rule]()
        aggs.append(agg.alias(col))
    return j.groupBy("group_id").agg(F.count(F.lit(1)).alias("members"), *aggs)
