"""Alignment as column functions, table functions and SQL names."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from .kernels import Scoring, alignment, matrix, score_pairs, similarity


def sw_score(a: Column, b: Column, scoring: Scoring = Scoring()) -> Column:
    """Best local alignment score; null if a side is null."""

    @F.pandas_udf("long")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series(score_pairs(u.fillna("").tolist(), v.fillna("").tolist(), scoring))

    return F.when(a.isNotNull() & b.isNotNull(), run(a, b))


def sw_similarity(a: Column, b: Column, scoring: Scoring = Scoring(), empty: str = "zero") -> Column:
    @F.pandas_udf("double")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        x, y = u.fillna("").tolist(), v.fillna("").tolist()
        return pd.Series(similarity(score_pairs(x, y, scoring), x, y, scoring.match, empty))

    return run(a, b)


def sw_score_sql(a: Column, b: Column, match: int = 2, mismatch: int = -1, gap: int = 1) -> Column:
    """The same score without Python: nested folds over character arrays, a row of the matrix as state.

    Interpreted row by row, so for short strings and small tables.
    """
    xs, ys = F.filter(F.split(a, ""), lambda c: c != ""), F.filter(F.split(b, ""), lambda c: c != "")
    start = F.struct(F.transform(F.sequence(F.lit(0), F.size(ys)), lambda _: F.lit(0)).alias("row"), F.lit(0).alias("best"))

    def step(state: Column, c: Column) -> Column:
        row = state["row"]
        first = F.struct(F.array(F.lit(0)).alias("row"), F.lit(0).alias("best"))

        def cell(acc: Column, j: Column) -> Column:
            diagonal = F.get(row, j) + F.when(F.get(ys, j) == c, F.lit(match)).otherwise(F.lit(mismatch))
            h = F.greatest(F.lit(0), diagonal, F.get(row, j + 1) - gap, F.element_at(acc["row"], -1) - gap)
            return F.struct(F.concat(acc["row"], F.array(h)).alias("row"), F.greatest(acc["best"], h).alias("best"))

        made = F.aggregate(F.sequence(F.lit(0), F.size(ys) - 1), first, cell)
        return F.struct(made["row"].alias("row"), F.greatest(state["best"], made["best"]).alias("best"))

    full = F.aggregate(xs, start, step, lambda s: s["best"])
    return F.when((F.size(xs) > 0) & (F.size(ys) > 0), full).when(a.isNotNull() & b.isNotNull(), F.lit(0))


def sw_matrix(a: Column, b: Column) -> Column:
    @F.pandas_udf("array<array<int>>")
    def run(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series([matrix(x or "", y or "").tolist() for x, y in zip(u, v, strict=True)])

    return run(a, b)


def sw_alignment(a: Column, b: Column, trace: str = "predecessor") -> Column:
    @F.pandas_udf("a string, b string, ops string")
    def run(u: pd.Series, v: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([alignment(x or "", y or "", trace=trace) for x, y in zip(u, v, strict=True)], columns=["a", "b", "ops"])

    return run(a, b)


def _align_table():
    @F.udtf(returnType="place int, a string, b string, op string")
    class Align:
        """One row for each aligned column of two strings."""

        def eval(self, a: str, b: str):
            x, y, ops = alignment(a or "", b or "")
            for i, (c, d, op) in enumerate(zip(x, y, ops, strict=True)):
                yield i, c, d, op

    return Align


def register(spark: SparkSession) -> None:
    """SQL names: sw_score(a, b), sw_similarity(a, b), global_score(a, b) and the table function align(a, b)."""

    @F.pandas_udf("long")
    def score(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series(score_pairs(u.fillna("").tolist(), v.fillna("").tolist()))

    @F.pandas_udf("double")
    def near(u: pd.Series, v: pd.Series) -> pd.Series:
        x, y = u.fillna("").tolist(), v.fillna("").tolist()
        return pd.Series(similarity(score_pairs(x, y), x, y))

    @F.pandas_udf("long")
    def whole(u: pd.Series, v: pd.Series) -> pd.Series:
        return pd.Series(score_pairs(u.fillna("").tolist(), v.fillna("").tolist(), local=False))

    spark.udf.register("sw_score", score)
    spark.udf.register("sw_similarity", near)
    spark.udf.register("global_score", whole)
    spark.udtf.register("align", _align_table())


def medoid_of(group_titles: Column, ids: Column) -> Column:
    """Id of the member most alike the others by mean alignment (grouped aggregate); ties to the smallest id."""

    @F.pandas_udf("long")
    def run(t: pd.Series, i: pd.Series) -> int:
        titles, names = t.fillna("").tolist(), i.tolist()
        k = len(titles)
        a = [titles[x] for x in range(k) for y in range(k)]
        b = [titles[y] for x in range(k) for y in range(k)]
        total = similarity(score_pairs(a, b), a, b).reshape(k, k).sum(1)
        return int(min(zip((-total).round(9).tolist(), names, strict=True))[1])

    return run(group_titles, ids)
