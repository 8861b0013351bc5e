"""Bounded, repeatable samples of labelled documents."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import staged
from .langid import fold_of


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, folds: int, test_fold: int, most: int, doc_id: str = "doc_id", text: str = "text", rare_whole: bool = False) -> DataFrame:
    """(doc_id, text, y) of about ``most`` labelled documents outside the test fold, chosen by the hash of the id.

    Null ids and labels other than 0 and 1 are left out; where an id has several labels the greatest
    holds.  The labels kept are about ``most`` rows of two numbers, which bounds what is broadcast.
    With ``rare_whole`` the rarer label is kept whole up to half of ``most``, the other fills the rest,
    and a column ``times`` says for how many labelled documents a row stands.
    """
    known = labels.where(F.col(doc_id).isNotNull() & F.col(label).isin(0, 1) & (fold_of(F.col(doc_id), folds) != test_fold))
    known = known.groupBy(F.col(doc_id).alias("id")).agg(F.max(label).cast("int").alias("y"))
    place = F.xxhash64("id") / 2.0**64 + 0.5
    if rare_whole:
        size = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}
        rare = min((0, 1), key=lambda y: size.get(y, 0))
        few = min(size.get(rare, 0), most // 2)
        rates = {rare: min(1.0, few / max(1, size.get(rare, 0))), 1 - rare: min(1.0, (most - few) / max(1, size.get(1 - rare, 0)))}
        by_label = lambda f: F.when(F.col("y") == 1, F.lit(f(rates[1]))).otherwise(F.lit(f(rates[0])))
        chosen = known.where(place <= by_label(float)).withColumn("times", by_label(lambda r: 1.0 / max(r, 1e-9)))
    else:
        chosen = known.where(place <= min(1.0, most / max(1, known.count())))
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    return staged(rows.join(F.broadcast(chosen), F.col("doc_id") == F.col("id")).drop("id"), "labelled")
