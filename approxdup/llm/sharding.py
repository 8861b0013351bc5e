"""Stable sharding by jump consistent hashing.

The shard of a row depends on its key and the number of shards alone: there is no ring table, and
when one shard is appended a row either stays or moves into the new shard.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import default_partitions

# Fixed values of the published generator.
MULTIPLIER = 2862933555777941757
NULL_KEY = 0x9E3779B97F4A7C15
BUCKET_ROWS = 100_000


def jump_shards(keys: np.ndarray, shards: int) -> np.ndarray:
    """Jump consistent hash of 64-bit keys, all keys advancing together."""
    if shards < 1:
        raise ValueError("at least one shard is needed")
    state = keys.astype(np.uint64, copy=True)
    at = np.zeros(len(state), np.int64)
    live = np.arange(len(state))
    ahead = np.zeros(len(state), np.int64)
    while len(live):
        at[live] = ahead[live]
        with np.errstate(over="ignore"):
            state[live] = state[live] * np.uint64(MULTIPLIER) + np.uint64(1)
        step = (at[live] + 1) * (float(1 << 31) / ((state[live] >> np.uint64(33)).astype(np.float64) + 1.0))
        ahead[live] = step.astype(np.int64)
        live = live[ahead[live] < shards]
    return at.astype(np.int32)


def shard_column(key: Column, shards: int) -> Column:
    """Shard of a long key.  A null key is one fixed key of its own."""

    @F.pandas_udf("int")
    def assign(k: pd.Series, null: pd.Series) -> pd.Series:
        raw = k.to_numpy(dtype=np.int64).view(np.uint64).copy()
        raw[null.to_numpy(dtype=bool)] = np.uint64(NULL_KEY)
        return pd.Series(jump_shards(raw, shards))

    return assign(F.coalesce(key, F.lit(0).cast("long")), key.isNull())


def place(docs: DataFrame, shards: int = 8, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Every row of ``docs`` with ``size``, ``text_crc32``, ``shard``, ``slot`` and ``grown_shard``.

    Input columns of those names are replaced.  ``slot`` counts 0, 1, 2, ... without gaps inside each
    shard, in the order of a hash, then key, whatever the number of buckets or partitions.  Buckets are
    ranges of that hash.  The count is made in two steps, so no task ever holds a shard: rows of
    (shard, bucket) are counted, the few counts are summed up, and rows are numbered inside their bucket.  Null text: size 1, checksum of no bytes.  Rows that are equal in
    key and text take neighbouring slots in an order of no consequence.
    """
    size = (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long")
    crc = F.crc32(F.coalesce(F.col(text), F.lit("")).cast("binary"))
    keyed = docs.withColumns({"__k": F.col(key).cast("long"), "__size": size, "__crc": crc})
    keyed = keyed.withColumns({"__shard": shard_column(F.col("__k"), shards), "__grown": shard_column(F.col("__k"), shards + 1)})
    buckets = _buckets(docs, shards)
    keyed = keyed.withColumn("__h", F.xxhash64("__k", "__crc", "__size"))
    keyed = keyed.withColumn("__bucket", F.floor((F.col("__h") / 2.0**64 + 0.5) * buckets).cast("int"))
    counts = keyed.groupBy("__shard", "__bucket").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.partitionBy("__shard").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("__shard", "__bucket", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__start"))
    inside = Window.partitionBy("__shard", "__bucket").orderBy("__h", F.col("__k").asc_nulls_last(), "__crc", "__size")
    numbered = keyed.withColumn("__row", F.row_number().over(inside) - 1)
    # shards * buckets rows of 16 bytes: below a thousandth of the input by the choice of buckets
    placed = numbered.join(starts, ["__shard", "__bucket"])
    kept = [c for c in docs.columns if c not in ("size", "text_crc32", "shard", "slot", "grown_shard")]
    return placed.select(
        *[F.col(f"`{c}`") for c in kept],
        F.col("__size").alias("size"),
        F.col("__crc").alias("text_crc32"),
        F.col("__shard").alias("shard"),
        (F.col("__start") + F.col("__row")).cast("long").alias("slot"),
        F.col("__grown").alias("grown_shard"),
    )


def _buckets(docs: DataFrame, shards: int) -> int:
    rows = docs.count()
    return max(1, default_partitions(docs.sparkSession), -(-rows // (BUCKET_ROWS * shards)))


def op4_shard(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return place(docs).select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")
