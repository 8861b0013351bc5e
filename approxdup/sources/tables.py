"""Readers and writers for tables and files."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: StructType | str | None = None, **options: str) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write_clean(df: DataFrame, path: str, fmt: str = "parquet", **options: str) -> None:
    df.write.mode("overwrite").format(fmt).options(**options).save(path)


def write_pairs(pairs: DataFrame, path: str) -> None:
    """The duplicate table by chunk: a second write replaces the chunks it holds and no other."""
    pairs.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("chunk_id").parquet(path)


def map_columns(df: DataFrame, mapping: Mapping[str, Column | str], kinds: Mapping[str, str] | None = None) -> DataFrame:
    """One schema out of another: ``mapping`` gives a column for each name; a value that cannot be cast becomes null."""
    kinds = kinds or {}
    cols = []
    for name, c in mapping.items():
        c = F.col(c) if isinstance(c, str) else c
        cols.append((c.try_cast(kinds[name]) if name in kinds else c).alias(name))
    return df.select(*cols)
