"""Records as XML: strings, files, and what is wrong with them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ROW_TAG = "inproceedings"
XML_SCHEMA = "_key string, author array<string>, title string, year int, booktitle string, _corrupt_record string"


def xml_of(df: DataFrame, out: str = "xml") -> DataFrame:
    """(record_id, xml) of records of the bibliographic schema."""
    row = F.struct(F.col("src_key").alias("_key"), F.col("authors").alias("author"), F.col("title"), F.col("year"), F.col("proceeding").alias("booktitle"))
    return df.select("record_id", F.to_xml(row, {"rowTag": ROW_TAG}).alias(out))


def break_some(df: DataFrame, every: int = 50, col: str = "xml") -> DataFrame:
    """Strings of ids divisible by ``every`` cut in the middle: a fixture with syntax errors."""
    cut = F.substring(F.col(col), F.lit(1), F.floor(F.length(col) / 2).cast("int"))
    return df.withColumn(col, F.when(F.col("record_id") % every == 0, cut).otherwise(F.col(col)))


def parsed(df: DataFrame, col: str = "xml", mode: str = "PERMISSIVE") -> DataFrame:
    options = {"mode": mode, "rowTag": ROW_TAG, "columnNameOfCorruptRecord": "_corrupt_record"}
    return df.withColumn("r", F.from_xml(F.col(col), XML_SCHEMA, options))


def record_fields(r: str = "r") -> list[Column]:
    trimmed = F.transform(F.coalesce(F.col(f"{r}.author"), F.array().cast("array<string>")), lambda a: F.trim(a))
    return [F.col(f"{r}._key").alias("src_key"), trimmed.alias("authors"), F.trim(f"{r}.title").alias("title"), F.trim(f"{r}.booktitle").alias("proceeding"), F.col(f"{r}.year").alias("year")]


def parse_records(df: DataFrame, col: str = "xml", mode: str = "PERMISSIVE") -> DataFrame:
    """Well-formed strings as records; ``FAILFAST`` raises at the first broken one."""
    p = parsed(df, col, mode)
    return p.where(F.col("r").isNotNull() & F.col("r._corrupt_record").isNull()).select("record_id", *record_fields())


def syntax_errors(df: DataFrame, col: str = "xml") -> DataFrame:
    """(record_id, broken) of strings that do not parse."""
    p = parsed(df, col)
    return p.where(F.col(col).isNotNull() & (F.col("r").isNull() | F.col("r._corrupt_record").isNotNull())).select("record_id", F.col(col).alias("broken"))


def read_xml(spark: SparkSession, path: str, row_tag: str = ROW_TAG, schema: str = XML_SCHEMA, encoding: str = "UTF-8") -> DataFrame:
    """Files of records, split by row tag; stray blanks are trimmed."""
    df = spark.read.format("xml").option("rowTag", row_tag).option("encoding", encoding).schema(schema).load(path)
    r = df.select(F.struct(*df.columns).alias("r"))
    return r.where("r._corrupt_record is null").select(*record_fields())
