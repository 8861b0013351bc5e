"""The given tables seen as bibliographic records.

record_id long, src_key string, authors array<string>, title string, proceeding string, year int, payload_ref string
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import read_table

BIB_SCHEMA = "record_id long, src_key string, authors array<string>, title string, proceeding string, year int, payload_ref string"
LETTERS = r"\p{L}+"


def _words(text: Column) -> Column:
    return F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(LETTERS), F.lit(0))


def _join(words: Column, start: Column | int, n: int) -> Column:
    start = F.lit(start) if isinstance(start, int) else start
    return F.array_join(F.slice(words, start, F.lit(n)), " ")


def _first_words(text: Column, n: int) -> Column:
    """The first words of ``text``: what follows them is not taken apart."""
    return _words(F.regexp_extract(F.coalesce(text, F.lit("")), rf"^(?:\P{{L}}*+\p{{L}}++){{1,{n}}}+", 0))


def _last_words(text: Column, n: int) -> Column:
    return _words(F.reverse(F.regexp_extract(F.reverse(F.coalesce(text, F.lit(""))), rf"^(?:\P{{L}}*+\p{{L}}++){{1,{n}}}+", 0)))


def _bib(docs: DataFrame, text: Column) -> DataFrame:
    docs = docs.withColumns({"w": _first_words(text, 16), "last": _last_words(text, 6)})
    n, w = F.size("w"), F.col("w")
    authors = F.filter(F.array(F.when(n >= 1, _join(w, 1, 2)), F.when(n >= 3, _join(w, 3, 2))), lambda a: a.isNotNull())
    return docs.select(
        F.col("doc_id").alias("record_id"),
        F.concat_ws("/", "source", F.col("doc_id").cast("string")).alias("src_key"),
        authors.alias("authors"),
        _join(w, 5, 12).alias("title"),
        F.array_join("last", " ").alias("proceeding"),
        (1970 + F.col("n_chars") % 40).cast("int").alias("year"),
        F.concat(F.lit("documents:"), F.col("doc_id").cast("string")).alias("payload_ref"),
    )


def bib_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First and last words of documents as bibliographic fields; what is found on them is verified on whole texts."""
    return _bib(read_table(spark, sf_dir, "documents", ["doc_id", "text", "source", "n_chars"]), F.col("text"))


def bib_documents_body(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As ``bib_documents`` from the words after the first line, where at least four remain."""
    docs = read_table(spark, sf_dir, "documents", ["doc_id", "text", "source", "n_chars"])
    at = F.instr("text", "\n")
    body = F.when(at > 0, F.substring(F.col("text"), at + 1, F.length("text"))).otherwise(F.lit(""))
    docs = docs.withColumn("b", body)
    return _bib(docs, F.when(F.size(_first_words(F.col("b"), 4)) >= 4, F.col("b")).otherwise(F.col("text")))


def bib_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages", ["page_id", "url", "html"])
    title = F.regexp_extract("html", "<title>([^<]*)</title>", 1)
    heading = F.regexp_extract("html", "<h1>([^<]*)</h1>", 1)
    return pages.select(
        F.col("page_id").alias("record_id"),
        F.col("url").alias("src_key"),
        F.array(_join(_words(heading), 1, 2)).alias("authors"),
        title.alias("title"),
        F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("proceeding"),
        (1970 + F.col("page_id") % 40).cast("int").alias("year"),
        F.concat(F.lit("pages:"), F.col("page_id").cast("string")).alias("payload_ref"),
    )


def part_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read_table(spark, sf_dir, "part", ["p_partkey", "p_name", "p_brand", "p_type", "p_size"])
    return p.select(F.col("p_partkey").alias("record_id"), F.concat(F.lit("part/"), F.col("p_partkey").cast("string")).alias("src_key"), F.array("p_brand").alias("authors"),
                    F.col("p_name").alias("title"), F.col("p_type").alias("proceeding"), F.col("p_size").alias("year"), F.concat(F.lit("part:"), F.col("p_partkey").cast("string")).alias("payload_ref"))


def customer_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "customer", ["c_custkey", "c_name", "c_nationkey", "c_mktsegment"])
    n = read_table(spark, sf_dir, "nation", ["n_nationkey", "n_name", "n_regionkey"])
    r = read_table(spark, sf_dir, "region", ["r_regionkey", "r_name"])
    # nations and regions are fixed by the schema: 25 and 5 rows
    j = c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return j.select(F.col("c_custkey").alias("record_id"), F.concat_ws("/", "r_name", "n_name").alias("src_key"), F.array("c_name").alias("authors"), F.col("c_mktsegment").alias("title"),
                    F.col("n_name").alias("proceeding"), F.col("c_nationkey").alias("year"), F.concat(F.lit("customer:"), F.col("c_custkey").cast("string")).alias("payload_ref"))


def turn_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A turn's whole text is its title."""
    t = read_table(spark, sf_dir, "conversations", ["conv_id", "turn", "role", "text"])
    return t.select((F.col("conv_id") * 1000 + F.col("turn")).alias("record_id"), F.concat_ws("/", F.col("conv_id").cast("string"), F.col("turn").cast("string")).alias("src_key"),
                    F.array(_join(_words(F.col("text")), 1, 2)).alias("authors"), F.col("text").alias("title"), F.col("role").alias("proceeding"), F.col("turn").cast("int").alias("year"),
                    F.concat(F.lit("conversations:"), F.col("conv_id").cast("string")).alias("payload_ref"))


def line_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "lineitem")


def event_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])
    return e.withColumn("key", F.concat_ws(":", "event_type", F.col("user_id").cast("string")))


def passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(item_id, doc_id, passage, text) of documents holding a whole benchmark text.

    Candidates share the passage's first five words at some place; the items are few and checked.
    """
    items = read_table(spark, sf_dir, "benchmark", ["item_id", "text"]).withColumnRenamed("text", "passage")
    docs = read_table(spark, sf_dir, "documents", ["doc_id", "text"])
    opening = lambda c: F.array_join(F.slice(_words(c), 1, 5), " ")
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.size("w") - 4, F.lit(1))), lambda i: F.array_join(F.slice("w", i, 5), " "))
    grams = docs.select("doc_id", _words(F.col("text")).alias("w")).select("doc_id", F.explode(F.array_distinct(grams)).alias("g"))
    found = grams.join(items.withColumn("g", opening(F.col("passage"))), "g").select("item_id", "doc_id", "passage")
    return found.join(docs, "doc_id").where(F.contains("text", "passage")).select("item_id", "doc_id", "passage", "text")
