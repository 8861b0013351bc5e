"""Operators around the methods: sources, filters, joins, aggregates, windows, sets, functions, streams, extensions."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import columns as C
from ..operators import evaluate as V
from ..operators.baselines import window_candidates
from ..operators.criteria import similar
from ..runtime import default_partitions, shared_folder
from ..sources import views, xml
from ..sources.dirty import TRUTH_OFFSET, make_marked
from ..sources.tables import map_columns, read_any, read_table, write_clean, write_pairs
from . import sql as S
from .core import exact_pairs, neighbours, ordered, prep, truth_groups

Q: dict = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[f"op_{name}"] = (f, sql)
        return f

    return add


def table(name: str, *columns: str):
    return lambda spark, sf: read_table(spark, sf, name, list(columns) or None)


def folder(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/approxdup/{uuid.uuid4().hex}-{label}"


def r6(c):
    return F.round(c, 6)


docs = table("documents", "doc_id", "text", "lang", "source", "n_chars")
orders = table("orders")
events = table("events", "event_id", "ts", "user_id", "event_type", "value", "props")
_P = f"WITH {S.PREP}"

# ---- sources and sinks -------------------------------------------------------------------------

query("scan_parquet", "SELECT doc_id, lang FROM documents WHERE lang = 'en'")(lambda spark, sf: read_table(spark, sf, "documents", ["doc_id", "lang"]).where("lang = 'en'"))


@query("xml_files", f"{_P} SELECT src_key, array_to_string(authors, '|') AS authors, title, proceeding, year FROM prep")
def xml_files(spark, sf):
    path = folder(spark, "xml")
    r = views.bib_documents(spark, sf)
    rows = r.select(F.col("src_key").alias("_key"), F.col("authors").alias("author"), "title", "year", F.col("proceeding").alias("booktitle"))
    write_clean(rows, path, "xml", rowTag=xml.ROW_TAG, rootTag="bib")
    return xml.read_xml(spark, path).withColumn("authors", F.array_join("authors", "|"))


@query("xml_strings", f"{_P} SELECT record_id, title, year FROM prep")
def xml_strings(spark, sf):
    return xml.parse_records(xml.xml_of(views.bib_documents(spark, sf))).select("record_id", "title", "year")


@query("json_csv", "SELECT doc_id, lang, n_chars, text FROM documents")
def json_csv(spark, sf):
    d = docs(spark, sf).select("doc_id", "lang", "n_chars", "text")
    for fmt in ("json", "orc", "csv"):
        path = folder(spark, fmt)
        options = {"multiLine": "true", "quoteAll": "true", "escape": '"', "ignoreLeadingWhiteSpace": "false", "ignoreTrailingWhiteSpace": "false"} if fmt == "csv" else {}
        schema = d.schema
        write_clean(d, path, fmt, **options)
        d = read_any(spark, path, fmt, schema, **options)
    return d


_MARKED = f"""{_P}, m AS (SELECT record_id, array_to_string(authors, '|') AS authors, title, proceeding, year, record_id AS true_group FROM prep)
SELECT * FROM m UNION ALL SELECT record_id + {TRUTH_OFFSET}, authors, substr(title, 1, 3) || 'x' || substr(title, 5), proceeding, year, true_group FROM m WHERE record_id % 5 = 0"""


@query("generator", _MARKED)
def generator(spark, sf):
    """The generator's damaged copies, of the records of the given documents."""
    return make_marked(views.bib_documents(spark, sf)).withColumn("authors", F.array_join("authors", "|"))


@query("sink_clean", f"{_P} SELECT record_id, title, year FROM prep")
def sink_clean(spark, sf):
    path = folder(spark, "clean")
    write_clean(views.bib_documents(spark, sf).select("record_id", "title", "year"), path)
    return read_any(spark, path, "parquet")


@query("sink_pairs", f"{_P} SELECT x.record_id AS id1, y.record_id AS id2, CAST(x.seq % 4 AS INTEGER) AS chunk_id FROM ranked x JOIN ranked y ON y.seq = x.seq + 1")
def sink_pairs(spark, sf):
    path = folder(spark, "pairs")
    p = neighbours(spark, sf).select("id1", "id2", (F.col("seq1") % 4).cast("int").alias("chunk_id"))
    write_pairs(p, path)
    write_pairs(p.where("chunk_id = 2"), path)  # one chunk again: the others stay
    return read_any(spark, path, "parquet", p.schema)


@query("map_columns", "SELECT p_partkey AS record_id, p_name AS title, p_size AS year FROM part UNION ALL SELECT c_custkey, c_name, TRY_CAST(c_mktsegment AS INTEGER) FROM customer")
def map_columns_query(spark, sf):
    kinds = {"year": "int"}
    a = map_columns(read_table(spark, sf, "part"), {"record_id": "p_partkey", "title": "p_name", "year": "p_size"}, kinds)
    b = map_columns(read_table(spark, sf, "customer"), {"record_id": "c_custkey", "title": "c_name", "year": "c_mktsegment"}, kinds)
    return a.unionByName(b)


# ---- projection and filters --------------------------------------------------------------------

query("project", f"{_P} SELECT record_id, author_text, title, proceeding, year FROM prep")(lambda spark, sf: prep(spark, sf).select("record_id", "author_text", "title", "proceeding", "year"))


@query("threshold_filter", f"WITH RECURSIVE {S.PREP}, pairs AS (SELECT x.record_id AS id1, y.record_id AS id2, x.sort_key AS a, y.sort_key AS b FROM ranked x JOIN ranked y ON y.seq = x.seq + 1), {S.ALIGN} SELECT id1, id2 FROM scored WHERE score / (2.0 * least(len(a), len(b))) >= 0.7")
def threshold_filter(spark, sf):
    return neighbours(spark, sf).where(similar(F.col("key1"), F.col("key2"), 0.7)).select("id1", "id2")


query("null_guard", "SELECT d.doc_id, coalesce(quality, -1) AS quality, (quality IS NULL) AS missing, (quality IS NOT DISTINCT FROM 1) AS good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")(
    lambda spark, sf: docs(spark, sf).select("doc_id").join(read_table(spark, sf, "labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.col("quality").isNull().alias("missing"), F.col("quality").eqNullSafe(1).alias("good"))
)
query("range_filter", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1996-01-01' AND o_totalprice BETWEEN 1000 AND 200000")(
    lambda spark, sf: orders(spark, sf).where("o_orderdate >= timestamp'1995-01-01' and o_orderdate < timestamp'1996-01-01' and o_totalprice between 1000 and 200000").select("o_orderkey", "o_totalprice")
)
query("like_rlike", r"SELECT doc_id FROM documents WHERE text LIKE '%the%' AND regexp_matches(text, '[A-Z][a-z]+ing') AND starts_with(source, 'src') AND contains(text, 'on')")(
    lambda spark, sf: docs(spark, sf).where(F.col("text").like("%the%") & F.col("text").rlike("[A-Z][a-z]+ing") & F.col("source").startswith("src") & F.col("text").contains("on")).select("doc_id")
)
query("explode_authors", f"{_P} SELECT record_id, CAST(i - 1 AS INTEGER) AS place, authors[i] AS author FROM (SELECT record_id, authors, unnest(range(1, len(authors) + 1)) AS i FROM prep) UNION ALL SELECT record_id, NULL, NULL FROM prep WHERE len(authors) = 0")(
    lambda spark, sf: views.bib_documents(spark, sf).select("record_id", F.posexplode_outer("authors").alias("place", "author"))
)
query("case_label", "SELECT doc_id, CASE WHEN n_chars >= 5000 THEN 'long' WHEN n_chars >= 1000 THEN 'middle' ELSE 'short' END AS band FROM documents")(
    lambda spark, sf: docs(spark, sf).select("doc_id", F.when(F.col("n_chars") >= 5000, "long").when(F.col("n_chars") >= 1000, "middle").otherwise("short").alias("band"))
)


@query("in_subquery", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def in_subquery(spark, sf):
    spark_docs, labels = docs(spark, sf), read_table(spark, sf, "labels")
    return spark.sql("select doc_id from {d} where doc_id in (select doc_id from {l} where toxic = 1)", d=spark_docs, l=labels)


# ---- joins -------------------------------------------------------------------------------------

labels = table("labels")
query("inner_equi", "SELECT doc_id, lang, quality FROM documents JOIN labels USING (doc_id)")(lambda spark, sf: docs(spark, sf).join(labels(spark, sf), "doc_id").select("doc_id", "lang", "quality"))
query("left_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda spark, sf: docs(spark, sf).select("doc_id").join(labels(spark, sf), "doc_id", "left_anti"))
query("left_semi", "SELECT doc_id FROM documents WHERE text IN (SELECT text FROM documents GROUP BY text HAVING count(*) > 1)")(
    lambda spark, sf: docs(spark, sf).select("doc_id", "text").join(docs(spark, sf).groupBy("text").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("text"), "text", "left_semi").select("doc_id")
)
query("broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")(
    lambda spark, sf: read_table(spark, sf, "customer").join(F.broadcast(read_table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(read_table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")
)


@query("theta", "SELECT a.s_suppkey AS id1, b.s_suppkey AS id2 FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) < 50")
def theta(spark, sf):
    """A banded join: bands of the difference are the equi-key, the exact gap the rest."""
    s = read_table(spark, sf, "supplier", ["s_suppkey", "s_acctbal"])
    a = s.select(F.col("s_suppkey").alias("id1"), F.col("s_acctbal").alias("x"), F.explode(F.array(*[F.floor(F.col("s_acctbal") / 50) + i for i in (-1, 0, 1)])).alias("band"))
    b = s.select(F.col("s_suppkey").alias("id2"), F.col("s_acctbal").alias("y"), F.floor(F.col("s_acctbal") / 50).alias("band"))
    return a.join(b, "band").where("id1 < id2 and abs(x - y) < 50").select("id1", "id2")


query("sort_merge_hint", "SELECT o_orderkey, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")(
    lambda spark, sf: orders(spark, sf).select("o_orderkey").hint("merge").join(read_table(spark, sf, "lineitem", ["l_orderkey"]), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"))
)
query("shuffle_hash_hint", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")(
    lambda spark, sf: orders(spark, sf).join(read_table(spark, sf, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")
)
query("rank_band", f"{_P} SELECT x.record_id AS id1, y.record_id AS id2 FROM ranked x JOIN ranked y ON y.seq > x.seq AND y.seq - x.seq < 5")(lambda spark, sf: window_candidates(ordered(spark, sf), 5).select("id1", "id2"))
query("left_outer", "SELECT d.doc_id, quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")(lambda spark, sf: docs(spark, sf).join(labels(spark, sf), "doc_id", "left").select("doc_id", "quality"))
_DOCS = "documents"
query("full_outer", f"WITH {S.TRUTH}, {S.EXACT} SELECT id1, id2, (e.id1 IS NOT NULL) AS found, (t.id1 IS NOT NULL) AS wanted FROM exact e FULL JOIN truth t USING (id1, id2)")(
    lambda spark, sf: exact_pairs(spark, sf).withColumn("f", F.lit(True)).join(V.overlap_truth(docs(spark, sf)).drop("jaccard").withColumn("t", F.lit(True)), ["id1", "id2"], "full_outer").select("id1", "id2", F.col("f").isNotNull().alias("found"), F.col("t").isNotNull().alias("wanted"))
)
query("self_key", f"{_P} SELECT sort_key, count(*) * (count(*) - 1) // 2 AS pairs FROM prep GROUP BY sort_key HAVING count(*) > 1")(
    lambda spark, sf: prep(spark, sf).groupBy("sort_key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("sort_key", F.expr("n * (n - 1) div 2").alias("pairs"))
)


@query("interval", "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 5 MINUTES")
def interval(spark, sf):
    e = events(spark, sf).select("event_id", "user_id", "ts", F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01', ts) div 300").alias("slot"))
    a = e.select(F.col("event_id").alias("e1"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(F.col("slot"), F.col("slot") + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("e2"), "user_id", F.col("ts").alias("t2"), "slot")
    return a.join(b, ["user_id", "slot"]).where("t2 > t1 and t2 <= t1 + interval 5 minutes").select("e1", "e2")


@query("as_of", "SELECT l_orderkey, l_linenumber, l_shipdate, max(o_orderdate) AS seen FROM lineitem JOIN orders ON l_suppkey = o_custkey AND o_orderdate <= l_shipdate GROUP BY ALL")
def as_of(spark, sf):
    """Latest order of the same key at or before each line: one union and one ordered window."""
    li = read_table(spark, sf, "lineitem", ["l_orderkey", "l_linenumber", "l_suppkey", "l_shipdate"]).distinct()
    left = li.select(F.col("l_suppkey").alias("k"), F.col("l_shipdate").alias("t"), F.lit(1).alias("side"), "l_orderkey", "l_linenumber", F.lit(None).cast("timestamp_ntz").alias("o"))
    right = orders(spark, sf).select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(0).alias("side"), F.lit(None).cast("long").alias("l_orderkey"), F.lit(None).cast("int").alias("l_linenumber"), F.col("o_orderdate").alias("o"))
    w = Window.partitionBy("k").orderBy("t", "side").rowsBetween(Window.unboundedPreceding, 0)
    both = left.unionByName(right.select(*left.columns)).withColumn("seen", F.last("o", ignorenulls=True).over(w))
    # one row for each key, number and date, as the grouped join has it
    return both.where("side = 1 and seen is not null").groupBy("l_orderkey", "l_linenumber", F.col("t").alias("l_shipdate")).agg(F.max("seen").alias("seen"))


query("cross", "SELECT r_regionkey, t FROM region, (SELECT unnest([0.5, 0.6, 0.7]::DOUBLE[]) AS t)")(
    lambda spark, sf: read_table(spark, sf, "region", ["r_regionkey"]).crossJoin(spark.createDataFrame([(0.5,), (0.6,), (0.7,)], "t double")).select("r_regionkey", "t")
)


@query("lateral", "SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2)")
def lateral(spark, sf):
    """The two dearest orders of each customer, numbered by a window of their own order.

    As a lateral join Spark sorts the table, deals it by customer and then numbers rows as they come, so the
    order holds only as long as blocks of the shuffle happen to arrive in it.
    """
    c, o = read_table(spark, sf, "customer", ["c_custkey"]), orders(spark, sf).select("o_custkey", "o_orderkey", "o_totalprice")
    dearest = Window.partitionBy("o_custkey").orderBy(F.desc_nulls_last("o_totalprice"), F.asc_nulls_last("o_orderkey"))
    first = o.withColumn("k", F.row_number().over(dearest)).where("k <= 2")
    return c.join(first, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


# ---- aggregates --------------------------------------------------------------------------------

query("hash_agg", "SELECT source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, round(avg(n_chars), 6) AS mean, min(n_chars) AS least, max(n_chars) AS most FROM documents GROUP BY source")(
    lambda spark, sf: docs(spark, sf).groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"), r6(F.avg("n_chars")).alias("mean"), F.min("n_chars").alias("least"), F.max("n_chars").alias("most"))
)
query("sort_agg", f"WITH RECURSIVE {S.TRUTH}, {S.GROUPS} SELECT group_id, max('id' || record_id) AS last FROM groups GROUP BY group_id")(lambda spark, sf: truth_groups(spark, sf).groupBy("group_id").agg(F.max(F.concat(F.lit("id"), F.col("record_id").cast("string"))).alias("last")))
query("distinct_agg", f"{_P} SELECT count(DISTINCT sort_key) AS keys, count(DISTINCT year) AS years FROM prep")(lambda spark, sf: prep(spark, sf).agg(F.count_distinct("sort_key").alias("keys"), F.count_distinct("year").alias("years")))
query("approx_distinct")(lambda spark, sf: prep(spark, sf).agg(F.approx_count_distinct("sort_key", 0.02).alias("keys")))
query("arg_extreme", f"{_P} SELECT sort_key, arg_max(record_id, (year, -record_id)) AS record_id FROM prep GROUP BY sort_key")(lambda spark, sf: prep(spark, sf).groupBy("sort_key").agg(F.max_by("record_id", F.struct("year", -F.col("record_id"))).alias("record_id")))
query("quantiles", "SELECT lang, round(quantile_cont(n_chars, 0.5), 6) AS median, round(quantile_cont(n_chars, 0.9), 6) AS p90 FROM documents GROUP BY lang")(
    lambda spark, sf: docs(spark, sf).groupBy("lang").agg(r6(F.percentile("n_chars", F.lit(0.5))).alias("median"), r6(F.percentile("n_chars", F.lit(0.9))).alias("p90"))
)
query("quantiles_approx")(lambda spark, sf: docs(spark, sf).groupBy("lang").agg(F.percentile_approx("n_chars", 0.5, 10000).alias("median")))


@query("mode_merge", "SELECT source, lang FROM (SELECT source, lang, row_number() OVER (PARTITION BY source ORDER BY count(*) DESC, lang) AS k FROM documents GROUP BY source, lang) WHERE k = 1")
def mode_merge(spark, sf):
    n = docs(spark, sf).groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("source").orderBy(F.desc("n"), "lang")
    return n.withColumn("k", F.row_number().over(w)).where("k = 1").select("source", "lang")


query("rollup", "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")(lambda spark, sf: docs(spark, sf).rollup("lang", "source").agg(F.count(F.lit(1)).alias("n")))
query("cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")(lambda spark, sf: docs(spark, sf).cube("lang", "source").agg(F.count(F.lit(1)).alias("n")))
query("grouping_sets", "SELECT lang, source, CAST(grouping_id(lang, source) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")(
    lambda spark, sf: spark.sql("select lang, source, grouping_id(lang, source) as g, count(*) as n from {d} group by grouping sets ((lang), (source), ())", d=docs(spark, sf))
)
query("pivot", "SELECT source, count(*) FILTER (WHERE lang = 'de') AS de, count(*) FILTER (WHERE lang = 'en') AS en, count(*) FILTER (WHERE lang = 'es') AS es, count(*) FILTER (WHERE lang = 'fr') AS fr FROM documents GROUP BY source")(
    lambda spark, sf: docs(spark, sf).groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0)
)
query("having_dups", "SELECT l_orderkey, l_linenumber, count(*) AS n FROM lineitem GROUP BY ALL HAVING count(*) > 1")(lambda spark, sf: read_table(spark, sf, "lineitem", ["l_orderkey", "l_linenumber"]).groupBy("l_orderkey", "l_linenumber").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
query("filtered_agg", "SELECT count(*) FILTER (WHERE toxic = 1) AS toxic, count(*) FILTER (WHERE quality = 0) AS bad, count(*) AS n FROM labels")(
    lambda spark, sf: labels(spark, sf).agg(F.count_if(F.col("toxic") == 1).alias("toxic"), F.count_if(F.col("quality") == 0).alias("bad"), F.count(F.lit(1)).alias("n"))
)

# ---- windows, order, sets ----------------------------------------------------------------------

query("row_number", "SELECT l_orderkey, l_linenumber, l_shipdate, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_shipdate DESC, l_partkey, l_suppkey) AS k FROM lineitem) WHERE k = 1")(
    lambda spark, sf: read_table(spark, sf, "lineitem", ["l_orderkey", "l_linenumber", "l_shipdate", "l_partkey", "l_suppkey"]).withColumn("k", F.row_number().over(Window.partitionBy("l_orderkey", "l_linenumber").orderBy(F.desc("l_shipdate"), "l_partkey", "l_suppkey"))).where("k = 1").select("l_orderkey", "l_linenumber", "l_shipdate", "l_partkey")
)
_LANG = "prep JOIN documents ON record_id = doc_id"


def by_lang(spark, sf) -> DataFrame:
    return prep(spark, sf).join(docs(spark, sf).select(F.col("doc_id").alias("record_id"), "lang"), "record_id")


query("rank_dense", f"{_P} SELECT record_id, rank() OVER (PARTITION BY lang ORDER BY sort_key) AS r, dense_rank() OVER (PARTITION BY lang ORDER BY sort_key) AS d FROM {_LANG}")(
    lambda spark, sf: by_lang(spark, sf).select("record_id", F.rank().over(Window.partitionBy("lang").orderBy("sort_key")).alias("r"), F.dense_rank().over(Window.partitionBy("lang").orderBy("sort_key")).alias("d"))
)
query("lag_lead", f"{_P} SELECT record_id, lag(sort_key) OVER w AS before, lead(sort_key) OVER w AS after FROM {_LANG} WINDOW w AS (PARTITION BY lang ORDER BY sort_key, record_id)")(
    lambda spark, sf: by_lang(spark, sf).select("record_id", F.lag("sort_key").over(Window.partitionBy("lang").orderBy("sort_key", "record_id")).alias("before"), F.lead("sort_key").over(Window.partitionBy("lang").orderBy("sort_key", "record_id")).alias("after"))
)
query("running_sum", "SELECT source, CAST(sum(count(*)) OVER (ORDER BY source ROWS UNBOUNDED PRECEDING) AS BIGINT) AS upto FROM documents GROUP BY source")(
    lambda spark, sf: docs(spark, sf).groupBy("source").agg(F.count(F.lit(1)).alias("n")).select("source", F.sum("n").over(Window.orderBy("source").rowsBetween(Window.unboundedPreceding, 0)).alias("upto"))
)
query("rows_frame", f"{_P} SELECT record_id, count(*) OVER (PARTITION BY lang ORDER BY sort_key, record_id ROWS BETWEEN 10 PRECEDING AND 1 PRECEDING) AS held FROM {_LANG}")(
    lambda spark, sf: by_lang(spark, sf).select("record_id", F.count(F.lit(1)).over(Window.partitionBy("lang").orderBy("sort_key", "record_id").rowsBetween(-10, -1)).alias("held"))
)
query("range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda spark, sf: events(spark, sf).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01', ts)")).rangeBetween(-3600, 0)).alias("n"))
)
query("first_last", f"WITH RECURSIVE {S.TRUTH}, {S.GROUPS} SELECT record_id, first_value(quality IGNORE NULLS) OVER (PARTITION BY group_id ORDER BY record_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS quality FROM groups LEFT JOIN labels ON record_id = doc_id")(
    lambda spark, sf: truth_groups(spark, sf).join(labels(spark, sf).withColumnRenamed("doc_id", "record_id"), "record_id", "left").select("record_id", F.first("quality", ignorenulls=True).over(Window.partitionBy("group_id").orderBy("record_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("quality"))
)
query("ntile_percent", "SELECT doc_id, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS INTEGER) AS quarter, round(percent_rank() OVER (PARTITION BY lang ORDER BY n_chars), 6) AS p, round(cume_dist() OVER (PARTITION BY lang ORDER BY n_chars), 6) AS c FROM documents")(
    lambda spark, sf: docs(spark, sf).select("doc_id", F.ntile(4).over(Window.partitionBy("lang").orderBy("n_chars", "doc_id")).alias("quarter"), r6(F.percent_rank().over(Window.partitionBy("lang").orderBy("n_chars"))).alias("p"), r6(F.cume_dist().over(Window.partitionBy("lang").orderBy("n_chars"))).alias("c"))
)
query("global_sort", f"{_P} SELECT record_id, sort_key FROM prep ORDER BY sort_key, record_id")(lambda spark, sf: prep(spark, sf).select("record_id", "sort_key").orderBy("sort_key", "record_id"))
query("local_sort")(lambda spark, sf: prep(spark, sf).select("record_id", "sort_key").repartition(4, "sort_key").sortWithinPartitions("sort_key", "record_id"))
query("top_k", f"WITH {S.TRUTH} SELECT id1, id2, round(jaccard, 6) AS jaccard FROM truth ORDER BY jaccard DESC, id1, id2 LIMIT 10")(lambda spark, sf: V.overlap_truth(docs(spark, sf)).orderBy(F.desc("jaccard"), "id1", "id2").limit(10).select("id1", "id2", r6(F.col("jaccard")).alias("jaccard")))
query("top_k_group", f"WITH {S.TRUTH} SELECT id1, id2 FROM (SELECT *, row_number() OVER (PARTITION BY id1 ORDER BY jaccard DESC, id2) AS k FROM truth) WHERE k = 1")(
    lambda spark, sf: V.overlap_truth(docs(spark, sf)).withColumn("k", F.row_number().over(Window.partitionBy("id1").orderBy(F.desc("jaccard"), "id2"))).where("k = 1").select("id1", "id2")
)
query("offset_limit", f"{_P} SELECT record_id, sort_key FROM prep ORDER BY sort_key, record_id LIMIT 20 OFFSET 40")(lambda spark, sf: prep(spark, sf).select("record_id", "sort_key").orderBy("sort_key", "record_id").offset(40).limit(20))
query("union_passes", f"WITH {S.TRUTH}, {S.EXACT} SELECT id1, id2 FROM truth UNION SELECT id1, id2 FROM exact")(lambda spark, sf: V.overlap_truth(docs(spark, sf)).select("id1", "id2").unionByName(exact_pairs(spark, sf)).distinct())
query("intersect", f"WITH {S.TRUTH}, {S.EXACT} SELECT id1, id2 FROM truth INTERSECT SELECT id1, id2 FROM exact")(lambda spark, sf: V.overlap_truth(docs(spark, sf)).select("id1", "id2").intersect(exact_pairs(spark, sf)))
query("except_fn_fp", f"WITH {S.TRUTH}, {S.EXACT} SELECT id1, id2, 'missed' AS kind FROM (SELECT id1, id2 FROM truth EXCEPT SELECT id1, id2 FROM exact) UNION ALL SELECT id1, id2, 'wrong' FROM (SELECT id1, id2 FROM exact EXCEPT SELECT id1, id2 FROM truth)")(
    lambda spark, sf: (lambda t, x: t.subtract(x).withColumn("kind", F.lit("missed")).unionByName(x.subtract(t).withColumn("kind", F.lit("wrong"))))(V.overlap_truth(docs(spark, sf)).select("id1", "id2"), exact_pairs(spark, sf))
)
query("distinct", "SELECT DISTINCT lang, source FROM documents")(lambda spark, sf: docs(spark, sf).select("lang", "source").dropDuplicates())

# ---- functions ---------------------------------------------------------------------------------

query("string_functions", r"""SELECT doc_id, upper(source) AS u, lower(source) AS l, trim('  ' || source || ' ') AS t, substr(text, 3, 5) AS s, left(text, 4) AS lf, right(text, 4) AS rt, split_part(text, ' ', 1) AS w,
 concat_ws('-', lang, source) AS c, rpad(source, 8, '*') AS p, translate(source, 'src', 'SRC') AS tr, replace(source, 'src', 'x') AS rp, regexp_replace(source, '[0-9]+', '#') AS rr, len(regexp_extract_all(text, '[A-Z]')) AS caps, len(text) AS n, reverse(source) AS rv FROM documents""")(
    lambda spark, sf: docs(spark, sf).select("doc_id", F.upper("source").alias("u"), F.lower("source").alias("l"), F.trim(F.concat(F.lit("  "), "source", F.lit(" "))).alias("t"), F.substring("text", 3, 5).alias("s"), F.left("text", F.lit(4)).alias("lf"), F.right("text", F.lit(4)).alias("rt"),
                                             F.split_part("text", F.lit(" "), F.lit(1)).alias("w"), F.concat_ws("-", "lang", "source").alias("c"), F.rpad("source", 8, "*").alias("p"), F.translate("source", "src", "SRC").alias("tr"), F.replace("source", F.lit("src"), F.lit("x")).alias("rp"),
                                             F.regexp_replace("source", "[0-9]+", "#").alias("rr"), F.size(F.regexp_extract_all("text", F.lit("[A-Z]"), F.lit(0))).cast("long").alias("caps"), F.length("text").cast("long").alias("n"), F.reverse("source").alias("rv"))
)
query("distance_functions", f"{_P} SELECT x.record_id AS id1, levenshtein(x.sort_key, y.sort_key) AS d, CASE WHEN levenshtein(x.sort_key, y.sort_key) <= 3 THEN levenshtein(x.sort_key, y.sort_key) ELSE -1 END AS bounded FROM ranked x JOIN ranked y ON y.seq = x.seq + 1")(
    lambda spark, sf: neighbours(spark, sf).select("id1", F.levenshtein("key1", "key2").cast("long").alias("d"), F.levenshtein("key1", "key2", 3).cast("long").alias("bounded"))
)
query("date_functions", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, make_date(year(o_orderdate), 1, 1) AS first, CAST(date_diff('day', make_date(year(o_orderdate), 1, 1), CAST(o_orderdate AS DATE)) AS INTEGER) AS day, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS later FROM orders")(
    lambda spark, sf: orders(spark, sf).select("o_orderkey", F.year("o_orderdate").alias("y"), F.make_date(F.year("o_orderdate"), F.lit(1), F.lit(1)).alias("first"), F.date_diff(F.to_date("o_orderdate"), F.make_date(F.year("o_orderdate"), F.lit(1), F.lit(1))).alias("day"), F.trunc(F.to_date("o_orderdate"), "month").alias("month"), F.add_months(F.to_date("o_orderdate"), 2).alias("later"))
)
query("math_functions", "SELECT doc_id, greatest(n_chars, 1000) AS g, least(n_chars, 1000) AS l, abs(n_chars - 1000) AS a, round(n_chars / 7.0, 6) AS r, nullif(n_chars % 2, 0) AS o, round(CASE WHEN n_chars % 3 <> 0 THEN 1.0 * n_chars / (n_chars % 3) END, 6) AS d FROM documents")(
    lambda spark, sf: docs(spark, sf).select("doc_id", F.greatest("n_chars", F.lit(1000)).alias("g"), F.least("n_chars", F.lit(1000)).alias("l"), F.abs(F.col("n_chars") - 1000).alias("a"), r6(F.col("n_chars") / 7.0).alias("r"), F.nullif(F.col("n_chars") % 2, F.lit(0)).alias("o"), r6(F.try_divide(F.col("n_chars"), F.col("n_chars") % 3)).alias("d"))
)
query("array_functions", f"{_P} SELECT record_id, len(authors) AS n, array_to_string(list_transform(authors, lambda a: substr(a, 1, 1)), '') AS initials, len(list_filter(authors, lambda a: len(a) > 8)) AS long, list_contains(list_transform(authors, lambda a: len(a) > 12), true) AS any_long, coalesce(list_sum(list_transform(authors, lambda a: len(a))), 0)::BIGINT AS chars FROM prep")(
    lambda spark, sf: views.bib_documents(spark, sf).select("record_id", F.size("authors").cast("long").alias("n"), F.array_join(F.transform("authors", lambda a: F.substring(a, 1, 1)), "").alias("initials"), F.size(F.filter("authors", lambda a: F.length(a) > 8)).cast("long").alias("long"),
                                                            F.exists("authors", lambda a: F.length(a) > 12).alias("any_long"), F.aggregate("authors", F.lit(0).cast("long"), lambda s, a: s + F.length(a)).alias("chars"))
)
query("map_struct", "SELECT lang, round(CASE lang WHEN 'en' THEN 1.0 WHEN 'fr' THEN 0.5 ELSE 0.25 END * count(*), 6) AS weight FROM documents GROUP BY lang")(
    lambda spark, sf: docs(spark, sf).groupBy("lang").agg(F.count(F.lit(1)).alias("n")).select("lang", r6(F.coalesce(F.try_element_at(F.map_from_entries(F.array(F.struct(F.lit("en"), F.lit(1.0)), F.struct(F.lit("fr"), F.lit(0.5)))), "lang"), F.lit(0.25)) * F.col("n")).alias("weight"))
)
query("json_functions", "SELECT event_id, length(props) AS n, props IS NULL AS missing FROM events")(
    lambda spark, sf: events(spark, sf).select("event_id", F.length("props").cast("long").alias("n"), F.col("props").isNull().alias("missing"))
)
query("json_round_trip", "SELECT doc_id, lang, n_chars FROM documents")(
    lambda spark, sf: docs(spark, sf).select(F.to_json(F.struct("doc_id", "lang", "n_chars")).alias("j")).select(F.from_json("j", "doc_id long, lang string, n_chars long").alias("r")).select("r.*")
)
query("xml_url", "SELECT page_id, regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, regexp_extract(url, '^(https?)://', 1) AS protocol FROM pages")(
    lambda spark, sf: read_table(spark, sf, "pages", ["page_id", "url"]).select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("protocol"))
)
query("hash_functions", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")(lambda spark, sf: docs(spark, sf).select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s")))
query("hash_seeds")(lambda spark, sf: docs(spark, sf).select("doc_id", F.xxhash64("text").alias("a"), F.xxhash64("text", F.lit(1)).alias("b")))

# ---- extensions --------------------------------------------------------------------------------


@query("map_arrow")
def map_arrow(spark, sf):
    """The scan operator as it stands, with the block of the key's first letters as chunk: a block is a stream of batches, never held whole."""
    from ..config import MatchConfig, QueueConfig
    from ..operators.scan import OUT, scan_chunks

    block = F.coalesce(F.conv(F.hex(F.substring("sort_key", 1, 3)), 16, 10).cast("int"), F.lit(0))  # three ASCII letters as a number
    rows = ordered(spark, sf).select(block.alias("chunk_id"), "seq", "record_id", F.col("sort_key").alias("key"), F.col("author_text").alias("author"), "title", "proceeding", "year",
                                     F.lit(None).cast("long").alias("cluster_id"), F.lit(False).alias("warm"), F.lit(None).cast("string").alias("header"))
    dealt = rows.repartition(default_partitions(spark), "chunk_id").sortWithinPartitions("chunk_id", "seq")
    return dealt.mapInArrow(scan_chunks([(QueueConfig(), MatchConfig())]), OUT).where("kind = 'pair'").select("id1", "id2", F.round("score", 6).alias("score"))


@query("grouped_blocks")
def grouped_blocks(spark, sf):
    """A queue for each block of the key's first letters, as the streaming form keeps it."""
    from ..config import MatchConfig, QueueConfig
    from ..operators.criteria import Record
    from ..operators.scan import QueueScan

    def scan_block(pdf: pd.DataFrame) -> pd.DataFrame:
        scan, out = QueueScan(QueueConfig(), MatchConfig()), []
        for r in pdf.sort_values(["sort_key", "record_id"]).itertuples():
            rec = Record(r.record_id, 0, (r.sort_key, r.author_text, r.title, r.proceeding), None if pd.isna(r.year) else int(r.year))
            out += [(m.id, r.record_id, round(s, 6)) for m, s, _ in scan.feed(rec)]
        return pd.DataFrame(out, columns=["id1", "id2", "score"]).astype({"id1": "int64", "id2": "int64", "score": "float64"})

    p = prep(spark, sf).select("record_id", "sort_key", "author_text", "title", "proceeding", "year", F.substring("sort_key", 1, 3).alias("block"))
    return p.groupBy("block").applyInPandas(scan_block, "id1 long, id2 long, score double")


@query("table_function")
def table_function(spark, sf):
    C.register(spark)
    p = neighbours(spark, sf).select("id1", "key1", "key2")
    return spark.sql("select id1, place, a, b, op from {p}, lateral align(key1, key2)", p=p)


@query("sql_functions")
def sql_functions(spark, sf):
    C.register(spark)
    return spark.sql("select id1, id2, sw_score(key1, key2) as score, round(sw_similarity(key1, key2), 6) as similarity, global_score(key1, key2) as whole from {p}", p=neighbours(spark, sf))


@query("recursive_cte", f"WITH RECURSIVE {S.EXACT}, truth AS (SELECT id1, id2 FROM exact), {S.GROUPS} SELECT record_id, group_id FROM groups")
def recursive_cte(spark, sf):
    """Closure of a small pair table in SQL."""
    p = exact_pairs(spark, sf)
    both = p.select(F.col("id1").alias("a"), F.col("id2").alias("b")).unionByName(p.select(F.col("id2").alias("a"), F.col("id1").alias("b")))
    # ids only fall along a path to the least member, so depth is bounded by the group's size
    return spark.sql("""with recursive down(record_id, low) as (select a, a from {e} group by a union all select d.record_id, m.b from down d join (select a, min(b) as b from {e} group by a) m on m.a = d.low and m.b < d.low)
        select record_id, min(low) as group_id from down group by record_id""", e=both)
