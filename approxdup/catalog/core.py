"""The paper's methods, variants, baselines, measures and workloads as queries."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import MatchConfig, PipelineConfig, QueueConfig
from ..functions import columns as C
from ..functions.text import KeySpec, NameRules, Part, key_column, normalize_text, standardize_author
from ..operators import baselines as B
from ..operators import eliminate as E
from ..operators import evaluate as V
from ..operators.criteria import combine, field_similarities
from ..operators.order import order_records
from ..operators.scan import queue_scan, total_stats
from ..plans.pipeline import multi_pass, prepare, prepared_and_ordered, run, stored_in_order
from ..runtime import default_partitions, staged
from ..sources import views, xml
from ..sources.dirty import make_dirty
from ..sources.tables import read_table
from . import scan_sql as Z
from . import sql as S

Q: dict = {}
CFG = PipelineConfig()


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = (f, sql)
        return f

    return add


def prep(spark: SparkSession, sf: str) -> DataFrame:
    return prepare(views.bib_documents(spark, sf))


def ordered(spark: SparkSession, sf: str) -> DataFrame:
    return order_records(prep(spark, sf), default_partitions(spark))


def six(c: str, name: str | None = None):
    return F.round(c, 6).alias(name or c)


# ---- preprocessing -----------------------------------------------------------------------------

_FLAT = "record_id, src_key, array_to_string(authors, '|') AS authors, title, proceeding, year, payload_ref"


def flat(df: DataFrame) -> DataFrame:
    return df.withColumn("authors", F.array_join("authors", "|"))


query("view_bib_documents", f"WITH bib AS ({S.BIB}) SELECT {_FLAT} FROM bib")(lambda spark, sf: flat(views.bib_documents(spark, sf)))
query("view_bib_documents_body", f"WITH bib AS ({S.bib(S.BODY)}) SELECT {_FLAT} FROM bib")(lambda spark, sf: flat(views.bib_documents_body(spark, sf)))
query("view_part_records", """SELECT p_partkey AS record_id, 'part/' || p_partkey AS src_key, p_brand AS authors, p_name AS title, p_type AS proceeding, p_size AS year,
 'part:' || p_partkey AS payload_ref FROM part""")(lambda spark, sf: flat(views.part_records(spark, sf)))
query("view_customer_records", """SELECT c_custkey AS record_id, r_name || '/' || n_name AS src_key, c_name AS authors, c_mktsegment AS title, n_name AS proceeding, c_nationkey AS year,
 'customer:' || c_custkey AS payload_ref FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""")(
    lambda spark, sf: flat(views.customer_records(spark, sf))
)
query("view_turn_records", r"""SELECT conv_id * 1000 + turn AS record_id, conv_id || '/' || turn AS src_key, array_to_string(regexp_extract_all(text, '\p{L}+')[1:2], ' ') AS authors,
 text AS title, role AS proceeding, CAST(turn AS INTEGER) AS year, 'conversations:' || conv_id AS payload_ref FROM conversations""")(
    lambda spark, sf: flat(views.turn_records(spark, sf))
)
query("view_passages", "SELECT item_id, doc_id, b.text AS passage, d.text FROM benchmark b JOIN documents d ON contains(d.text, b.text)")(views.passages)
query("view_event_records", "SELECT event_id, user_id, event_type, event_type || ':' || user_id AS key FROM events")(lambda spark, sf: views.event_records(spark, sf).drop("ts"))


@query("std_authors", f"WITH {S.PREP} SELECT record_id, author_text FROM prep")
def std_authors(spark, sf):
    return prep(spark, sf).select("record_id", "author_text")


@query("std_authors_rules")
def std_authors_rules(spark, sf):
    rules = NameRules(hyphens=True, suffixes=("jr", "iii"), particles=("de", "van", "von", "la"), last_first=True, drop_digits=True)
    return views.bib_documents(spark, sf).select("record_id", F.explode("authors").alias("author")).select("record_id", "author", standardize_author(F.col("author"), rules).alias("standard"))


@query("normalized_fields", rf"""WITH bib AS ({S.BIB}) SELECT record_id, trim(regexp_replace(regexp_replace(lower({S.fold('title')}), '[^\p{{L}}\p{{N}}]+', ' ', 'g'), ' +', ' ', 'g')) AS title FROM bib""")
def normalized_fields(spark, sf):
    return views.bib_documents(spark, sf).select("record_id", normalize_text(F.col("title")).alias("title"))


@query("make_key", f"WITH {S.PREP} SELECT record_id, sort_key FROM prep")
def make_key(spark, sf):
    return prep(spark, sf).select("record_id", "sort_key")


@query("key_order", f"WITH {S.PREP} SELECT record_id, sort_key, seq FROM ranked")
def key_order(spark, sf):
    return ordered(spark, sf).select("record_id", "sort_key", "seq")


@query("key_order_part", """SELECT p_partkey AS record_id, row_number() OVER (ORDER BY substr(regexp_replace(upper(p_name), '[^A-Z0-9]', '', 'g'), 1, 6), p_partkey) - 1 AS seq FROM part""")
def key_order_part(spark, sf):
    spec = KeySpec((Part("title", "prefix", 6),))
    return order_records(views.part_records(spark, sf).withColumn("sort_key", key_column(spec)), default_partitions(spark)).select("record_id", "seq")


_UP = f"regexp_replace(upper({S.fold('title')}), '[^A-Z0-9]', '', 'g')"


@query("key_variants", f"""WITH bib AS ({S.BIB}) SELECT record_id, substr({_UP}, 1, 4) AS prefix, {_UP} AS whole, substr(reverse({_UP}), 1, 4) AS reversed,
 substr(regexp_replace(CAST(year AS VARCHAR), '[^0-9]', '', 'g'), 1, 4) AS digits, {S.consonants('title', 5)} AS consonants FROM bib""")
def key_variants(spark, sf):
    k = lambda op, n, col="title": key_column(KeySpec((Part(col, op, n),)))
    return views.bib_documents(spark, sf).select("record_id", k("prefix", 4).alias("prefix"), k("whole", 0).alias("whole"), k("reversed", 4).alias("reversed"), k("digits", 4, "year").alias("digits"), k("consonants", 5).alias("consonants"))


@query("key_padded", f"""WITH bib AS ({S.BIB}) SELECT record_id, rpad({S.author_key('authors[1]')}, 5, '_') || rpad({S.author_key('authors[2]')}, 5, '_') || rpad(lpad(CAST(year % 100 AS VARCHAR), 2, '0'), 5, '_') AS padded FROM bib""")
def key_padded(spark, sf):
    return views.bib_documents(spark, sf).select("record_id", key_column(KeySpec(pad=5)).alias("padded"))


@query("xml_parse", f"WITH bib AS ({S.BIB}) SELECT record_id, src_key, array_to_string(authors, '|') AS authors, title, proceeding, year FROM bib WHERE record_id % 50 <> 0")
def xml_parse(spark, sf):
    broken = xml.break_some(xml.xml_of(views.bib_documents(spark, sf)))
    return flat(xml.parse_records(broken))


@query("xml_errors", "SELECT doc_id AS record_id FROM documents WHERE doc_id % 50 = 0")
def xml_errors(spark, sf):
    return xml.syntax_errors(xml.break_some(xml.xml_of(views.bib_documents(spark, sf)))).select("record_id")


@query("pages_fields", r"""SELECT page_id AS record_id, url AS src_key, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(url, '^https?://([^/?#]+)', 1) AS proceeding,
 array_to_string(regexp_extract_all(regexp_extract(html, '<h1>([^<]*)</h1>', 1), '\p{L}+')[1:2], ' ') AS authors, CAST(1970 + page_id % 40 AS INTEGER) AS year FROM pages""")
def pages_fields(spark, sf):
    return flat(views.bib_pages(spark, sf)).drop("payload_ref")


@query("pages_unclosed", "SELECT page_id FROM pages WHERE html NOT LIKE '%</html>%'")
def pages_unclosed(spark, sf):
    return read_table(spark, sf, "pages", ["page_id", "html"]).where("html not like '%</html>%'").select("page_id")


# ---- similarity --------------------------------------------------------------------------------

_NEXT = "pairs AS (SELECT x.record_id AS id1, y.record_id AS id2, x.sort_key AS a, y.sort_key AS b FROM ranked x JOIN ranked y ON y.seq = x.seq + 1)"


def neighbours(spark, sf) -> DataFrame:
    """Records of neighbouring ranks side by side."""
    return B.window_candidates(ordered(spark, sf), 2)


@query("pair_sims_key", f"WITH RECURSIVE {S.PREP}, {_NEXT}, {S.ALIGN} SELECT id1, id2, score, round(score / (2.0 * least(len(a), len(b))), 6) AS similarity FROM scored")
def pair_sims_key(spark, sf):
    p = neighbours(spark, sf).select("id1", "id2", "key1", "key2")
    return p.select("id1", "id2", C.sw_score(F.col("key1"), F.col("key2")).alias("score"), F.round(C.sw_similarity(F.col("key1"), F.col("key2")), 6).alias("similarity"))


@query("pair_sims_key_native", f"WITH RECURSIVE {S.PREP}, {_NEXT}, {S.ALIGN} SELECT id1, id2, score FROM scored")
def pair_sims_key_native(spark, sf):
    p = neighbours(spark, sf).select("id1", "id2", "key1", "key2")
    return p.select("id1", "id2", C.sw_score_sql(F.col("key1"), F.col("key2")).cast("long").alias("score"))


def _all_fields() -> str:
    """CTE sims: the five similarities of neighbouring records, nothing left out."""
    out = [f"WITH RECURSIVE {S.PREP}", f"r AS MATERIALIZED ({S.COMPARED})", "nb AS (SELECT x.seq AS i, y.seq AS j FROM r x JOIN r y ON y.seq = x.seq + 1)"]
    for f in Z.FIELDS:
        out.append(f"p_{f} AS (SELECT i, j, CASE WHEN len(x.{f}) <= len(y.{f}) THEN x.{f} ELSE y.{f} END AS a, CASE WHEN len(x.{f}) <= len(y.{f}) THEN y.{f} ELSE x.{f} END AS b FROM nb JOIN r x ON x.seq = i JOIN r y ON y.seq = j)")
        out += [Z.align(f"l_{f}", f"p_{f}"), f"q_{f} AS (SELECT i, j, sim AS s_{f} FROM p_{f} JOIN l_{f} USING (a, b))"]
    joined = " ".join(f"JOIN q_{f} USING (i, j)" for f in Z.FIELDS)
    out.append(f"sims AS (SELECT x.record_id AS id1, y.record_id AS id2, s_key, s_author, s_title, s_proceeding, CASE WHEN x.year = y.year THEN 1 ELSE 0 END AS s_year FROM nb {joined} JOIN r x ON x.seq = i JOIN r y ON y.seq = j)")
    return ",\n".join(out)


_W = {"title": 2.0, "author": 1.0, "proceeding": 1.0}


@query("pair_sims_all", _all_fields() + " SELECT id1, id2, " + ", ".join(f"round(s_{f}, 6) AS s_{f}" for f in ("key", "author", "title", "proceeding")) + ", s_year, "
       + ", ".join(f'round({Z.score(r, _W)}, 6) AS "{r}"' for r in ("mean", "all", "any", "weighted", "single")) + " FROM sims")
def pair_sims_all(spark, sf):
    s = field_similarities(neighbours(spark, sf))
    for rule in ("mean", "all", "any"):
        s = s.withColumn(rule, F.round(combine(rule), 6))
    s = s.withColumn("weighted", F.round(combine("weighted", _W), 6)).withColumn("single", F.round(combine("single", field="title"), 6))
    return s.select("id1", "id2", *[six(f"s_{f}") for f in ("key", "author", "title", "proceeding")], "s_year", "mean", "all", "any", "weighted", "single")


@query("pair_sims_best_authors", f"""WITH RECURSIVE {S.PREP}, nb AS MATERIALIZED (SELECT x.record_id AS id1, y.record_id AS id2, CASE WHEN len(x.authors_std) <= len(y.authors_std) THEN x.authors_std ELSE y.authors_std END AS u,
  CASE WHEN len(x.authors_std) <= len(y.authors_std) THEN y.authors_std ELSE x.authors_std END AS v FROM ranked x JOIN ranked y ON y.seq = x.seq + 1),
 one AS (SELECT id1, id2, generate_subscripts(u, 1) AS k, unnest(u) AS p, v FROM nb), both_ AS MATERIALIZED (SELECT id1, id2, k, p, unnest(v) AS q FROM one),
 ordered_ AS MATERIALIZED (SELECT id1, id2, k, CASE WHEN len(p) <= len(q) THEN p ELSE q END AS a, CASE WHEN len(p) <= len(q) THEN q ELSE p END AS b FROM both_), {Z.align('l', 'ordered_')},
 best AS (SELECT id1, id2, k, max(sim) AS sim FROM ordered_ JOIN l USING (a, b) GROUP BY ALL), s AS (SELECT id1, id2, avg(sim) AS sim FROM best GROUP BY ALL)
SELECT id1, id2, round(coalesce(sim, 0.0), 6) AS s_author FROM nb LEFT JOIN s USING (id1, id2)""")
def pair_sims_best_authors(spark, sf):
    """Author lists compared author by author."""
    return field_similarities(neighbours(spark, sf), MatchConfig(authors="best_pairing")).select("id1", "id2", six("s_author"))


@query("pair_years", f"WITH {S.PREP} SELECT x.record_id AS id1, y.record_id AS id2, CASE WHEN x.year = y.year THEN 1 ELSE 0 END AS s_year FROM ranked x JOIN ranked y ON y.seq = x.seq + 1")
def pair_years(spark, sf):
    from ..operators.criteria import year_match

    return neighbours(spark, sf).select("id1", "id2", year_match(F.col("year1"), F.col("year2")).alias("s_year"))


_GRID = f"WITH RECURSIVE {S.PREP}, {_NEXT}, {Z.grid('m', 'pairs')}"


@query("align_columns", f"{_GRID}, {Z.trace('t', 'm', False)} SELECT id1, id2, x AS a, y AS b, ops FROM t")
def align_columns(spark, sf):
    p = neighbours(spark, sf).select("id1", "id2", "key1", "key2").withColumn("r", C.sw_alignment(F.col("key1"), F.col("key2")))
    return p.select("id1", "id2", "r.a", "r.b", "r.ops")


@query("align_greedy", f"{_GRID}, {Z.trace('t', 'm', True)} SELECT id1, id2, x AS a, y AS b, ops FROM t")
def align_greedy(spark, sf):
    p = neighbours(spark, sf).select("id1", "id2", "key1", "key2").withColumn("r", C.sw_alignment(F.col("key1"), F.col("key2"), "greedy"))
    return p.select("id1", "id2", "r.a", "r.b", "r.ops")


_TITLES = "pairs AS MATERIALIZED (SELECT x.record_id AS id1, y.record_id AS id2, x.title AS a, y.title AS b FROM ranked x JOIN ranked y ON y.seq = x.seq + 1)"


@query("score_affine", f"WITH RECURSIVE {S.PREP}, {_TITLES}, {Z.diagonals('l', 'pairs', opening=3, extending=1)} SELECT id1, id2, CAST(score AS BIGINT) AS score FROM pairs JOIN l USING (a, b)")
def score_affine(spark, sf):
    from ..functions.kernels import Scoring

    p = neighbours(spark, sf)
    return p.select("id1", "id2", C.sw_score(F.col("title1"), F.col("title2"), Scoring(gap=3, gap_extend=1)).alias("score"))


@query("score_matrix", f"{_GRID} SELECT id1, id2, CAST(to_json(rows) AS VARCHAR) AS matrix FROM m")
def score_matrix(spark, sf):
    p = neighbours(spark, sf)
    return p.select("id1", "id2", F.to_json(C.sw_matrix(F.col("key1"), F.col("key2"))).alias("matrix"))


@query("local_in_passages", "SELECT item_id, doc_id, CAST(1.0 AS DOUBLE) AS similarity FROM benchmark b JOIN documents d ON contains(d.text, b.text)")
def local_in_passages(spark, sf):
    p = views.passages(spark, sf)
    return p.select("item_id", "doc_id", F.round(C.sw_similarity(F.col("passage"), F.col("text")), 6).alias("similarity"))


@query("local_vs_global", f"""WITH RECURSIVE {S.PREP}, {_TITLES}, {Z.diagonals('l', 'pairs')}, {Z.diagonals('w', 'pairs', whole=True)}
SELECT id1, id2, CAST(l.score AS BIGINT) AS "local", CAST(w.score AS BIGINT) AS whole,
 CASE WHEN greatest(len(a), len(b)) > 0 THEN round(1 - levenshtein({S.one_byte('a')}, {S.one_byte('b')}) / greatest(len(a), len(b)), 6) ELSE 1.0 END AS edit FROM pairs JOIN l USING (a, b) JOIN w USING (a, b)""")
def local_vs_global(spark, sf):
    p = neighbours(spark, sf).select("id1", "id2", "title1", "title2")
    return p.select("id1", "id2", C.sw_score(F.col("title1"), F.col("title2")).alias("local"), B.global_score(F.col("title1"), F.col("title2")).alias("whole"), F.round(B.levenshtein_similarity(F.col("title1"), F.col("title2")), 6).alias("edit"))


VOWELS = "AEIOU"


@query("score_substitution", f"""WITH RECURSIVE {S.PREP}, {_NEXT}, {S.ALIGN.replace("ELSE -1 END, h[j + 1] - 1)", f"WHEN contains('{VOWELS}', substr(b, j, 1)) = contains('{VOWELS}', substr(a, i + 1, 1)) THEN 0 ELSE -1 END, h[j + 1] - 1)")}
SELECT id1, id2, score FROM scored""")
def score_substitution(spark, sf):
    """Weights by pairs of symbols: unlike symbols of one kind (both vowels or neither) cost nothing."""
    from ..functions.kernels import Scoring

    weight = lambda a, b: 2 if a == b else 0 if (a in VOWELS) == (b in VOWELS) else -1
    p = neighbours(spark, sf).select("id1", "id2", "key1", "key2")
    return p.select("id1", "id2", C.sw_score(F.col("key1"), F.col("key2"), Scoring(subst=weight)).alias("score"))


# ---- scan and elimination ----------------------------------------------------------------------



def scan(spark, sf, queue: QueueConfig = QueueConfig(), match: MatchConfig = MatchConfig(), cfg: PipelineConfig = CFG, view=views.bib_documents, stitch: str = "exact"):
    return queue_scan(prepared_and_ordered(view(spark, sf), cfg), queue, match, stitch, cfg.warmup)


def scan_cte(prep_sql: str = S.PREP, **kw) -> str:
    return f"WITH RECURSIVE {prep_sql}, {Z.scan(S.COMPARED, **kw)}"


def scan_query(name: str, sql: str | None = None, **kw) -> None:
    def run_scan(spark, sf):
        return scan(spark, sf, **kw).pairs.select("id1", "id2", "s_year", six("score"))

    query(name, sql and f"{sql} SELECT id1, id2, s_year, round(score, 6) AS score FROM found")(run_scan)


_SCAN_WEIGHTS = {"key": 0.5, "author": 0.5, "title": 2.0, "proceeding": 2.0, "year": 1.0}
_TITLE_KEY = KeySpec((Part("title", "prefix", 12),))
scan_query("dup_pairs", scan_cte())
scan_query("dup_pairs_body", scan_cte(S.prep(S.bib(S.BODY))), view=views.bib_documents_body)
scan_query("scan_first_match", scan_cte(first=True), queue=QueueConfig(on_match="first"))
scan_query("scan_lenient", scan_cte(most=11), queue=QueueConfig(overflow="lenient"))
scan_query("scan_content_members", scan_cte(membership="content"), queue=QueueConfig(membership="content"))
scan_query("scan_cluster_entries", scan_cte(representatives=3), queue=QueueConfig(entry="cluster", representatives=3))
scan_query("scan_promote", scan_cte(promote=True), queue=QueueConfig(promote=True))
scan_query("scan_strict_threshold", scan_cte(op="gt"), match=MatchConfig(threshold_op="gt"))
scan_query("scan_all_rule", scan_cte(rule=Z.score("all"), threshold=0.6), match=MatchConfig(rule="all", threshold=0.6))
scan_query("scan_any_rule", match=MatchConfig(rule="any", threshold=0.95))
scan_query("scan_weighted_rule", scan_cte(rule=Z.score("weighted", _SCAN_WEIGHTS), reach=30), match=MatchConfig(rule="weighted", weights=_SCAN_WEIGHTS))
scan_query("scan_title_rule", scan_cte(rule=Z.score("single"), reach=30), match=MatchConfig(rule="single", field="title"))
scan_query("scan_best_authors", match=MatchConfig(authors="best_pairing"))
scan_query("scan_unstitched", stitch="none")
scan_query("scan_arrival_order", scan_cte(S.prep(S.BIB, order="record_id")), cfg=replace(CFG, order="id"))
scan_query("scan_raw_names", scan_cte(S.prep(S.BIB, std=None)), cfg=replace(CFG, names=None))
scan_query("part_dups", scan_cte(S.prep(S.PART), threshold=0.95), view=views.part_records, match=MatchConfig(threshold=0.95))
scan_query("customer_adversarial", scan_cte(S.prep(S.CUSTOMER), threshold=0.95, reach=1500), view=views.customer_records, match=MatchConfig(threshold=0.95))
scan_query("turn_dups", view=views.turn_records, cfg=replace(CFG, key=_TITLE_KEY))  # whole turns are too long for the SQL


@query("scan_known_clusters")
def scan_known_clusters(spark, sf):
    """A second pass that skips records of clusters already in the queue."""
    records = views.bib_documents(spark, sf)
    first = E.group_pairs(scan(spark, sf).pairs).select("record_id", F.col("group_id").alias("cluster_id"))
    clustered = records.join(first, "record_id", "left")
    cfg = replace(CFG, key=KeySpec((Part("title", "prefix", 8),)))
    return queue_scan(prepared_and_ordered(clustered, cfg), QueueConfig(membership="cluster")).pairs.select("id1", "id2", six("score"))


@query("cross_source_dups")
def cross_source_dups(spark, sf):
    """Pages and documents under one schema; pairs whose sides come from different sources."""
    docs = views.bib_documents(spark, sf)
    pages = views.bib_pages(spark, sf).withColumn("record_id", F.col("record_id") + F.lit(1 << 41))
    both = docs.unionByName(pages)
    pairs = queue_scan(prepared_and_ordered(both, CFG)).pairs
    source = both.select("record_id", F.split("payload_ref", ":")[0].alias("kind"), F.split("src_key", "/")[0].alias("source"))
    j = pairs.join(source.select(F.col("record_id").alias("id1"), F.col("kind").alias("k1"), F.col("source").alias("s1")), "id1")
    j = j.join(source.select(F.col("record_id").alias("id2"), F.col("kind").alias("k2"), F.col("source").alias("s2")), "id2")
    return j.where("k1 <> k2 or s1 <> s2").select("id1", "id2", six("score"))


_KEYS = [S.KEY, f"substr({S.folded('title')}, 1, 6)", f"substr(reverse({S.folded('proceeding')}), 1, 6)"]


@query("multi_pass", "SELECT id1, id2, round(max(score), 6) AS score FROM ("
       + " UNION ALL ".join(f"SELECT least(id1, id2) AS id1, greatest(id1, id2) AS id2, score FROM ({scan_cte(S.prep(S.BIB, key=k))} SELECT id1, id2, score FROM found)" for k in _KEYS) + ") GROUP BY ALL")
def multi_pass_query(spark, sf):
    keys = [KeySpec(), KeySpec((Part("title", "prefix", 6),)), KeySpec((Part("proceeding", "reversed", 6),))]
    return multi_pass(views.bib_documents(spark, sf), keys).select("id1", "id2", six("score"))


@query("scan_stats", scan_cte() + """ SELECT count(*) AS records, CAST(sum(compared) AS BIGINT) AS comparisons, count_if(pushed) AS pushes, CAST(greatest(count_if(pushed) - 10, 0) AS BIGINT) AS evictions,
 count_if(known) AS skips, CAST(sum(len(got)) AS BIGINT) AS hits FROM walk WHERE n >= 0 AND (SELECT fine FROM held)""")
def scan_stats(spark, sf):
    return total_stats(scan(spark, sf).stats).select("records", "comparisons", "pushes", "evictions", "skips", "hits")


@query("scan_work")
def scan_work(spark, sf):
    """Field alignments and matrix cells that the bounds left to do, against four alignments a comparison."""
    t = total_stats(scan(spark, sf).stats)
    return t.select("comparisons", "field_alignments", "dp_cells", F.round(F.col("field_alignments") / (4 * F.col("comparisons")), 6).alias("aligned_share"))


_SIZES = (2, 5, 10, 20, 50)


def _counted(w: int) -> str:
    return f"SELECT {w} AS w, records, comparisons FROM ({scan_cte(most=w, reach=3 * w + 40)} SELECT count(*) AS records, CAST(sum(compared) AS BIGINT) AS comparisons FROM walk WHERE n >= 0 AND (SELECT fine FROM held))"


@query("cost_compare", "SELECT CAST(w AS INTEGER) AS w, records, comparisons, CAST(records * (records - 1) / 2 AS BIGINT) AS all_pairs, round(1 - comparisons / (records * (records - 1) / 2), 6) AS saved FROM ("
       + " UNION ALL ".join(map(_counted, _SIZES)) + ")")
def cost_compare(spark, sf):
    """Comparisons that scans with several queue sizes really made, against all pairs."""
    ordered = prepared_and_ordered(views.bib_documents(spark, sf), CFG)
    out = None
    for w in _SIZES:
        t = total_stats(queue_scan(ordered, QueueConfig(size=w)).stats).select(F.lit(w).alias("w"), "records", "comparisons")
        out = t if out is None else out.unionByName(t)
    every = F.col("records") * (F.col("records") - 1) / 2
    return out.select("w", "records", "comparisons", every.cast("long").alias("all_pairs"), F.round(V.reduction(F.col("comparisons"), F.col("records")), 6).alias("saved"))


@query("overlap_truth", f"WITH {S.TRUTH} SELECT id1, id2, round(jaccard, 6) AS jaccard FROM truth")
def overlap_truth(spark, sf):
    return V.overlap_truth(read_table(spark, sf, "documents", ["doc_id", "text"])).select("id1", "id2", six("jaccard"))


def truth_groups(spark, sf) -> DataFrame:
    return V.overlap_groups(read_table(spark, sf, "documents", ["doc_id", "text"]))


@query("dup_groups", f"WITH RECURSIVE {S.TRUTH}, {S.GROUPS} SELECT record_id, group_id FROM groups")
def dup_groups(spark, sf):
    """Closure of the overlap pairs."""
    return truth_groups(spark, sf)


@query("group_lists", f"WITH RECURSIVE {S.TRUTH}, {S.GROUPS} SELECT group_id, array_to_string(list_sort(list(record_id)), ',') AS members FROM groups GROUP BY group_id")
def group_lists(spark, sf):
    return E.group_lists(truth_groups(spark, sf)).select("group_id", F.array_join(F.transform("members", lambda x: x.cast("string")), ",").alias("members"))


@query("star_groups", f"""WITH {S.TRUTH}, joined AS (SELECT id2 AS record_id, arg_min(id1, (-jaccard, id1)) AS group_id FROM truth GROUP BY id2)
SELECT record_id, group_id FROM joined UNION ALL SELECT DISTINCT group_id, group_id FROM joined WHERE group_id NOT IN (SELECT record_id FROM joined)""")
def star_groups(spark, sf):
    pairs = V.overlap_truth(read_table(spark, sf, "documents", ["doc_id", "text"])).withColumnRenamed("jaccard", "score")
    return E.group_pairs(staged(pairs, "pairs"), "star")


_MEMBERS = f"WITH RECURSIVE {S.PREP}, {S.TRUTH}, {S.GROUPS}, m AS (SELECT p.*, group_id FROM groups JOIN prep p USING (record_id))"


def survivors_sql(order: str, extra: str = "") -> str:
    return f"""{_MEMBERS}, r AS (SELECT record_id, group_id, row_number() OVER (PARTITION BY group_id ORDER BY {order}) AS place FROM m {extra})
SELECT a.record_id AS removed_id, b.record_id AS survivor_id FROM r a JOIN r b ON a.group_id = b.group_id AND b.place = 1 WHERE a.place > 1"""


@query("keep_max_year", survivors_sql("year DESC NULLS LAST, record_id"))
def keep_max_year(spark, sf):
    return E.removed(views.bib_documents(spark, sf).select("record_id", "year"), truth_groups(spark, sf))


@query("keep_first", survivors_sql("sort_key, record_id"))
def keep_first(spark, sf):
    return E.removed(ordered(spark, sf).select("record_id", "seq"), truth_groups(spark, sf), "first")


@query("keep_most_complete", survivors_sql("(len(authors) > 1)::INT DESC, record_id"))
def keep_most_complete(spark, sf):
    r = views.bib_documents(spark, sf).select("record_id", F.try_element_at("authors", F.lit(2)).alias("second"))
    return E.removed(r, truth_groups(spark, sf), "complete", columns=["second"])


@query("keep_best_quality", survivors_sql("quality DESC NULLS LAST, record_id", "LEFT JOIN labels l ON l.doc_id = m.record_id"))
def keep_best_quality(spark, sf):
    labels = read_table(spark, sf, "labels", ["doc_id", "quality"])
    r = views.bib_documents(spark, sf).select("record_id").join(labels, F.col("record_id") == F.col("doc_id"), "left").drop("doc_id")
    return E.removed(r, truth_groups(spark, sf), "quality")


@query("clean_records", f"""{_MEMBERS}, gone AS (SELECT record_id FROM (SELECT record_id, row_number() OVER (PARTITION BY group_id ORDER BY year DESC NULLS LAST, record_id) AS place FROM m) WHERE place > 1)
SELECT record_id, title, year FROM prep WHERE record_id NOT IN (SELECT record_id FROM gone)""")
def clean_records(spark, sf):
    records = views.bib_documents(spark, sf)
    gone = E.removed(records.select("record_id", "year"), truth_groups(spark, sf))
    return E.clean(records, gone).select("record_id", "title", "year")


@query("merged_groups", f"""{_MEMBERS}, t AS (SELECT group_id, title, count(*) AS n FROM m GROUP BY ALL), top AS (SELECT group_id, title, row_number() OVER (PARTITION BY group_id ORDER BY n DESC, title) AS k FROM t)
SELECT group_id, count(*) AS members, max(year) AS year, arg_max(proceeding, (len(proceeding), proceeding)) AS proceeding, any_value(top.title) AS title FROM m JOIN top USING (group_id) WHERE k = 1 GROUP BY group_id""")
def merged_groups(spark, sf):
    records = views.bib_documents(spark, sf)
    out = E.merge_groups(records, truth_groups(spark, sf), {"title": "mode", "proceeding": "longest", "year": "max"})
    return out.select("group_id", "members", "year", "proceeding", "title")


@query("line_latest", "SELECT l_orderkey, l_linenumber, max(l_shipdate) AS l_shipdate, count(*) AS copies FROM lineitem GROUP BY ALL")
def line_latest(spark, sf):
    li = views.line_records(spark, sf).select("l_orderkey", "l_linenumber", "l_shipdate")
    return li.groupBy("l_orderkey", "l_linenumber").agg(F.max("l_shipdate").alias("l_shipdate"), F.count(F.lit(1)).alias("copies"))


@query("orders_latest", """SELECT o_custkey, o_orderkey, o_orderdate FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey) AS k FROM orders) WHERE k = 1""")
def orders_latest(spark, sf):
    o = read_table(spark, sf, "orders", ["o_custkey", "o_orderkey", "o_orderdate"])
    best = o.groupBy("o_custkey").agg(F.max_by(F.struct("o_orderkey", "o_orderdate"), F.struct("o_orderdate", -F.col("o_orderkey"))).alias("b"))
    return best.select("o_custkey", "b.o_orderkey", "b.o_orderdate")


def whole_texts(spark, sf):
    """The last check before a document goes: its whole text overlaps with the other's by four fifths."""
    docs = read_table(spark, sf, "documents", ["doc_id", "text"])
    return lambda pairs: V.same_texts(pairs, docs)


_CHECKED = f"""{scan_cte()}, {S.VERIFIED}, {Z.grouped('verified')},
places AS (SELECT record_id, group_id, row_number() OVER (PARTITION BY group_id ORDER BY year DESC NULLS LAST, record_id) AS place FROM g_groups JOIN prep USING (record_id)),
gone AS MATERIALIZED (SELECT a.record_id AS removed_id, b.record_id AS survivor_id FROM places a JOIN places b ON a.group_id = b.group_id AND b.place = 1 WHERE a.place > 1)"""


@query("pipeline_records", f"{_CHECKED} SELECT record_id, title, year FROM prep WHERE record_id NOT IN (SELECT removed_id FROM gone)")
def pipeline_records(spark, sf):
    return run(views.bib_documents(spark, sf), CFG, whole_texts(spark, sf)).clean.select("record_id", "title", "year")


@query("removed", f"{_CHECKED} SELECT removed_id, survivor_id FROM gone")
def removed_records(spark, sf):
    return run(views.bib_documents(spark, sf), CFG, whole_texts(spark, sf)).removed


_QUEUED = f"{scan_cte()}, {Z.grouped('found')}"


@query("queue_groups", f"{_QUEUED} SELECT record_id, group_id FROM g_groups")
def queue_groups(spark, sf):
    """Closure of the pairs that the queue found."""
    return E.group_pairs(scan(spark, sf).pairs)


@query("queue_group_lists", f"{_QUEUED} SELECT group_id, array_to_string(list_sort(list(record_id)), ',') AS members FROM g_groups GROUP BY group_id")
def queue_group_lists(spark, sf):
    return E.group_lists(E.group_pairs(scan(spark, sf).pairs)).select("group_id", F.array_join(F.transform("members", lambda x: x.cast("string")), ",").alias("members"))


@query("queue_star_groups", f"""{scan_cte()}, joined AS MATERIALIZED (SELECT id2 AS record_id, arg_min(id1, (-score, id1)) AS group_id FROM found GROUP BY id2)
SELECT record_id, group_id FROM joined UNION ALL SELECT DISTINCT group_id, group_id FROM joined WHERE group_id NOT IN (SELECT record_id FROM joined)""")
def queue_star_groups(spark, sf):
    return E.group_pairs(scan(spark, sf).pairs, "star")


@query("queue_keep_max_year", f"""{_QUEUED}, places AS MATERIALIZED (SELECT record_id, group_id, row_number() OVER (PARTITION BY group_id ORDER BY year DESC NULLS LAST, record_id) AS place FROM g_groups JOIN prep USING (record_id))
SELECT a.record_id AS removed_id, b.record_id AS survivor_id FROM places a JOIN places b ON a.group_id = b.group_id AND b.place = 1 WHERE a.place > 1""")
def queue_keep_max_year(spark, sf):
    """The method as published: of every group of found pairs the record of the greatest year stays."""
    return run(views.bib_documents(spark, sf)).removed


def first_records(spark, sf, n: int = 860) -> DataFrame:
    """As many records as the published experiment had: its size is what this workload repeats."""
    return views.bib_documents(spark, sf).orderBy("record_id").limit(n)


_FIRST = S.prep(f"SELECT * FROM ({S.BIB}) ORDER BY record_id LIMIT 860")


@query("pipeline_860", f"""{scan_cte(_FIRST)}, {Z.grouped('found')}, places AS MATERIALIZED (SELECT record_id, group_id, row_number() OVER (PARTITION BY group_id ORDER BY year DESC NULLS LAST, record_id) AS place FROM g_groups JOIN prep USING (record_id))
SELECT p.record_id, coalesce(group_id, p.record_id) AS group_id, coalesce(place, 1) = 1 AS kept FROM prep p LEFT JOIN places USING (record_id)""")
def pipeline_860(spark, sf):
    """The published experiment end to end at its size: every record with its group and whether it stays."""
    records = staged(first_records(spark, sf), "first")
    r = run(records)
    gone = r.removed.select(F.col("removed_id").alias("record_id"), F.lit(False).alias("stays"))
    out = records.select("record_id").join(r.groups, "record_id", "left").join(gone, "record_id", "left")
    return out.select("record_id", F.coalesce("group_id", "record_id").alias("group_id"), F.coalesce("stays", F.lit(True)).alias("kept"))


@query("stage_seconds")
def stage_seconds(spark, sf):
    """Seconds of each stage of the whole method."""
    seconds = run(views.bib_documents(spark, sf), CFG, whole_texts(spark, sf)).seconds
    return spark.createDataFrame([(k, float(v)) for k, v in seconds.items()], "stage string, seconds double")


@query("keep_latest", """WITH r AS (SELECT o_orderkey, o_custkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC NULLS LAST, o_orderkey) AS k FROM orders)
SELECT a.o_orderkey AS removed_id, b.o_orderkey AS survivor_id FROM r a JOIN r b ON a.o_custkey = b.o_custkey AND b.k = 1 WHERE a.k > 1""")
def keep_latest(spark, sf):
    """Of a customer's orders the latest stays."""
    o = read_table(spark, sf, "orders", ["o_custkey", "o_orderkey", "o_orderdate"])
    groups = o.select(F.col("o_orderkey").alias("record_id"), F.col("o_custkey").alias("group_id"))
    return E.removed(o.select(F.col("o_orderkey").alias("record_id"), "o_orderdate"), groups, "latest", recency="o_orderdate")


@query("medoids")
def medoids(spark, sf):
    groups = truth_groups(spark, sf).join(views.bib_documents(spark, sf).select("record_id", "title"), "record_id")
    return groups.groupBy("group_id").agg(C.medoid_of(F.col("title"), F.col("record_id")).alias("medoid"))


# ---- baselines ---------------------------------------------------------------------------------


_EVERY = f"WITH RECURSIVE {S.PREP}, {Z.matched(S.COMPARED, Z.score('mean'), 0.7, 'ge', 'x.record_id < y.record_id')}"


@query("all_pairs_scan", f"{_EVERY} SELECT x.record_id AS id1, y.record_id AS id2, round(score, 6) AS score FROM match m JOIN r x ON x.seq = m.i JOIN r y ON y.seq = m.j")
def all_pairs_scan(spark, sf):
    return B.all_pairs(staged(prep(spark, sf), "prep"), MatchConfig(), max_records=1_000_000, blocks=8).select("id1", "id2", six("score"))


@query("exact_dups", f"WITH {S.PREP} SELECT min(record_id) AS keep_id, count(*) AS copies FROM prep GROUP BY author_text, title, proceeding, year HAVING count(*) > 1")
def exact_dups(spark, sf):
    return B.exact_dups(prep(spark, sf), ["author_text", "title", "proceeding", "year"])


_NB = f"WITH {S.PREP}, p AS (SELECT x.record_id AS id1, y.record_id AS id2, x.title AS t1, y.title AS t2, x.sort_key AS k1, y.sort_key AS k2 FROM ranked x JOIN ranked y ON y.seq = x.seq + 1)"


@query("edit_similarity", f"{_NB} SELECT id1, id2, CASE WHEN greatest(len(t1), len(t2)) > 0 THEN round(1 - levenshtein({S.one_byte('t1')}, {S.one_byte('t2')}) / greatest(len(t1), len(t2)), 6) ELSE 1.0 END AS similarity FROM p")
def edit_similarity(spark, sf):
    """Every pair of neighbours, edits and lengths counted in characters."""
    return neighbours(spark, sf).select("id1", "id2", F.round(B.levenshtein_similarity(F.col("title1"), F.col("title2")), 6).alias("similarity"))


@query("winkler_similarity", f"{_NB} SELECT id1, id2, round(jaro_winkler_similarity(k1, k2), 6) AS similarity FROM p")
def winkler_similarity(spark, sf):
    return neighbours(spark, sf).select("id1", "id2", F.round(B.jaro_winkler(F.col("key1"), F.col("key2")), 6).alias("similarity"))


@query("transposition_distance", f"{_NB} SELECT id1, id2, CAST(damerau_levenshtein(k1, k2) AS INTEGER) AS distance FROM p")
def transposition_distance(spark, sf):
    return neighbours(spark, sf).select("id1", "id2", B.transposition_distance(F.col("key1"), F.col("key2")).alias("distance"))


_GR = lambda c: f"list_distinct(list_transform(range(1, greatest(len({c}) - 1, 1) + 1), lambda i: substr({c}, i, 2)))"


@query("qgram_similarity", f"{_NB}, s AS (SELECT id1, id2, {_GR('t1')} AS x, {_GR('t2')} AS y FROM p) SELECT id1, id2, round(len(list_intersect(x, y)) / (len(x) + len(y) - len(list_intersect(x, y))), 6) AS similarity FROM s")
def qgram_similarity(spark, sf):
    return neighbours(spark, sf).select("id1", "id2", F.round(B.qgram_jaccard(F.col("title1"), F.col("title2")), 6).alias("similarity"))


@query("window_candidates", f"WITH {S.PREP} SELECT x.record_id AS id1, y.record_id AS id2 FROM ranked x JOIN ranked y ON y.seq > x.seq AND y.seq - x.seq < 10")
def window_candidates(spark, sf):
    return B.window_candidates(ordered(spark, sf), 10).select("id1", "id2")


@query("window_pairs", f"WITH RECURSIVE {S.PREP}, {Z.matched(S.COMPARED, Z.score('mean'), 0.7, 'ge', 'x.seq < y.seq AND y.seq - x.seq < 10')} SELECT x.record_id AS id1, y.record_id AS id2, round(score, 6) AS score FROM match m JOIN r x ON x.seq = m.i JOIN r y ON y.seq = m.j")
def window_pairs(spark, sf):
    return B.window_pairs(ordered(spark, sf), 10).select("id1", "id2", six("score"))


@query("block_candidates", f"WITH {S.PREP} SELECT x.record_id AS id1, y.record_id AS id2 FROM prep x JOIN prep y ON x.sort_key = y.sort_key AND x.record_id < y.record_id")
def block_candidates(spark, sf):
    return B.block_candidates(prep(spark, sf)).select("id1", "id2")


@query("block_pairs", f"WITH RECURSIVE {S.PREP}, {Z.matched(S.COMPARED, Z.score('mean'), 0.7, 'ge', 'x.key = y.key AND x.record_id < y.record_id')} SELECT x.record_id AS id1, y.record_id AS id2, round(score, 6) AS score FROM match m JOIN r x ON x.seq = m.i JOIN r y ON y.seq = m.j")
def block_pairs(spark, sf):
    return B.block_pairs(prep(spark, sf)).select("id1", "id2", six("score"))


# ---- measures ----------------------------------------------------------------------------------


def exact_pairs(spark, sf) -> DataFrame:
    d = read_table(spark, sf, "documents", ["doc_id", "text"]).select("doc_id", F.sha2("text", 256).alias("h"))
    return d.alias("a").join(d.alias("b"), (F.col("a.h") == F.col("b.h")) & (F.col("a.doc_id") < F.col("b.doc_id"))).select(F.col("a.doc_id").alias("id1"), F.col("b.doc_id").alias("id2"))


_RATES = "round(100.0 * correct / nullif(actual, 0), 6) AS recall, round(100.0 * (identified - correct) / nullif(identified, 0), 6) AS fp, round(100 - 100.0 * correct / nullif(actual, 0), 6) AS fn, round(100 - 100.0 * (identified - correct) / nullif(identified, 0), 6) AS precision"


@query("evaluate_pairs", f"WITH {S.TRUTH}, {S.EXACT}, m AS (SELECT (SELECT count(*) FROM exact) AS identified, (SELECT count(*) FROM exact JOIN truth USING (id1, id2)) AS correct, (SELECT count(*) FROM truth) AS actual) SELECT 'pair' AS unit, identified, correct, actual, {_RATES} FROM m")
def evaluate_pairs(spark, sf):
    """Exact removal measured against the overlap truth."""
    return V.evaluate(exact_pairs(spark, sf), V.overlap_truth(read_table(spark, sf, "documents", ["doc_id", "text"])))


@query("evaluate_records", f"WITH {S.TRUTH}, {S.EXACT}, p AS (SELECT id1 AS id FROM exact UNION SELECT id2 FROM exact), t AS (SELECT id1 AS id FROM truth UNION SELECT id2 FROM truth), m AS (SELECT (SELECT count(*) FROM p) AS identified, (SELECT count(*) FROM p JOIN t USING (id)) AS correct, (SELECT count(*) FROM t) AS actual) SELECT 'record' AS unit, identified, correct, actual, {_RATES} FROM m")
def evaluate_records(spark, sf):
    return V.evaluate(exact_pairs(spark, sf), V.overlap_truth(read_table(spark, sf, "documents", ["doc_id", "text"])), "record")


@query("redundancy", f"{_MEMBERS} SELECT (SELECT count(*) - count(DISTINCT group_id) FROM groups) AS removed, (SELECT count(*) FROM documents) AS records, round((SELECT count(*) - count(DISTINCT group_id) FROM groups) / (SELECT count(*) FROM documents), 6) AS redundancy")
def redundancy(spark, sf):
    records = views.bib_documents(spark, sf)
    return V.redundancy(E.removed(records.select("record_id", "year"), truth_groups(spark, sf)), records)


@query("completeness_window", f"WITH {S.PREP}, {S.TRUTH}, f AS (SELECT least(x.record_id, y.record_id) AS id1, greatest(x.record_id, y.record_id) AS id2 FROM ranked x JOIN ranked y ON y.seq > x.seq AND y.seq - x.seq < 10), m AS (SELECT count(f.id1) AS found, count(*) AS brute FROM truth LEFT JOIN f USING (id1, id2)) SELECT found, brute, round(found / nullif(brute, 0), 6) AS completeness FROM m")
def completeness_window(spark, sf):
    """Share of the overlap pairs that stand within ten ranks."""
    return V.completeness(B.window_candidates(ordered(spark, sf), 10), V.overlap_truth(read_table(spark, sf, "documents", ["doc_id", "text"])))


@query("completeness_queue", f"""WITH brute AS MATERIALIZED ({_EVERY} SELECT least(x.record_id, y.record_id) AS id1, greatest(x.record_id, y.record_id) AS id2 FROM match m JOIN r x ON x.seq = m.i JOIN r y ON y.seq = m.j),
f AS MATERIALIZED (SELECT DISTINCT least(id1, id2) AS id1, greatest(id1, id2) AS id2, 1 AS hit FROM ({scan_cte()} SELECT id1, id2 FROM found)),
m AS (SELECT count(hit) AS found, count(*) AS brute FROM brute LEFT JOIN f USING (id1, id2)) SELECT found, brute, round(found / nullif(brute, 0), 6) AS completeness FROM m""")
def completeness_queue(spark, sf):
    """Both sides read one stored table, so whole texts are read once."""
    p = staged(prep(spark, sf).select("record_id", *B.COMPARED), "prep")
    found = queue_scan(stored_in_order(p, CFG), CFG.queue, CFG.match, CFG.stitch, CFG.warmup).pairs
    return V.completeness(found, B.all_pairs(p, MatchConfig(), max_records=1_000_000))


def sweep_settings(values, change) -> list:
    return [(str(v), change(CFG, v)) for v in values]


@query("sweep_threshold")
def sweep_threshold(spark, sf):
    return V.sweep(views.bib_documents(spark, sf), truth_groups(spark, sf), sweep_settings((0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9), V.with_threshold))


def _swept(w: int) -> str:
    return f"""SELECT '{w}' AS setting, 'pair' AS unit, * FROM ({scan_cte(most=w, reach=3 * w + 40)}, {Z.grouped('found')}, {S.TRUTH}, {Z.grouped('truth', 't')},
 p AS MATERIALIZED (SELECT x.record_id AS id1, y.record_id AS id2 FROM g_groups x JOIN g_groups y ON x.group_id = y.group_id AND x.record_id < y.record_id),
 t AS MATERIALIZED (SELECT x.record_id AS id1, y.record_id AS id2 FROM t_groups x JOIN t_groups y ON x.group_id = y.group_id AND x.record_id < y.record_id),
 m AS (SELECT (SELECT count(*) FROM p) AS identified, (SELECT count(*) FROM p JOIN t USING (id1, id2)) AS correct, (SELECT count(*) FROM t) AS actual)
 SELECT identified, correct, actual, {_RATES}, (SELECT CAST(sum(compared) AS BIGINT) FROM walk) AS comparisons, (SELECT count(*) FROM found) AS hits FROM m)"""


@query("sweep_queue", " UNION ALL ".join(map(_swept, _SIZES)))
def sweep_queue(spark, sf):
    return V.sweep(views.bib_documents(spark, sf), truth_groups(spark, sf), sweep_settings((2, 5, 10, 20, 50), V.with_queue))


def dirty_truth(spark, sf) -> tuple[DataFrame, DataFrame]:
    same = ["title", "proceeding", "year"]
    records = staged(views.bib_documents(spark, sf), "records")  # read twice below
    firsts = records.groupBy(*same).agg(F.min("record_id").alias("record_id")).select("record_id")  # the least id, so reruns agree
    dirty = staged(make_dirty(records.join(firsts, "record_id", "left_semi")), "dirty")
    return dirty, dirty.select("record_id", F.col("true_group").alias("group_id"))


@query("sweep_threshold_dirty")
def sweep_threshold_dirty(spark, sf):
    dirty, truth = dirty_truth(spark, sf)
    return V.sweep(dirty, truth, sweep_settings((0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9), V.with_threshold))


@query("ablation")
def ablation(spark, sf):
    dirty, truth = dirty_truth(spark, sf)
    keys = {"title_key": KeySpec((Part("title", "prefix", 6),)), "year_key": KeySpec((Part("year", "year2"),)), "one_author_key": KeySpec((Part("authors", "author", 3, 1), Part("year", "year2")))}
    settings = [("full", CFG), *((k, replace(CFG, key=v)) for k, v in keys.items()), ("raw_names", replace(CFG, names=None)), ("no_sort", replace(CFG, order="id")), ("no_prune", replace(CFG, match=MatchConfig(prune=False))), ("star", replace(CFG, grouping="star"))]
    return V.sweep(dirty, truth, settings)


@query("dirty_counts", None)
def dirty_counts(spark, sf):
    return make_dirty(views.bib_documents(spark, sf)).groupBy("op").agg(F.count(F.lit(1)).alias("n"))
