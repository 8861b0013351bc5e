"""SQL of the record views, for the independent engine that checks results."""

from __future__ import annotations

from ..functions.text import ACCENTED, PLAIN


def fold(x: str) -> str:
    return f"replace(translate({x}, '{ACCENTED}', '{PLAIN}'), 'ß', 'ss')"


def consonants(x: str, n: int = 3) -> str:
    return f"substr(regexp_replace(upper({fold(x)}), '[^B-DF-HJ-NP-TV-Z]', '', 'g'), 1, {n})"


def author_key(x: str, n: int = 3) -> str:
    last = f"list_extract(string_split(trim({x}), ' '), -1)"
    return f"coalesce({consonants(last, n)} || upper({fold(f'substr(trim({x}), 1, 1)')}), '')"


def standard(x: str) -> str:
    return f"array_to_string(list_concat(list_transform(string_split({x}, ' ')[1:len(string_split({x}, ' ')) - 1], lambda t: substr(t, 1, 1) || '.'), string_split({x}, ' ')[-1:]), ' ')"


def bib(words: str) -> str:
    return f"""SELECT doc_id AS record_id, source || '/' || doc_id AS src_key,
  list_filter([CASE WHEN len(w) >= 1 THEN array_to_string(w[1:2], ' ') END, CASE WHEN len(w) >= 3 THEN array_to_string(w[3:4], ' ') END], lambda a: a IS NOT NULL) AS authors,
  array_to_string(w[5:16], ' ') AS title, array_to_string(w[greatest(len(w) - 5, 1):len(w)], ' ') AS proceeding,
  CAST(1970 + n_chars % 40 AS INTEGER) AS year, 'documents:' || doc_id AS payload_ref
  FROM (SELECT doc_id, source, n_chars, {words} AS w FROM documents)"""


WORDS = r"regexp_extract_all(coalesce(text, ''), '\p{L}+')"
BODY = r"""CASE WHEN len(regexp_extract_all(CASE WHEN instr(text, chr(10)) > 0 THEN substr(text, instr(text, chr(10)) + 1) ELSE '' END, '\p{L}+')) >= 4
 THEN regexp_extract_all(substr(text, instr(text, chr(10)) + 1), '\p{L}+') ELSE regexp_extract_all(text, '\p{L}+') END"""
BIB = bib(WORDS)
KEY = f"{author_key('authors[1]')} || {author_key('authors[2]')} || coalesce(lpad(CAST(year % 100 AS VARCHAR), 2, '0'), '')"
STD = f"list_transform(authors, lambda x: {standard('x')})"


def prep(bib_sql: str, std: str | None = STD, key: str = KEY, order: str = "sort_key, record_id") -> str:
    """CTEs bib, prep (with author_text and sort_key) and ranked of a record view."""
    return f"""bib AS ({bib_sql}),
prep AS (SELECT *, coalesce(array_to_string(authors_std, ', '), '') AS author_text FROM (SELECT *, {std or 'authors'} AS authors_std, {key} AS sort_key FROM bib)),
ranked AS (SELECT *, row_number() OVER (ORDER BY {order}) - 1 AS seq FROM prep)"""


#: bib and prep: the records, and the records with standard names and sort key
PREP = prep(BIB)
#: what a queue scan compares
COMPARED = "SELECT seq, record_id, sort_key AS key, author_text AS author, title, proceeding, year FROM ranked"
PART = "SELECT p_partkey AS record_id, [p_brand] AS authors, p_name AS title, p_type AS proceeding, p_size AS year FROM part"
CUSTOMER = "SELECT c_custkey AS record_id, [c_name] AS authors, c_mktsegment AS title, n_name AS proceeding, c_nationkey AS year FROM customer JOIN nation ON c_nationkey = n_nationkey"
TURN = r"SELECT conv_id * 1000 + turn AS record_id, [array_to_string(regexp_extract_all(text, '\p{L}+')[1:2], ' ')] AS authors, text AS title, role AS proceeding, CAST(turn AS INTEGER) AS year FROM conversations"


#: Letters outside ASCII of the given languages, each with a symbol that no title holds.
WIDE, NARROW = "ÄÇÈÉÊÍÑÓÖÜßäçèéêíñóöüÀÂÎÔÛàâîôûáúÁÚ", "!\"#$%&()*+,-./0123456789:;<=>?@[]^_"


def one_byte(x: str) -> str:
    """Titles are letters and blanks; every letter becomes one byte, as edits are counted in bytes."""
    return f"translate({x}, '{WIDE}', '{NARROW}')"


def folded(x: str) -> str:
    return f"regexp_replace(upper({fold(x)}), '[^A-Z0-9]', '', 'g')"


#: s: the shingles of five words of every document (a shorter one is one shingle as a whole)
SHINGLES = r"""w AS (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '\p{L}+') AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, list_distinct(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) ELSE [array_to_string(w, ' ')] END) AS g FROM w)"""
#: truth: pairs of documents whose shingle sets overlap by four fifths
TRUTH = f"""{SHINGLES},
g AS (SELECT doc_id, unnest(g) AS s FROM s),
n AS (SELECT doc_id, len(g) AS n FROM s),
c AS (SELECT a.doc_id AS id1, b.doc_id AS id2, count(*) AS c FROM g a JOIN g b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
truth AS MATERIALIZED (SELECT id1, id2, c / (x.n + y.n - c) AS jaccard FROM c JOIN n x ON x.doc_id = id1 JOIN n y ON y.doc_id = id2 WHERE c / (x.n + y.n - c) >= 0.8)"""
#: groups: the closure of truth; needs WITH RECURSIVE
GROUPS = """edges AS (SELECT id1 AS a, id2 AS b FROM truth UNION SELECT id2, id1 FROM truth),
reach AS (SELECT a AS record_id, a AS other FROM edges UNION SELECT r.record_id, e.b FROM reach r JOIN edges e ON e.a = r.other),
groups AS (SELECT record_id, min(other) AS group_id FROM reach GROUP BY record_id)"""
#: verified: found pairs whose whole texts overlap by four fifths
VERIFIED = f"""{SHINGLES},
verified AS MATERIALIZED (SELECT id1, id2 FROM (SELECT f.id1, f.id2, len(list_intersect(x.g, y.g)) AS c, len(x.g) AS n1, len(y.g) AS n2 FROM found f JOIN s x ON x.doc_id = f.id1 JOIN s y ON y.doc_id = f.id2) WHERE c / (n1 + n2 - c) >= 0.8)"""
EXACT = """exact AS (SELECT a.doc_id AS id1, b.doc_id AS id2 FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id)"""
#: sw over pairs(id1, id2, a, b): one row of the score matrix at a time; needs WITH RECURSIVE
ALIGN = """sw AS (SELECT id1, id2, a, b, 0 AS i, list_transform(range(0, len(b) + 1), lambda x: CAST(0 AS BIGINT)) AS h, CAST(0 AS BIGINT) AS best FROM pairs
 UNION ALL SELECT id1, id2, a, b, i + 1, h2, greatest(best, list_max(h2)) FROM (
  SELECT id1, id2, a, b, i, best, list_transform(range(0, len(b) + 1), lambda j: list_max(list_transform(range(0, j + 1), lambda k: c[k + 1] + k)) - j) AS h2 FROM (
   SELECT *, list_transform(range(0, len(b) + 1), lambda j: CASE WHEN j = 0 THEN CAST(0 AS BIGINT) ELSE greatest(0, h[j] + CASE WHEN substr(b, j, 1) = substr(a, i + 1, 1) THEN 2 ELSE -1 END, h[j + 1] - 1) END) AS c
   FROM sw WHERE i < len(a)))),
scored AS (SELECT id1, id2, a, b, best AS score FROM sw WHERE i = len(a))"""
