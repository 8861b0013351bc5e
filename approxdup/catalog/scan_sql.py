"""SQL of the queue scan, for the independent engine that checks results.

The scan is a recursion over ranks with the queue as a list of entries, each a list of ranks; whether
two records match is worked out beforehand for all pairs within ``REACH`` ranks, field by field, as
long as the fields seen so far leave a way to the threshold.  Should a queue ever hold a record from
further back, the query raises an error instead of answering.
"""

from __future__ import annotations

REACH = 60
FIELDS = ("key", "author", "proceeding", "title")


def align(name: str, pairs: str) -> str:
    """CTE ``name``: (a, b, sim) of the different strings of ``pairs`` (a, b), by anti-diagonals of the score matrix.

    ``a`` is not longer than ``b``.  Needs WITH RECURSIVE.
    """
    return f"""{name}_in AS MATERIALIZED (SELECT DISTINCT a, b FROM {pairs}),
{name}_dp AS (SELECT a, b, string_split(a, '') AS x, string_split(b, '') AS y, 2 AS d, list_transform(range(len(a) + 1), lambda i: 0) AS h1, list_transform(range(len(a) + 1), lambda i: 0) AS h2, 0 AS best
 FROM {name}_in WHERE a <> '' AND NOT contains(b, a)
 UNION ALL SELECT a, b, x, y, d + 1, h, h1, greatest(best, list_max(h)) FROM (
  SELECT a, b, x, y, d, h1, best, list_transform(range(len(x) + 1), lambda i: CASE WHEN i >= 1 AND d - i BETWEEN 1 AND len(y)
   THEN greatest(0, h2[i] + CASE WHEN x[i] = y[d - i] THEN 2 ELSE -1 END, h1[i] - 1, h1[i + 1] - 1) ELSE 0 END) AS h FROM {name}_dp WHERE d <= len(x) + len(y))),
{name} AS MATERIALIZED (SELECT a, b, best / (2.0 * len(a)) AS sim FROM {name}_dp WHERE d = len(x) + len(y) + 1
 UNION ALL SELECT a, b, CASE WHEN a = '' THEN 0.0 ELSE 1.0 END FROM {name}_in WHERE a = '' OR contains(b, a))"""


def grid(name: str, pairs: str) -> str:
    """CTE ``name``: (id1, id2, a, b, rows) with the whole score matrix of every pair, ``b`` down and ``a`` across."""
    return f"""{name}_dp AS (SELECT id1, id2, a, b, 0 AS i, [list_transform(range(len(a) + 1), lambda x: CAST(0 AS BIGINT))] AS rows FROM {pairs}
 UNION ALL SELECT id1, id2, a, b, i + 1, list_append(rows, list_transform(range(len(a) + 1), lambda j: list_max(list_transform(range(j + 1), lambda k: c[k + 1] + k)) - j)) FROM (
  SELECT *, list_transform(range(len(a) + 1), lambda j: CASE WHEN j = 0 THEN CAST(0 AS BIGINT) ELSE greatest(0, rows[-1][j] + CASE WHEN substr(a, j, 1) = substr(b, i + 1, 1) THEN 2 ELSE -1 END, rows[-1][j + 1] - 1) END) AS c
  FROM {name}_dp WHERE i < len(b))),
{name} AS MATERIALIZED (SELECT id1, id2, a, b, rows FROM {name}_dp WHERE i = len(b))"""


def trace(name: str, matrices: str, greedy: bool) -> str:
    """CTE ``name``: (id1, id2, x, y, ops) of one best local alignment, followed back from the first greatest cell."""
    here, diagonal, above, left = "rows[i + 1][j + 1]", "rows[i][j]", "rows[i][j + 1]", "rows[i + 1][j]"
    same = "CASE WHEN substr(a, j, 1) = substr(b, i, 1) THEN 2 ELSE -1 END"
    if greedy:
        op = f"CASE WHEN {diagonal} >= {above} AND {diagonal} >= {left} THEN 'm' WHEN {above} >= {left} THEN 'd' ELSE 'i' END"
    else:
        op = f"CASE WHEN {here} = {diagonal} + {same} THEN 'm' WHEN {here} = {above} - 1 THEN 'd' ELSE 'i' END"
    return f"""{name}_start AS (SELECT *, list_position(list_transform(rows, lambda r: list_max(r)), top) - 1 AS i FROM (SELECT *, list_max(list_transform(rows, lambda r: list_max(r))) AS top FROM {matrices})),
{name}_walk AS (SELECT id1, id2, a, b, rows, i, list_position(rows[i + 1], top) - 1 AS j, '' AS x, '' AS y, '' AS ops, false AS over FROM {name}_start
 UNION ALL SELECT id1, id2, a, b, rows, i - CASE WHEN go AND op <> 'i' THEN 1 ELSE 0 END, j - CASE WHEN go AND op <> 'd' THEN 1 ELSE 0 END,
  CASE WHEN NOT go THEN x WHEN op = 'd' THEN '-' || x ELSE substr(a, j, 1) || x END, CASE WHEN NOT go THEN y WHEN op = 'i' THEN '-' || y ELSE substr(b, i, 1) || y END, CASE WHEN go THEN op || ops ELSE ops END, NOT go
 FROM (SELECT *, {here} > 0 AND i > 0 AND j > 0 AS go, CASE WHEN i > 0 AND j > 0 THEN {op} END AS op FROM {name}_walk WHERE NOT over)),
{name} AS (SELECT id1, id2, x, y, ops FROM {name}_walk WHERE over)"""


def diagonals(name: str, pairs: str, whole: bool = False, opening: int = 1, extending: int | None = None) -> str:
    """CTE ``name``: (a, b, score) of the different strings of ``pairs``: local, or of the whole strings; gaps linear or affine."""
    if extending is not None:
        return _affine(name, pairs, opening, extending)
    low = -(1 << 20)
    if not whole:
        zeros = "list_transform(range(len(a) + 1), lambda i: 0)"
        return _linear(name, pairs, f"greatest(0, {_STEP.format(g=opening)})", "0", zeros, zeros, "greatest(best, list_max(h))", "0")
    edge = f"CASE WHEN i = 0 OR d = i THEN {-opening} * d ELSE {low} END"
    first = f"list_transform(range(len(a) + 1), lambda i: CASE WHEN i <= 1 THEN {-opening} ELSE {low} END)"
    zero = f"list_transform(range(len(a) + 1), lambda i: CASE WHEN i = 0 THEN 0 ELSE {low} END)"
    return _linear(name, pairs, f"greatest({_STEP.format(g=opening)})", edge, first, zero, "h[len(x) + 1]", f"{-opening} * greatest(len(a), len(b))")


_STEP = "h2[i] + CASE WHEN x[i] = y[d - i] THEN 2 ELSE -1 END, h1[i] - {g}, h1[i + 1] - {g}"


def _linear(name: str, pairs: str, cell: str, edge: str, first: str, zero: str, best: str, empty: str) -> str:
    return f"""{name}_in AS MATERIALIZED (SELECT DISTINCT a, b FROM {pairs}),
{name}_dp AS (SELECT a, b, string_split(a, '') AS x, string_split(b, '') AS y, 2 AS d, {first} AS h1, {zero} AS h2, 0 AS best FROM {name}_in WHERE a <> '' AND b <> ''
 UNION ALL SELECT a, b, x, y, d + 1, h, h1, {best} FROM (
  SELECT a, b, x, y, d, h1, best, list_transform(range(len(x) + 1), lambda i: CASE WHEN i >= 1 AND d - i BETWEEN 1 AND len(y) THEN {cell} ELSE {edge} END) AS h FROM {name}_dp WHERE d <= len(x) + len(y))),
{name} AS MATERIALIZED (SELECT a, b, best AS score FROM {name}_dp WHERE d = len(x) + len(y) + 1 UNION ALL SELECT a, b, {empty} FROM {name}_in WHERE a = '' OR b = '')"""


def _affine(name: str, pairs: str, opening: int, extending: int) -> str:
    lows = f"list_transform(range(len(a) + 1), lambda i: {-(1 << 20)})"
    zeros = "list_transform(range(len(a) + 1), lambda i: 0)"
    inside = "i >= 1 AND d - i BETWEEN 1 AND len(y)"
    return f"""{name}_in AS MATERIALIZED (SELECT DISTINCT a, b FROM {pairs}),
{name}_dp AS (SELECT a, b, string_split(a, '') AS x, string_split(b, '') AS y, 2 AS d, {zeros} AS h1, {zeros} AS h2, {lows} AS e1, {lows} AS f1, 0 AS best FROM {name}_in WHERE a <> '' AND b <> ''
 UNION ALL SELECT a, b, x, y, d + 1, h, h1, e, f, greatest(best, list_max(h)) FROM (
  SELECT *, list_transform(range(len(x) + 1), lambda i: CASE WHEN {inside} THEN greatest(0, h2[i] + CASE WHEN x[i] = y[d - i] THEN 2 ELSE -1 END, e[i + 1], f[i + 1]) ELSE 0 END) AS h FROM (
   SELECT *, list_transform(range(len(x) + 1), lambda i: CASE WHEN {inside} THEN greatest(h1[i + 1] - {opening}, e1[i + 1] - {extending}) ELSE {-(1 << 20)} END) AS e,
    list_transform(range(len(x) + 1), lambda i: CASE WHEN {inside} THEN greatest(h1[i] - {opening}, f1[i] - {extending}) ELSE {-(1 << 20)} END) AS f FROM {name}_dp WHERE d <= len(x) + len(y)))),
{name} AS MATERIALIZED (SELECT a, b, best AS score FROM {name}_dp WHERE d = len(x) + len(y) + 1 UNION ALL SELECT a, b, 0 FROM {name}_in WHERE a = '' OR b = '')"""


def grouped(pairs: str, name: str = "g") -> str:
    """CTE ``name``_groups: (record_id, group_id), the closure of ``pairs`` (id1, id2)."""
    return f"""{name}_edges AS MATERIALIZED (SELECT id1 AS a, id2 AS b FROM {pairs} UNION SELECT id2, id1 FROM {pairs}),
{name}_reach AS (SELECT a AS record_id, a AS other FROM {name}_edges UNION SELECT r.record_id, e.b FROM {name}_reach r JOIN {name}_edges e ON e.a = r.other),
{name}_groups AS MATERIALIZED (SELECT record_id, min(other) AS group_id FROM {name}_reach GROUP BY record_id)"""


def score(rule: str, weights: dict[str, float] | None = None, field: str = "title") -> str:
    """The decision over s_key, s_author, s_title, s_proceeding and s_year."""
    every = ("key", "author", "title", "proceeding", "year")
    if rule == "mean":
        return "((((s_key + s_author) + s_title) + s_proceeding) + s_year) / 5"
    if rule == "weighted":
        w = {c: (weights or {}).get(c, 0.0) for c in every}
        return "(" + " + ".join(f"{w[c]} * s_{c}" for c in every) + f") / {sum(w.values())}"
    if rule == "single":
        return f"s_{field}"
    return ("least" if rule == "all" else "greatest") + "(" + ", ".join(f"s_{c}" for c in every) + ")"


def matched(ranked: str, rule: str, threshold: float, op: str, pairs: str) -> str:
    """CTEs up to ``match`` (i, j, s_year, score): pairs of ranks that match, of those ``pairs`` selects from ``r x, r y``."""
    test = lambda known: f"({_bounded(rule, known)}) >= {threshold} - 1e-9"
    parts = [
        f"r AS MATERIALIZED (SELECT seq, record_id, coalesce(key, '') AS key, coalesce(author, '') AS author, coalesce(title, '') AS title, coalesce(proceeding, '') AS proceeding, year FROM ({ranked}))",
        f"c0 AS MATERIALIZED (SELECT x.seq AS i, y.seq AS j, CASE WHEN x.year = y.year THEN 1.0 ELSE 0.0 END AS s_year FROM r x JOIN r y ON {pairs})",
    ]
    known = ["year"]
    for n, f in enumerate(FIELDS):
        got = "".join(f", c.s_{k}" for k in known)
        known.append(f)
        if f"s_{f}" not in rule:  # the rule does not ask for this field
            parts.append(f"c{n + 1} AS MATERIALIZED (SELECT c.i, c.j{got}, CAST(NULL AS DOUBLE) AS s_{f} FROM c{n} c)")
            continue
        parts.append(f"""p{n} AS MATERIALIZED (SELECT c.i, c.j{got}, CASE WHEN len(x.{f}) <= len(y.{f}) THEN x.{f} ELSE y.{f} END AS a, CASE WHEN len(x.{f}) <= len(y.{f}) THEN y.{f} ELSE x.{f} END AS b
 FROM c{n} c JOIN r x ON x.seq = c.i JOIN r y ON y.seq = c.j WHERE {test(known[:-1])})""")
        parts.append(align(f"al{n}", f"p{n}"))
        parts.append(f"c{n + 1} AS MATERIALIZED (SELECT c.i, c.j{got}, l.sim AS s_{f} FROM p{n} c JOIN al{n} l ON c.a = l.a AND c.b = l.b)")
    sign = ">=" if op == "ge" else ">"
    parts.append(f"match AS MATERIALIZED (SELECT * FROM (SELECT i, j, s_key, s_author, s_title, s_proceeding, CAST(s_year AS INTEGER) AS s_year, {rule} AS score FROM c4) WHERE score {sign} {threshold})")
    return ",\n".join(parts)


def _bounded(rule: str, known: list[str]) -> str:
    """The rule with 1 for every similarity not known yet."""
    for f in FIELDS:
        if f not in known:
            rule = rule.replace(f"s_{f}", "1.0")
    return rule


def scan(ranked: str, rule: str | None = None, threshold: float = 0.7, op: str = "ge", most: int = 10, membership: str = "identity", first: bool = False, representatives: int = 0, promote: bool = False, reach: int = REACH) -> str:
    """CTEs up to ``found`` (i, j, record ids, score) and ``walk`` (one row for each record); ``ranked``: seq, record_id, key, author, title, proceeding, year.

    ``representatives`` 0: entries are records; else sets of the latest so many of a cluster.
    """
    rule = rule or score("mean")
    same = "x.record_id = y.record_id" if membership == "identity" else "x.key = y.key AND x.author = y.author AND x.title = y.title AND x.proceeding = y.proceeding AND x.year IS NOT DISTINCT FROM y.year"
    entry = f"list_prepend(n, q[spot])[1:{representatives}]" if representatives else "q[spot]"
    if promote:
        hit = f"list_prepend({entry}, list_concat(q[1:spot - 1], q[spot + 1:]))"
    else:
        hit = f"list_concat(list_append(q[1:spot - 1], {entry}), q[spot + 1:])" if representatives else "q"
    return f"""{matched(ranked, rule, threshold, op, f"x.seq < y.seq AND y.seq - x.seq <= {reach}")},
step AS MATERIALIZED (SELECT r.seq, coalesce(ms, []) AS ms, coalesce(ks, []) AS ks FROM r
 LEFT JOIN (SELECT j, list(i) AS ms FROM match GROUP BY j) ON j = r.seq
 LEFT JOIN (SELECT y.seq AS s, list(x.seq) AS ks FROM r x JOIN r y ON {same} AND x.seq < y.seq AND y.seq - x.seq <= {reach} GROUP BY y.seq) ON s = r.seq),
walk AS (SELECT CAST(-1 AS BIGINT) AS n, CAST([] AS BIGINT[][]) AS q, CAST([] AS BIGINT[]) AS got, CAST(0 AS BIGINT) AS compared, false AS known, false AS pushed, CAST(0 AS BIGINT) AS reach
 UNION ALL SELECT n, CASE WHEN known THEN q WHEN spot > 0 THEN {hit} ELSE list_prepend([n], q)[1:{most}] END,
  CASE WHEN known THEN CAST([] AS BIGINT[]) ELSE {'got[1:1]' if first else 'got'} END,
  CASE WHEN known THEN 0 WHEN {'true' if first else 'false'} AND len(got) > 0 THEN list_position(flatten(q), got[1]) ELSE len(flatten(q)) END, known, NOT known AND spot = 0, n - coalesce(list_min(flatten(q)), n)
 FROM (SELECT n, q, list_filter(flatten(q), lambda z: list_contains(ms, z)) AS got, list_has_any(flatten(q), ks) AS known,
  coalesce(list_position(list_transform(q, lambda e: list_has_any(e, ms)), true), 0) AS spot
  FROM (SELECT w.n + 1 AS n, w.q, s.ms, s.ks FROM walk w JOIN step s ON s.seq = w.n + 1))),
held AS (SELECT CASE WHEN max(reach) > {reach} THEN error('a queue holds records from further back than the pairs that were compared') ELSE true END AS fine FROM walk),
found AS MATERIALIZED (SELECT x.record_id AS id1, y.record_id AS id2, m.* FROM (SELECT unnest(got) AS i, n AS j FROM walk) f JOIN match m USING (i, j) JOIN r x ON x.seq = f.i JOIN r y ON y.seq = f.j WHERE (SELECT fine FROM held))"""
