import math

import duckdb
import pytest

import __spark_entry__ as entry_module

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = [n for n in entry_module.oracle_sql() if n.startswith(("view_", "key_", "make_", "pair_", "evaluate_", "keep_max", "star_", "op_as_of", "op_theta", "op_interval", "stream_tumbling", "redundancy",
                                                                 "dup_pairs", "scan_cluster", "scan_promote", "scan_first", "scan_stats", "removed", "pipeline_records", "align_", "score_"))]


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6) + 0.0
    return float(v) if hasattr(v, "quantize") else v.isoformat() if hasattr(v, "isoformat") else v


@pytest.fixture(scope="module")
def engine(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_its_sql(spark, sf, engine, name):
    df = entry_module.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    r = engine.execute(entry_module.oracle_sql()[name])
    names = [d[0] for d in r.description]
    want = sorted((tuple(plain(row[names.index(c)]) for c in cols) for row in r.fetchall()), key=repr)
    assert sorted(names) == cols and got == want


def test_every_sql_has_a_query():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_entry(spark):
    assert entry_module.entry(spark).count() > 0


def test_state_of_a_block_goes_on_between_batches(spark, sf):
    stream = {(r["id1"], r["id2"]) for r in entry_module.queries()["stream_queue"](spark, sf).collect()}
    batch = {(r["id1"], r["id2"]) for r in entry_module.queries()["op_grouped_blocks"](spark, sf).collect()}
    arrow = {(r["id1"], r["id2"]) for r in entry_module.queries()["op_map_arrow"](spark, sf).collect()}
    assert stream == batch == arrow


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        before, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(before[j] + 1, row[-1] + 1, before[j - 1] + (x != y)))
    return row[-1]


def test_edit_similarity_of_all_neighbours(spark, sf):
    from approxdup.catalog.core import neighbours

    want = [(r["id1"], r["id2"], 1 - edits(r["title1"], r["title2"]) / n if (n := max(len(r["title1"]), len(r["title2"]))) else 1.0) for r in neighbours(spark, sf).collect()]
    got = {(r["id1"], r["id2"]): r["similarity"] for r in entry_module.queries()["edit_similarity"](spark, sf).collect()}
    assert len(got) == len(want) == spark.read.parquet(f"{sf}/documents.parquet").count() - 1
    assert all(abs(got[a, b] - x) < 1e-6 for a, b, x in want)


def test_dearest_orders_are_numbered_in_their_own_order(spark, tmp_path):
    spark.createDataFrame([(1,), (2,), (3,)], "c_custkey long").write.parquet(f"{tmp_path}/customer.parquet")
    rows = [(None, 1, 5.0), (8, 1, 5.0), (7, 1, 5.0), (1, 2, None), (2, 2, 1.0), (3, 2, 2.0), (4, 9, 9.0)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_totalprice double").write.parquet(f"{tmp_path}/orders.parquet")
    con = duckdb.connect()
    for t in ("customer", "orders"):
        con.execute(f"create view {t} as select * from read_parquet('{tmp_path}/{t}.parquet/*.parquet')")
    df = entry_module.queries()["op_lateral"](spark, str(tmp_path))
    want = con.execute(entry_module.oracle_sql()["op_lateral"]).fetchall()
    assert sorted(map(tuple, df.collect())) == sorted(want) == [(1, 7), (1, 8), (2, 2), (2, 3)]
    # rows of a key arrive in no order, so the numbers must not depend on it
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert "row_number() windowspecdefinition(o_custkey" in plan and "o_totalprice" in plan.split("windowspecdefinition(", 1)[1].split("specifiedwindowframe")[0]


def test_generator_makes_its_copies_of_the_given_documents(spark, sf, engine):
    df = entry_module.queries()["op_generator"](spark, sf)
    assert any("documents.parquet" in f for f in df.inputFiles())
    cols = ["record_id", "authors", "title", "proceeding", "year", "true_group"]
    want = engine.execute(f"select {', '.join(cols)} from ({entry_module.oracle_sql()['op_generator']})").fetchall()
    assert df.columns == cols and sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)
    assert len(want) == 240
