from approxdup.cluster import connected
from approxdup.operators import eliminate as E
from approxdup.operators import evaluate as V
from approxdup.operators.criteria import combine


def test_components_of_chains_stars_and_loops(spark):
    chain = [(i, i + 1) for i in range(100, 160)]
    edges = [*chain, *[(1, k) for k in range(2, 40)], (5, 5), (None, 3), (70, 71), (71, 70), (39, 100)]
    got = {r["node"]: r["root"] for r in connected(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 1 for i in [*range(1, 40), *range(100, 161)]} | {70: 70, 71: 70}
    assert connected(spark.createDataFrame([(1, 1)], "a long, b long")).count() == 0


def test_survivors(spark):
    groups = spark.createDataFrame([(5, 5), (9, 5), (7, 5)], "record_id long, group_id long")
    records = spark.createDataFrame([(5, 1990), (9, 1992), (7, 1992), (11, None)], "record_id long, year int")
    gone = E.removed(records, groups)
    assert {(r["removed_id"], r["survivor_id"]) for r in gone.collect()} == {(5, 7), (9, 7)}
    assert {r["record_id"] for r in E.clean(records, gone).collect()} == {7, 11}


def test_star_groups_do_not_chain(spark):
    pairs = spark.createDataFrame([(1, 2, 0.9), (2, 3, 0.8), (1, 3, 0.7)], "id1 long, id2 long, score double")
    assert {(r["record_id"], r["group_id"]) for r in E.group_pairs(pairs, "star").collect()} == {(2, 1), (3, 2), (1, 1)}


def test_merge(spark):
    groups = spark.createDataFrame([(1, 1), (2, 1)], "record_id long, group_id long")
    records = spark.createDataFrame([(1, "ab", 3, ["x"]), (2, "abc", None, ["y", "x"])], "record_id long, t string, n int, a array<string>")
    r = E.merge_groups(records, groups, {"t": "longest", "n": "max", "a": "union"}).first()
    assert (r["members"], r["t"], r["n"], r["a"]) == (2, "abc", 3, ["x", "y"])


def test_measures(spark):
    pred = spark.createDataFrame([(i, i + 1000) for i in range(10)], "id1 long, id2 long")
    truth = spark.createDataFrame([(i + 1000, i) for i in range(2, 18)], "id1 long, id2 long")
    r = V.evaluate(pred, truth).first()
    assert (r["identified"], r["correct"], r["actual"], r["recall"], r["fn"], r["fp"], r["precision"]) == (10, 8, 16, 50.0, 50.0, 20.0, 80.0)
    none = V.evaluate(pred.limit(0), truth.limit(0)).first()
    assert none["recall"] is None and none["precision"] is None
    assert V.evaluate(pred, truth, "record").first()["identified"] == 20


def test_rules_on_the_printed_vectors(spark):
    rows = [(1.0, 0.88, 0.75, 0.70, 1), (0.42, 0.65, 0.50, 0.30, 0), (0.65, 0.70, 0.65, 0.76, 1), (1.0, 0.89, 0.80, 0.76, 0)]
    df = spark.createDataFrame(rows, "s_key double, s_author double, s_title double, s_proceeding double, s_year int")
    assert [round(r["m"], 3) for r in df.select(combine("mean").alias("m")).collect()] == [0.866, 0.374, 0.752, 0.690]
    assert [r["m"] >= 0.6 for r in df.select(combine("all").alias("m")).collect()] == [True, False, True, False]
