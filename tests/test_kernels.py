import random

import numpy as np
from pyspark.sql import functions as F

from approxdup.functions import columns as C
from approxdup.functions.kernels import Scoring, alignment, matrix, score_pairs, similarity

A, B = "ACACACTA", "AGCACACA"


def plain(a, b, s=Scoring(), local=True):
    o, e = s.gap, s.gap if s.gap_extend is None else s.gap_extend
    low, m, n = -(10**6), len(a), len(b)
    h = [[0] * (n + 1) for _ in range(m + 1)]
    x = [[low] * (n + 1) for _ in range(m + 1)]
    y = [[low] * (n + 1) for _ in range(m + 1)]
    if not local:
        for j in range(1, n + 1):
            h[0][j] = -(o + e * (j - 1))
        for i in range(1, m + 1):
            h[i][0] = -(o + e * (i - 1))
    best = 0
    for i in range(1, m + 1):
        for j in range(1, n + 1):
            x[i][j] = max(h[i][j - 1] - o, x[i][j - 1] - e)
            y[i][j] = max(h[i - 1][j] - o, y[i - 1][j] - e)
            w = s.subst(a[i - 1], b[j - 1]) if s.subst else s.match if a[i - 1] == b[j - 1] else s.mismatch
            h[i][j] = max(0 if local else low, h[i - 1][j - 1] + w, x[i][j], y[i][j])
            best = max(best, h[i][j])
    return best if local else h[m][n]


def test_worked_example():
    h = matrix(A, B)
    assert h.max() == 12 and h[1].tolist() == [0, 2, 1, 2, 1, 2, 1, 0, 2]
    # the recurrence gives 7 in the fourth place of the last row
    assert h[8].tolist() == [0, 2, 3, 6, 7, 10, 10, 10, 12]
    assert alignment(A, B)[:2] == ("A-CACACTA", "AGCACAC-A") == alignment(A, B, trace="greedy")[:2]
    assert score_pairs([A, "kitten", "PTRHMRLS73", "x", ""], [B, "sitting", "GRYJWTSV75", "x", "abc"]).tolist() == [12, 7, 3, 2, 0]
    assert similarity(np.array([12]), [A], [B]).tolist() == [0.75]


def test_random_pairs_against_plain_programs():
    rng = random.Random(3)
    word = lambda: "".join(rng.choices("ABCDé", k=rng.randint(0, 14)))
    a, b = [word() for _ in range(300)], [word() for _ in range(300)]
    weight = lambda c, d: 3 if c == d else (1 if {c, d} == {"A", "B"} else -2)
    for s in (Scoring(), Scoring(3, -2, 2), Scoring(gap=3, gap_extend=1), Scoring(subst=weight)):
        for local in (True, False):
            assert score_pairs(a, b, s, local).tolist() == [plain(x, y, s, local) for x, y in zip(a, b, strict=True)]


def test_similarity_invariants():
    rng = random.Random(5)
    word = lambda: "".join(rng.choices("abc ", k=rng.randint(1, 20)))
    a, b = [word() for _ in range(200)], [word() for _ in range(200)]
    s = score_pairs(a, b)
    assert (s == score_pairs(b, a)).all()
    sim = similarity(s, a, b)
    assert (sim >= 0).all() and (sim <= 1).all()
    assert (score_pairs(a, [x + "c" for x in b]) >= s).all()
    assert similarity(score_pairs(["bcd"], ["abcde"]), ["bcd"], ["abcde"])[0] == 1.0


def test_empty_policies():
    zero = score_pairs(["", ""], ["a", ""])
    assert similarity(zero, ["", ""], ["a", ""]).tolist() == [0, 0]
    assert np.isnan(similarity(zero, ["", ""], ["a", ""], empty="skip")).all()
    assert similarity(zero, ["", ""], ["a", ""], empty="both_one").tolist() == [0, 1]


def test_columns(spark):
    df = spark.createDataFrame([(A, B), ("kitten", "sitting"), ("", "abc"), (None, "abc")], "a string, b string")
    got = df.select(C.sw_score(F.col("a"), F.col("b")).alias("s"), C.sw_score_sql(F.col("a"), F.col("b")).alias("n"), C.sw_alignment(F.col("a"), F.col("b")).alias("r")).collect()
    assert [r["s"] for r in got] == [12, 7, 0, None] == [r["n"] for r in got]
    assert (got[0]["r"]["a"], got[0]["r"]["b"]) == ("A-CACACTA", "AGCACAC-A")
    C.register(spark)
    assert spark.sql("select sw_score('ACACACTA', 'AGCACACA') s, global_score('ab', 'b') g").first()["s"] == 12
    assert spark.sql("select count(*) n from align('ACACACTA', 'AGCACACA')").first()["n"] == 9
