"""Near-duplicates, decontamination, language model and pipeline against brute force."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash

from approxdup.llm import decontaminate, lm, simhash, vectors

DOCS = "doc_id long, text string, n_words string, score string"


def lowered(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def closure(n, linked):
    label = list(range(n))
    while True:
        new = [min([label[i], *[label[j] for j in range(n) if linked(i, j)]]) for i in range(n)]
        if new == label:
            return label
        label = new


@pytest.fixture(scope="module")
def texts(spark, sf):
    given = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    more = [(1000, None), (1001, ""), (1002, " \t\n"), (1003, "two words"), (1003, "two words"), (None, given[0][1]), (1004, given[1][1] + " more"), (1005, "w " * 30_000), (1006, "Σας ΑΣ É é K")]
    return [(i, t, "x", "y") for i, t in given + more]


# ---- SimHash -----------------------------------------------------------------------------------


def slow_fingerprint(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", lowered(t))
    if not w:
        return 0
    hs = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash_against_brute_force(spark, texts):
    rows = texts[:60] + texts[-9:]
    got = simhash.near_duplicates(spark.createDataFrame(rows, DOCS)).collect()
    assert len(got) == len(rows)
    fps = [slow_fingerprint(t) for _, t, *_ in rows]
    label = closure(len(rows), lambda i, j: bin(fps[i] ^ fps[j]).count("1") <= 3)
    ids = [i for i, *_ in rows]
    least = {k: min([ids[i] for i in range(len(rows)) if label[i] == k and ids[i] is not None], default=None) for k in set(label)}
    want = sorted(((ids[i], fps[i], least[label[i]]) for i in range(len(rows))), key=repr)
    assert sorted(((r["doc_id"], r["fp"] % 2**64, r["component_id"]) for r in got), key=repr) == want


def test_index_loses_no_link(spark, monkeypatch):
    rng = np.random.default_rng(0)
    base = rng.integers(0, 2**63, 60).astype(np.uint64)
    fps = list(base)
    for b in base[:40]:
        x = int(b)
        for bit in rng.choice(64, 3, replace=False):
            x ^= 1 << int(bit)
        fps.append(np.uint64(x))
    fps = np.array(sorted(set(map(int, fps))), np.uint64)
    label = closure(len(fps), lambda i, j: bin(int(fps[i]) ^ int(fps[j])).count("1") <= 3)
    for longest in (8192, 3):  # with and without posting lists cut into blocks
        monkeypatch.setattr(simhash, "LONGEST_LIST", longest)
        df = spark.createDataFrame([(int(i), int(np.int64(f.view(np.int64)))) for i, f in enumerate(fps)], "doc_id long, fp long")
        got = {r["fp"]: r["component_id"] for r in simhash.classes(df).collect()}
        assert [got[int(f.view(np.int64))] for f in fps] == label


def test_one_of_each_class_stays(spark, texts, tmp_path):
    spark.createDataFrame(texts, DOCS).write.parquet(str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d"))
    left = simhash.drop_near_duplicates(d)
    classes = {r["component_id"] for r in simhash.near_duplicates(d).collect()}
    assert left.columns == d.columns and left.count() == len(classes) == left.select("doc_id").distinct().count()
    assert {r["doc_id"] for r in left.collect()} == classes
    assert simhash.near_duplicates(d.limit(0)).count() == 0


def test_classes_without_own_id_stay_apart(spark, tmp_path):
    rows = [(None, "one text about rivers and lakes"), (None, "another text that speaks of engines"), (7, "a third text on old bridges"), (7, "a fourth text with nothing shared"),
            (None, "one text about rivers and lakes"), (7, "a third text on old bridges")]
    fps = {slow_fingerprint(t) for _, t in rows}
    assert min(bin(a ^ b).count("1") for a in fps for b in fps if a != b) > 3
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "d"))
    left = simhash.drop_near_duplicates(spark.read.parquet(str(tmp_path / "d"))).collect()
    assert sorted(((r["doc_id"], r["text"]) for r in left), key=repr) == sorted(set(rows), key=repr)


def test_hot_fingerprints_are_broadcast(spark, texts, monkeypatch):
    d = spark.createDataFrame(texts[:40] + texts[:3] * 20, DOCS)
    plain = sorted(map(tuple, simhash.near_duplicates(d).collect()), key=repr)
    for hot, held in ((5, 1_000_000), (1, 1)):
        monkeypatch.setattr(simhash, "HOT", hot)
        monkeypatch.setattr(simhash, "MOST_HELD", held)
        assert sorted(map(tuple, simhash.near_duplicates(d).collect()), key=repr) == plain


@pytest.mark.parametrize("hot", [4096, 3, 1])
def test_repeated_rows_leave_one(spark, hot, monkeypatch):
    monkeypatch.setattr(simhash, "HOT", hot)
    rows = [(1, "same text of some words", "x", "y")] * 9 + [(1, "same text of some words", None, "y"), (2, "quite another line of talk", "x", None), (2, "quite another line of talk", None, "x"), (None, None, None, None)] + [(None, None, None, None)] * 3
    left = simhash.drop_near_duplicates(spark.createDataFrame(rows, DOCS).repartition(3)).collect()
    assert {(r["doc_id"], r["text"]) for r in left} == {r[:2] for r in rows} and len(left) == 3


# ---- vectors -----------------------------------------------------------------------------------


def brute_vectors(rows, cosine=0.9):
    ok = [e is not None and len(e) > 0 and all(x is not None and math.isfinite(x) for x in e) and any(e) and i is not None for i, e in rows]
    def link(a, b):
        if not ok[a] or not ok[b] or len(rows[a][1]) != len(rows[b][1]) or a == b:
            return False
        x, y = np.array(rows[a][1], float), np.array(rows[b][1], float)
        return x @ y / np.sqrt((x @ x) * (y @ y)) >= cosine
    n = len(rows)
    links = [[j for j in range(n) if link(i, j)] for i in range(n)]
    label = closure(n, link)
    return [(rows[i][0], len(links[i]), min(rows[j][0] for j in range(n) if label[j] == label[i]) if ok[i] else rows[i][0]) for i in range(n)]


def test_vectors_against_brute_force(spark):
    rng = np.random.default_rng(4)
    rows = []
    for i in range(70):
        v = rng.normal(size=16)
        rows.append((2 * i, v.tolist()))
        if i % 3 == 0:
            rows.append((2 * i + 1, (v + rng.normal(size=16) * 0.08).tolist()))
    rows += [(900, rows[0][1]), (901, rows[0][1]), (901, rows[0][1]), (902, None), (903, []), (904, [0.0] * 16), (905, [float("nan")] + [1.0] * 15), (906, [None] + [1.0] * 15),
             (907, [1.0, 2.0, 3.0]), (908, [2.0, 4.0, 6.0]), (None, [1.0] * 16), (909, [float("inf")] * 16), (910, [5.0]), (911, [7.0]), (912, [-7.0])]
    got = vectors.near_vectors(spark.createDataFrame([(i, e, "z") for i, e in rows], "vec_id long, embedding array<double>, kept string")).collect()
    assert sorted([(r["vec_id"], r["n_links"], r["component_id"]) for r in got], key=repr) == sorted(brute_vectors(rows), key=repr)
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got)
    assert vectors.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_recall_on_hard_pairs_and_busy_cells(spark):
    rng = np.random.default_rng(5)
    x = rng.normal(size=(3000, 32))
    x /= np.linalg.norm(x, axis=1)[:, None]
    side = rng.normal(size=(500, 32))
    side -= (side * x[:500]).sum(1)[:, None] * x[:500]
    side /= np.linalg.norm(side, axis=1)[:, None]
    near = 0.91 * x[:500] + (1 - 0.91**2) ** 0.5 * side  # just above the threshold
    clump = x[0] + 0.02 * rng.normal(size=(150, 32))
    all_ = np.concatenate([x, near, clump])
    unit = all_ / np.linalg.norm(all_, axis=1)[:, None]
    links = int((unit @ unit.T >= 0.9).sum()) - len(unit)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(all_)], "vec_id long, embedding array<double>")
    for spec in (vectors.IndexSpec(), vectors.IndexSpec(part_members=60)):
        found = sum(r["n_links"] for r in vectors.near_vectors(df, spec=spec).collect())
        assert 0.98 * links <= found <= links


def test_visits_are_the_nearest_cells():
    rng = np.random.default_rng(6)
    x = rng.normal(size=(400, 8))
    grid = vectors.fit(x, 4000, vectors.IndexSpec(), 0)
    grid.set_visits(20)
    unit = x[:30] / np.linalg.norm(x[:30], axis=1)[:, None]
    a, b = grid.distances(unit)
    sums = (a[:, :, None] + b[:, None, :]).reshape(30, -1)
    assert np.allclose(np.sort(np.take_along_axis(sums, grid.visited(unit), 1), 1), np.sort(sums, 1)[:, :20])


# ---- decontamination ---------------------------------------------------------------------------


def words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lowered(t))


def judged(docs, items):
    windows = {}
    for i, t in items:
        w = words(t)
        for k in range(max(1, len(w) - 12)):
            if w and i is not None:
                windows.setdefault(tuple(w[k : k + 13]), set()).add(str(i))
    out = []
    for i, t, *_ in docs:
        w, hit, names = words(t), set(), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if (found := windows.get(tuple(w[k : k + n]))) is not None:
                    names |= found
                    hit |= set(range(k, k + n))
        out.append((i, len(w), len(hit), len(names), hashlib.sha256(",".join(sorted(names)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out, key=repr)


@pytest.fixture(scope="module")
def items(spark, sf):
    given = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    return [*given, (500, "two words"), (501, None), (502, ""), (None, "one more item"), (11, given[0][1]), (503, "ας ασ é"), (504, "W w W w W w w W w w w w w w w w")]


def test_decontamination_against_brute_force(spark, texts, items, sf):
    docs = [*texts, (2000, "x " + items[0][1].upper() + " y", "", ""), (2001, "a-b " * 400 + items[1][1], "", ""), (2002, "Two, WORDS!", "", ""), (2003, "TWO\x00words", "", "")]
    d, b = spark.createDataFrame(docs, DOCS), spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.judge(d, b).collect()
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], hashlib.sha256(",".join(r["items"]).encode()).hexdigest(), r["contaminated"]) for r in got), key=repr) == judged(docs, items)
    bad = {i for i, *_, c in judged(docs, items) if c}
    left = decontaminate.remove_documents(d, b)
    assert left.columns == d.columns and sorted((r["doc_id"] for r in left.collect()), key=repr) == sorted((i for i, *_ in docs if i not in bad), key=repr)


def test_spans_are_cut(spark, items):
    d = spark.createDataFrame([(1, "(Start) of it: " + items[0][1] + " and the end.", "", ""), (2, "clean text.", "", ""), (3, None, "", "")], DOCS)
    b = spark.createDataFrame(items[:1], "item_id long, text string")
    got = {r["doc_id"]: r["text"] for r in decontaminate.remove_spans(d, b).collect()}
    assert got == {1: "(Start) of it: and the end.", 2: "clean text.", 3: None}


def test_spans_of_odd_rows(spark, items):
    text = "(Start) of it: " + items[0][1] + " and the end."
    rows = [(1, text, "a", "b"), (1, text, "a", "b"), (None, text, "c", None), (2, None, None, None), (3, "", "", "")]
    d = spark.createDataFrame(rows, "doc_id long, text string, items string, k1 string")
    b = spark.createDataFrame(items[:1], "item_id long, text string")
    left = decontaminate.remove_spans(d, b)
    assert left.columns == d.columns and sorted(map(tuple, left.collect()), key=repr) == sorted(((i, t if t != text else "(Start) of it: and the end.", x, y) for i, t, x, y in rows), key=repr)
    assert decontaminate.remove_spans(d.limit(0), b).count() == 0
    assert sorted(map(tuple, decontaminate.remove_spans(d, b.limit(0)).collect()), key=repr) == sorted(rows, key=repr)


def test_copies_are_spread_where_hits_are_too_many_to_broadcast(spark, texts, items, monkeypatch):
    d, b = spark.createDataFrame(texts, DOCS), spark.createDataFrame(items, "item_id long, text string")
    few = sorted(map(tuple, decontaminate.judge(d, b).collect()), key=repr)
    monkeypatch.setattr(decontaminate, "MOST_BYTES", 0)
    assert sorted(map(tuple, decontaminate.judge(d, b).collect()), key=repr) == few


@pytest.mark.parametrize("key", [decontaminate._key])
def test_second_hash_does_not_follow_from_the_first(spark, key):
    import xxhash as x

    rows = spark.createDataFrame([(t,) for t in ("a", "some text", "", "É")], "text string").select("text", *key("text")).collect()
    follows = lambda k1: x.xxh64_intdigest((1).to_bytes(4, "little"), k1 % 2**64) % 2**64
    assert all(r["k2"] % 2**64 != follows(r["k1"]) for r in rows)
    seed = x.xxh64_intdigest((1).to_bytes(4, "little"), 42)
    assert rows[1]["k2"] % 2**64 == x.xxh64_intdigest(rows[1]["text"].encode(), seed)  # its own seed, over the text itself


def test_decontamination_of_empty_tables(spark, texts, items):
    d, b = spark.createDataFrame(texts, DOCS), spark.createDataFrame(items, "item_id long, text string")
    assert decontaminate.judge(d.limit(0), b).count() == 0
    assert all(r["n_hit"] == 0 and not r["contaminated"] for r in decontaminate.judge(d, b.limit(0)).collect())
    assert decontaminate.remove_documents(d, b.limit(0)).count() == len(texts)


def test_main_path_is_native(spark, sf):
    plan = decontaminate.op3_decontaminate(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# ---- language model ----------------------------------------------------------------------------


def test_language_model_against_plain_counts(spark, texts, tmp_path):
    spark.createDataFrame(texts, DOCS).write.parquet(str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d"))
    got = sorted(lm.train_and_score(d, spec=lm.LmSpec(batch_tokens=5000)).collect(), key=repr)
    fold = lambda i: zlib.crc32(str(i).encode()) % 7 if i is not None else 0
    tokens = [(i, [*re.findall(r"[^\x20\x09-\x0D]+", lowered(t)), None]) for i, t, *_ in texts]
    c = Counter(w for i, ws in tokens if fold(i) != 2 for w in ws)
    n, v = sum(c.values()), len(c)
    want = sorted(((i, fold(i) == 2, len(ws), sum(c[w] > 0 for w in ws), n, round(sum(math.log10((c[w] + 1) / (n + v + 1)) for w in ws), 6)) for i, ws in tokens), key=repr)
    assert sorted(((r["doc_id"], r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got), key=repr) == want
    other = sorted(lm.train_and_score(d, spec=lm.LmSpec(batch_tokens=400, range_keys=3000)).collect(), key=repr)
    assert np.allclose([r["score"] for r in got], [r["score"] for r in other], rtol=1e-9)  # batches and ranges do not matter
    held = [r for r in got if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    deeper = lm.train_and_score(d, spec=lm.LmSpec(order=3)).collect()
    assert len(deeper) == len(got) and all(r["score"] < 0 for r in deeper)
    assert lm.train_and_score(d.limit(0)).count() == 0


def test_scores_against_a_dictionary_model(spark, texts, tmp_path):
    """Counts in dictionaries, EM over single tokens without bins, then the score of every text."""
    spark.createDataFrame(texts, DOCS).write.parquet(str(tmp_path / "d"))
    got = lm.train_and_score(spark.read.parquet(str(tmp_path / "d"))).collect()
    fold = lambda i: zlib.crc32(str(i).encode()) % 7 if i is not None else 0
    end = object()
    tokens = [(i, [*re.findall(r"[^\x20\x09-\x0D]+", lowered(t)), end]) for i, t, *_ in texts]

    def counted(folds):
        one, two = Counter(), Counter()
        for i, ws in tokens:
            if fold(i) in folds:
                one.update(ws)
                two.update(zip([end, *ws], ws, strict=False))
        return one, two

    kept, whole = counted({0, 1, 4, 5, 6}), counted({0, 1, 3, 4, 5, 6})
    v = len(whole[0])

    def p1(w, one, lam):
        return lam * one[w] / sum_of[id(one)] + (1 - lam) / (v + 1)

    sum_of = {id(kept[0]): sum(kept[0].values()), id(whole[0]): sum(whole[0].values())}

    def em(ratios):
        lam, r = 0.5, np.array(ratios)
        for _ in range(50):
            lam = float((lam * r / (lam * r + 1 - lam)).mean())
        return min(lam, 1 - 1e-6)

    dev = [(h, w) for i, ws in tokens if fold(i) == 3 for h, w in zip([end, *ws], ws, strict=False)]
    first = em([kept[0][w] / sum_of[id(kept[0])] * (v + 1) for _, w in dev])
    by = {}
    for h, w in dev:
        if c := kept[0][h]:
            by.setdefault(min(int(math.log2(c)) + 1, lm.BUCKETS - 1), []).append(kept[1][h, w] / c / p1(w, kept[0], first))
    every = em([r for rs in by.values() for r in rs])
    lams = {b: em(rs) for b, rs in by.items()}

    def score(ws):
        total = 0.0
        for h, w in zip([end, *ws], ws, strict=False):
            c = whole[0][h]
            lam = lams.get(min(int(math.log2(c)) + 1, lm.BUCKETS - 1), every) if c else 0.0
            total += math.log10((lam * whole[1][h, w] / c if c else 0.0) + (1 - lam) * p1(w, whole[0], first))
        return total

    want = sorted((score(ws) for _, ws in tokens), reverse=True)
    assert np.allclose(sorted((r["score"] for r in got), reverse=True), want, rtol=2e-3, atol=1e-3)  # bins are an eighth of an octave wide


def test_probabilities_sum_to_one():
    w = lm.Weights(tokens=10, different=4, kept=10, levels=((0.7,), tuple([0.0] + [0.6] * 40)))
    # four known words with counts 4, 3, 2, 1 after a context seen 5 times, of which 3 go to the first and 2 to the second
    counts = [np.array([4.0, 3, 2, 1, 0]), np.array([3.0, 2, 0, 0, 0])]
    p = lm._probability(counts, [np.full(5, 5.0)], 10, w)[-1]
    assert p.sum() == pytest.approx(1.0)  # the fifth is the place of words never seen


def test_em_finds_the_weight():
    rng = np.random.default_rng(0)
    sharp = rng.random(20_000) < 0.7
    ratio = np.where(sharp, 4.0, 0.25)
    best = max(np.linspace(0.01, 0.99, 99), key=lambda x: np.log(x * ratio + 1 - x).sum())
    assert abs(lm.em(np.ones(20_000), ratio, 200) - best) < 0.02


# ---- pipeline ----------------------------------------------------------------------------------


def test_pipeline_stages_on_their_own_inputs(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = {}
    for name, stage in p.STAGES[:-1]:
        before = docs
        docs = p.staged(stage(spark, docs, sf), name)
        assert docs.columns == before.columns
        kept[name] = (before, docs)
    ids = lambda d: [r["doc_id"] for r in d.collect()]
    toxic = {r["doc_id"] for r in spark.read.parquet(f"{sf}/labels.parquet").where("toxic = 1").collect()}
    clean = {r["doc_id"] for r in spark.read.parquet(f"{sf}/labels.parquet").where("toxic = 0").collect()}
    after = set(ids(kept["toxicity"][1]))
    assert len(toxic - after) >= 0.5 * len(toxic) and len(clean & after) >= 0.97 * len(clean)
    b, a = kept["near_duplicates"]
    fps = {r["doc_id"]: slow_fingerprint(r["text"]) for r in b.collect()}
    names = sorted(fps)
    label = closure(len(names), lambda i, j: bin(fps[names[i]] ^ fps[names[j]]).count("1") <= 3)
    assert sorted(ids(a)) == sorted({names[x] for x in label})
    b, a = kept["decontamination"]
    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert sorted(ids(a)) == sorted(i for i, *_, bad in judged([(r["doc_id"], r["text"]) for r in b.collect()], bench) if not bad)
    last = p.STAGES[-1][1](spark, docs, sf).collect()
    assert len(last) == docs.count() > 0
