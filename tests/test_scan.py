import itertools
import random
import re
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pytest

from approxdup.config import MatchConfig, PipelineConfig, QueueConfig
from approxdup.functions.kernels import Scoring, Strings, matrix, score_pairs, similarity
from approxdup.operators.criteria import Bounds, Matcher, Packed, Record, best_pairing, rule_score
from approxdup.operators.evaluate import closed_pairs, evaluate, evaluate_groups, overlap_groups, overlap_truth, same_texts
from approxdup.operators.order import order_records
from approxdup.operators.scan import QueueScan, queue_scan, queue_scans, scans_of, total_stats
from approxdup.plans.pipeline import chunks_for, prepared_and_ordered, run
from approxdup.sources.views import bib_documents


def serial(records, q: QueueConfig, m: MatchConfig):
    """The scan written out plainly: a list as queue, no bounds, no batches."""
    queue, pairs, compared = [], [], 0

    def score(a, b):
        sims = [float(similarity(score_pairs([x], [y]), [x], [y])[0]) for x, y in zip(a.fields, b.fields, strict=True)]
        return rule_score([*sims, 1.0 if a.year is not None and a.year == b.year else 0.0], m)

    for r in records:
        if q.membership == "identity" and any(e.id == r.id for s in queue for e in s):
            continue
        if q.membership == "content" and any(e.fields == r.fields and e.year == r.year for s in queue for e in s):
            continue
        if q.membership == "cluster" and r.cluster is not None and any(e.cluster == r.cluster for s in queue for e in s):
            continue
        hit = None
        for s in list(queue):
            stop = False
            for e in list(s):
                compared += 1
                v = score(r, e)
                if v >= m.threshold if m.threshold_op == "ge" else v > m.threshold:
                    pairs.append((e.id, r.id))
                    hit = s if hit is None else hit
                    if q.on_match == "first":
                        stop = True
                        break
            if stop:
                break
        if hit is None:
            queue.insert(0, [r])
            if len(queue) > q.size + (q.overflow == "lenient"):
                queue.pop()
            continue
        if q.entry == "cluster":
            hit.insert(0, r)
            del hit[q.representatives :]
        if q.promote:
            queue.remove(hit)
            queue.insert(0, hit)
    return pairs, compared


def made(n=120, seed=1):
    rng = random.Random(seed)
    base = [tuple("".join(rng.choices("abcd ", k=k)) for k in (6, 9, 14, 7)) for _ in range(n // 3)]
    out = []
    for i in range(n):
        f = list(rng.choice(base))
        if rng.random() < 0.5:
            k = rng.randrange(4)
            f[k] = f[k][:-1] + rng.choice("abcd")
        if rng.random() < 0.05:
            f[rng.randrange(4)] = ""
        out.append((rng.randrange(n) if rng.random() < 0.1 else i, tuple(f), rng.choice([1990, 1991, None])))
    out.sort(key=lambda x: (x[1][0], x[0]))
    return [Record(i, s, f, y, hash(f[0]) % 7 if s % 3 else None) for s, (i, f, y) in enumerate(out)]


@pytest.mark.parametrize(
    "q", [QueueConfig(size=s, membership=mem, on_match=on, overflow=ov) for s, mem, on, ov in itertools.product((1, 4, 10), ("identity", "content", "cluster"), ("all", "first"), ("strict", "lenient"))]
    + [QueueConfig(size=5, entry="cluster", representatives=3), QueueConfig(size=5, promote=True), QueueConfig(size=5, entry="cluster", representatives=2, promote=True, on_match="first")]
)
def test_queue_options_against_the_plain_scan(q):
    records, m = made(), MatchConfig(threshold=0.6)
    scan, pairs = QueueScan(q, m), []
    for r in records:
        pairs += [(e.id, r.id) for e, _, _ in scan.feed(r)]
    want, compared = serial(records, q, m)
    assert sorted(pairs) == sorted(want)
    assert scan.stats["comparisons"] == compared <= q.most * len(records) * q.representatives


@pytest.mark.parametrize("m", [MatchConfig(0.6, rule=r, weights={"title": 2.0, "author": 1.0}, field="title") for r in ("mean", "all", "any", "weighted", "single")] + [MatchConfig(0.6, "gt")])
def test_pruning_changes_nothing(m):
    records = made(90, 2)
    for a, b in zip(records, records[1:], strict=False):
        got = [Matcher(replace(m, prune=p)).against(a, [b])[0] for p in (True, False)]
        assert got[0] == got[1]


def test_best_pairing_against_every_pairing():
    m = MatchConfig(authors="best_pairing")
    one = lambda u, v: float(similarity(score_pairs([u], [v]), [u], [v])[0])
    for a, b in [("A. Bell, C. Dodd", "C. Dodd, A. Bel"), ("A. Bell", "C. Dodd, A. Bell, E. F"), ("", "A. B"), ("", ""), ("X, Y, Z", "X")]:
        x, y = a.split(", "), b.split(", ")
        x, y = (x, y) if len(x) <= len(y) else (y, x)
        want = sum(max(one(u, v) for v in y) for u in x) / len(x) if a and b else 0.0
        assert best_pairing([a], [b], m)[0] == pytest.approx(want)
    r = [Record(i, i, ("k", a, "title", "p"), 1990) for i, a in enumerate(["A. Bell, C. Dodd", "C. Dodd, A. Bell"])]
    assert Matcher(m).against(r[0], r[1:])[0][1][1] == 1.0 > Matcher(MatchConfig()).against(r[0], r[1:])[0][1][1]


def test_judging_ahead_changes_nothing():
    records, q, m = made(), QueueConfig(size=4), MatchConfig(threshold=0.6)
    plain, ahead = QueueScan(q, m), QueueScan(q, m)
    want = [[(o.id, s) for o, s, _ in plain.feed(r)] for r in records]
    got = []
    for i in range(0, len(records), 17):
        ahead.expect(records[i : i + 17])
        got += [[(o.id, s) for o, s, _ in ahead.feed(r)] for r in records[i : i + 17]]
    assert got == want and plain.stats == ahead.stats


def test_whole_texts_decide_before_a_document_goes(spark):
    same = "one two three four five six seven eight nine ten"
    docs = [(1, same), (2, same), (3, same + " but this one goes on with words that no other has at all"), (4, None), (5, ""), (6, "a b"), (7, "a b")]
    d = spark.createDataFrame(docs, "doc_id long, text string")
    pairs = spark.createDataFrame([(1, 2), (1, 3), (4, 5), (5, 6), (6, 7)], "id1 long, id2 long")
    assert sorted(map(tuple, same_texts(pairs, d).select("id1", "id2").collect())) == [(1, 2), (4, 5), (6, 7)]


def test_overlap_against_all_pairs(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    def grams(t):
        w = re.findall(r"[^\W\d_]+", (t or "").lower())
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}
    g = {r["doc_id"]: grams(r["text"]) for r in docs.collect()}
    want = {(a, b) for a in g for b in g if a < b and len(g[a] & g[b]) / len(g[a] | g[b]) >= 0.8}
    assert {(r["id1"], r["id2"]) for r in overlap_truth(docs).collect()} == want
    ids = sorted(g)
    label = {i: i for i in ids}
    for a, b in sorted(want):
        x, y = label[a], label[b]
        label = {i: min(x, y) if v in (x, y) else v for i, v in label.items()}
    grouped = {i: v for i, v in label.items() if sum(w == v for w in label.values()) > 1}
    assert {r["record_id"]: r["group_id"] for r in overlap_groups(docs).collect()} == grouped


def test_bad_options():
    with pytest.raises(ValueError):
        QueueConfig(size=0)
    with pytest.raises(ValueError):
        MatchConfig(rule="median")


def test_chunks_do_not_change_the_result(spark, sf):
    records, want = bib_documents(spark, sf), None
    for chunks in (1, 3, 8):
        scan = queue_scan(prepared_and_ordered(records, PipelineConfig(chunks=chunks)))
        got = sorted((r["id1"], r["id2"], round(r["score"], 9)) for r in scan.pairs.collect())
        stats = total_stats(scan.stats).first()
        want = want or (got, stats["comparisons"])
        assert (got, stats["comparisons"]) == want
        assert stats["records"] == 200 and stats["comparisons"] <= 2000
    cold = queue_scan(prepared_and_ordered(records, PipelineConfig(chunks=8)), warmup=0)
    assert sorted((r["id1"], r["id2"], round(r["score"], 9)) for r in cold.pairs.collect()) == want[0]


def test_order_is_total_and_ranked(spark):
    df = spark.createDataFrame([(i, "k" if i % 2 else "") for i in range(50)], "record_id long, sort_key string")
    rows = order_records(df, 5).orderBy("seq").collect()
    assert [r["seq"] for r in rows] == list(range(50))
    assert [(r["sort_key"], r["record_id"]) for r in rows] == sorted((("k" if i % 2 else ""), i) for i in range(50))


def test_edge_records(spark):
    rows = [(1, [], "", "", None), (2, [], "", "", None), (3, ["One"], "t", None, 1990), (3, ["One"], "t", None, 1990), (4, None, None, None, None), (5, ["Éa Öß"], "Größe", "p", 1990)]
    df = spark.createDataFrame([(i, f"s/{i}", a, t, p, y, "") for i, a, t, p, y in rows], "record_id long, src_key string, authors array<string>, title string, proceeding string, year int, payload_ref string")
    r = run(df, PipelineConfig(chunks=3))
    assert r.pairs.count() == 0  # the repeated record 3 is known by its id
    assert r.clean.count() == 6
    assert run(df.limit(0), PipelineConfig(chunks=2)).clean.count() == 0


def test_pipeline_invariants(spark, sf):
    records = bib_documents(spark, sf)
    r = run(records, PipelineConfig(chunks=4))
    groups = {x["record_id"]: x["group_id"] for x in r.groups.collect()}
    gone = {x["removed_id"]: x["survivor_id"] for x in r.removed.collect()}
    kept = {x["record_id"] for x in r.clean.collect()}
    years = {x["record_id"]: x["year"] for x in records.collect()}
    assert len(gone) + len(kept) == 200 and not kept & set(gone)
    for g in set(groups.values()):
        members = [i for i, h in groups.items() if h == g]
        left = [i for i in members if i in kept]
        assert len(left) == 1 and (years[left[0]], -left[0]) == max((years[i], -i) for i in members)


def test_groups_are_measured_as_their_pairs_are(spark):
    rng = random.Random(5)
    p, t = ([(i, rng.randrange(12)) for i in range(60) if rng.random() < 0.8] for _ in range(2))
    p, t = (spark.createDataFrame(g, "record_id long, group_id long") for g in (p, t))
    for a, b in ((p, t), (p, p), (p.limit(0), t), (p, t.limit(0))):
        for unit in ("pair", "record"):
            assert evaluate_groups(a, b, unit).collect() == evaluate(closed_pairs(a), closed_pairs(b), unit).collect()


def test_one_large_group_is_counted_not_written(spark):
    one = spark.range(200_000).selectExpr("id as record_id", "0L as group_id")
    row = evaluate_groups(one, one.where("record_id % 2 = 0")).first()
    assert (row["identified"], row["correct"], row["actual"]) == (199_999 * 100_000, 99_999 * 50_000, 99_999 * 50_000)


@pytest.mark.parametrize("s", [Scoring(), Scoring(3, -2, 1), Scoring(1, 0, 0), Scoring(2, -1, 3), Scoring(5, -4, 0)])
def test_scores_by_anti_diagonals_equal_the_whole_matrix(s):
    rng = random.Random(9)
    words = ["".join(rng.choices("abcé", k=rng.choice((0, 1, 5, 9, 17, 140)))) for _ in range(60)]
    a, b = words[:30], words[30:]
    assert score_pairs(a, b, s).tolist() == [int(matrix(u, v, s).max()) for u, v in zip(a, b, strict=True)]


@pytest.mark.parametrize("m", [MatchConfig(0.6), MatchConfig(0.6, prune=False), MatchConfig(0.6, rule="all"), MatchConfig(0.6, authors="best_pairing"), MatchConfig(0.6, empty="both_one")])
def test_all_pairs_by_blocks(m):
    from approxdup.operators import baselines

    records = made(80, 4)
    rows = [{"record_id": r.id, **dict(zip(baselines.COMPARED, r.fields, strict=False)), "year": r.year, "pair": k, "right": right}
            for k, sides in enumerate(([(r, False) for r in records], [(r, r.seq % 3 == 0) for r in records])) for r, right in sides]
    got = {}
    for k in (0, 1):
        part = pa.RecordBatch.from_pylist([r for r in rows if r["pair"] == k])
        found = [x for b in baselines._compare_blocks(m)([part.slice(0, 50), part.slice(50)]) for x in b.to_pylist()]
        got[k] = sorted((x["id1"], x["id2"], round(x["score"], 9)) for x in found)
    plain, want = Matcher(replace(m, prune=False)), {0: [], 1: []}
    for a, b in itertools.combinations(records, 2):
        if a.id != b.id and (match := plain.against(a, [b])[0]):
            found = (min(a.id, b.id), max(a.id, b.id), round(match[0], 9))
            want[0].append(found)
            want[1] += [found] if (a.seq % 3 == 0) != (b.seq % 3 == 0) else []
    assert got == {k: sorted(v) for k, v in want.items()} and got[0]
    if m.prune and m.rule == "mean" and m.authors == "joined":  # most pairs are left without an alignment
        packed = Packed(records)
        bounds = Bounds(Matcher(replace(m, threshold=0.8)), packed, np.arange(80))
        assert sum(len(bounds.open_to(i, i + 1)) for i in range(80)) < 80 * 79 // 4


def test_alignments_are_blocked_by_both_lengths(monkeypatch):
    """Of strings of all lengths little is filled up, and few like ones still go together."""
    rng = random.Random(3)
    words = ["".join(rng.choices("abcdef", k=int(10 ** rng.uniform(0.5, 3)))) for _ in range(900)]
    strings, cells, blocks, kept = Strings(words), [0, 0], [], Strings._diagonals

    def counted(self, a, b, s):
        cells[0] += int(self.length[a].max() * self.length[b].max()) * len(a)
        cells[1] += int((self.length[a] * self.length[b]).sum())
        blocks.append(len(a))
        return np.zeros(len(a), np.int64)

    monkeypatch.setattr(Strings, "_diagonals", counted)
    a, b = (np.array([rng.randrange(len(strings.words)) for _ in range(9000)]) for _ in range(2))
    strings.local_scores(a, b, Scoring())
    assert cells[0] < 4 * cells[1] and len(blocks) < 400
    monkeypatch.setattr(Strings, "_diagonals", kept)
    short = [w for w in words if len(w) < 60][:60]
    assert score_pairs(short[:30], short[30:]).tolist() == [int(matrix(u, v).max()) for u, v in zip(short[:30], short[30:], strict=True)]


def test_guessed_queues_hold_and_long_scans_have_more_chunks(spark):
    records = bib_documents(spark, "/root/testdata/sf0.01")
    parted = queue_scan(prepared_and_ordered(records, PipelineConfig(chunks=8)), QueueConfig(size=5))
    whole = queue_scan(prepared_and_ordered(records, PipelineConfig(chunks=1)), QueueConfig(size=5))
    assert parted.rounds == 1
    rows = lambda r: sorted(tuple(x) for x in r.pairs.drop("chunk_id").collect())
    assert rows(parted) == rows(whole)
    assert [chunks_for(n, 8) for n in (0, 10_000, 100_000, 500_000, 50_000_000)] == [8, 8, 12, 61, 250]


def test_scans_that_judge_together_are_scans_of_their_own():
    records = made()
    settings = [(QueueConfig(size=w), MatchConfig(threshold=t)) for w in (1, 4, 9) for t in (0.5, 0.6, 0.8)]
    settings += [(QueueConfig(size=4, promote=True), MatchConfig(0.6)), (QueueConfig(size=4), MatchConfig(0.6, prune=False)), (QueueConfig(size=4), MatchConfig(0.6, rule="any"))]
    scans, got = scans_of(settings, range(len(settings))), {k: [] for k in range(len(settings))}
    assert len({id(s.ahead) for s in scans.values()}) == 3
    for i in range(0, len(records), 31):
        part = records[i : i + 31]
        for ahead in {id(s.ahead): s.ahead for s in scans.values()}.values():
            ahead.expect([s for s in scans.values() if s.ahead is ahead], part)
        for k, s in scans.items():
            got[k] += [(o.id, r.id) for r in part for o, _, _ in s.feed(r)]
    for k, (q, m) in enumerate(settings):
        want, compared = serial(records, q, m)
        assert sorted(got[k]) == sorted(want) and scans[k].stats["comparisons"] == compared


def test_a_sweep_is_one_scan_an_order_and_one_grouping(spark, sf, monkeypatch):
    from approxdup.operators import evaluate as V

    records = bib_documents(spark, sf)
    truth = overlap_groups(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text"))
    base, calls = PipelineConfig(chunks=5), []
    settings = [("a", base), ("b", V.with_threshold(base, 0.4)), ("c", V.with_queue(base, 3)), ("star", replace(base, grouping="star")), ("id", replace(base, order="id"))]
    for name in ("queue_scans", "group_pairs"):
        monkeypatch.setattr(V, name, lambda *a, name=name, kept=getattr(V, name), **kw: calls.append(name) or kept(*a, **kw))
    rows = V.sweep(records, truth, settings).collect()
    assert sorted(calls) == ["group_pairs"] * 2 + ["queue_scans"] * 2 and [r["setting"] for r in rows] == [n for n, _ in settings]
    for row, (_, cfg) in zip(rows, settings, strict=True):
        scan = queue_scan(prepared_and_ordered(records, cfg), cfg.queue, cfg.match)
        want = evaluate_groups(V.group_pairs(scan.pairs, cfg.grouping), truth).first()
        stats = total_stats(scan.stats).first()
        assert tuple(row)[1:] == (*want, stats["comparisons"], stats["hits"])


def test_wrong_guesses_run_again_for_their_setting_only(spark, sf):
    ordered, settings = prepared_and_ordered(bib_documents(spark, sf), PipelineConfig(chunks=6)), [(QueueConfig(size=w), MatchConfig(t)) for w, t in ((2, 0.7), (30, 0.3))]
    together = queue_scans(ordered, settings, warmup=0)
    assert together.rounds > 1
    for k, (q, m) in enumerate(settings):
        one = queue_scan(ordered, q, m)
        assert sorted((r["id1"], r["id2"]) for r in together.pairs.where(f"setting = {k}").collect()) == sorted((r["id1"], r["id2"]) for r in one.pairs.collect())
        assert total_stats(together.stats.where(f"setting = {k}")).first()["comparisons"] == total_stats(one.stats).first()["comparisons"]


@pytest.mark.parametrize("w,t,step", [(1, 0.6, 50), (4, 0.5, 17), (4, 0.8, 400), (9, 0.6, 400), (9, 0.45, 131)])
def test_walks_are_feeds(w, t, step):
    records = [Record(i, i, r.fields, r.year) for i, r in enumerate(made(400, 5))]
    one, q = QueueScan(QueueConfig(size=w), MatchConfig(t)), QueueConfig(size=w)
    walked = scans_of([(q, MatchConfig(t)), (QueueConfig(size=w + 2), MatchConfig(t - 0.1))], (0, 1))[0]
    want, got = [], []
    for i in range(0, len(records), step):
        part = records[i : i + step]
        want += [(o.id, r.id, s) for r in part for o, s, _ in one.feed(r)]
        walked.ahead.line_up([walked], part)
        assert walked.walk()
        for lo in range(0, len(part), 23):
            got += [(o.id, r.id, s) for r, found in walked.take(lo, min(lo + 23, len(part))) for o, s, _ in found]
            if lo + 23 < len(part):
                assert len(walked.queue) <= w
        assert walked.state() == one.state()
    assert got == want and {k: walked.stats[k] for k in ("records", "comparisons", "pushes", "evictions", "hits")} == {k: one.stats[k] for k in ("records", "comparisons", "pushes", "evictions", "hits")}


def test_a_second_scan_stops_where_its_queue_is_that_of_the_first(monkeypatch):
    from approxdup.operators import scan as sc

    monkeypatch.setattr(sc, "SEGMENT", 16)
    records, setting = [Record(i, i, r.fields, r.year) for i, r in enumerate(made(400, 5))], (QueueConfig(size=3), MatchConfig(0.8))

    def run(part, header=None):
        rows = [{"chunk_id": 0, "seq": r.seq, "record_id": r.id, **dict(zip(sc.FIELDS, r.fields, strict=True)), "year": r.year, "cluster_id": None, "warm": False, "header": None, "setting": None} for r in part]
        if header:
            rows.insert(0, {**dict.fromkeys(rows[0]), "chunk_id": 0, "seq": -1, "warm": False, "header": header, "setting": 0})
        return [r for b in sc.scan_chunks([setting])(iter([sc.pa.RecordBatch.from_pylist(rows)])) for r in b.to_pylist()]

    before = QueueScan(*setting)
    for r in records[:100]:
        before.feed(r)
    first = run(records[100:])  # from an empty queue, which is wrong
    marks = {str(r["segment"]): r["went_to"] for r in first if r["kind"] == "stat"}
    end = next(r for r in first if r["kind"] == "queue")
    again = run(records[100:], sc.json.dumps({"queue": before.state(), "marks": marks, "end": end["state"]}))
    upto = next(r["segment"] for r in again if r["kind"] == "queue")
    whole = [r for r in run(records[100:], sc.json.dumps({"queue": before.state(), "marks": {}, "end": ""}))]
    kept = [r for r in first if r["kind"] != "queue" and r["segment"] > upto]
    plain = lambda rows: sorted((r["kind"], r["segment"], r["id1"] or 0, r["id2"] or 0, r["comparisons"] or 0, r["went_to"] or "") for r in rows if r["kind"] != "queue")
    assert upto < len(marks) - 1 and sum(r["records"] for r in again if r["kind"] == "stat") < 300
    assert plain(again + kept) == plain(whole)
    assert [r["went_to"] for r in again + whole if r["kind"] == "queue"] == [end["went_to"]] * 2


def test_common_shingles_are_looked_at_last(spark):
    from approxdup.operators import evaluate as V

    rng = random.Random(8)
    common = [f"c{chr(97 + i)}" for i in range(26)]
    texts = []
    for _ in range(40):
        own = ["".join(rng.choices("abcdefgh", k=5)) for _ in range(30)]
        texts += [common + own, own[:rng.randrange(1, 9)] + common + own[9:]]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, w array<string>").selectExpr("doc_id", "concat_ws(' ', w) as text")
    grams = [{tuple(t[i : i + 5]) for i in range(len(t) - 4)} for t in texts]
    want = {(a, b) for a, b in itertools.combinations(range(len(texts)), 2) if len(grams[a] & grams[b]) / len(grams[a] | grams[b]) >= 0.6}
    for every in (1, 1000):  # all of them known, and hardly any
        near, members = V.overlap_sets(docs, least=0.6, every=every)
        assert {(r["rep1"], r["rep2"]) for r in near.collect()} == want and members.where("doc_id <> rep").count() == 0
    sets = V.shingle_sets(docs).selectExpr("doc_id as rep", "g")
    often = V.rare_prefixes(sets, 0.6, 1).groupBy("s").count().agg({"count": "max"}).first()[0]
    assert want and often <= 4  # in value order alone a common one would be among the first of all


@pytest.mark.parametrize("m", [MatchConfig(0.7), MatchConfig(0.45), MatchConfig(0.6, scoring=Scoring(3, -2, 1)), MatchConfig(0.6, scoring=Scoring(1, -3, 2))])
def test_products_leave_every_match(monkeypatch, m):
    """No match is lost where products are small, lengths differ and columns are few; most pairs are not aligned."""
    from approxdup.operators import bounds

    for name, value in (("DOWN", 8), ("ACROSS", 24), ("FEW", 3), ("STRINGS", 16), ("OPENED", 50)):
        monkeypatch.setattr(bounds, name, value)
    records = made(90, 7) + [Record(500, 90, ("", "", "", ""), None), Record(501, 91, ("", "", "", ""), 1990), Record(502, 92, ("a", "é" * 80, "ab", "b"), 1990)]
    packed, n = Packed(records), len(records)
    plain = Matcher(replace(m, prune=False))
    every = np.array(list(itertools.combinations(range(n), 2)))
    wanted = plain.judge_numbers(packed, every[:, 0], every[:, 1])[0]
    want = {tuple(sorted(every[k].tolist())): v for k, v in wanted.items()}
    some, others = np.arange(0, n, 2), np.arange(1, n, 2)
    for left, right in ((np.arange(n), None), (some, others)):
        open_to = list(bounds.AllPairs(m, packed, left, left if right is None else right))
        got, looked = {}, sum(len(x) for x, _, _ in open_to)
        for x, y, most in open_to:
            for at, sims, score in zip(*Matcher(m).mean_matches(packed, x, y, most), strict=True):
                pair = tuple(sorted((int(x[at]), int(y[at]))))
                assert pair not in got and (sims <= most[at] + 1e-6).all()
                got[pair] = (float(score), sims.tolist())
        assert got == {p: v for p, v in want.items() if right is None or p[0] % 2 != p[1] % 2}
        assert m.threshold < 0.6 or looked < len(every) // 2


def test_columns_bound_what_strings_share():
    from approxdup.operators.bounds import Shared, counted

    rng = random.Random(5)
    strings = Strings(["".join(rng.choices("abcdefgh é", k=rng.choice((0, 1, 4, 30, 200)))) for _ in range(70)])
    a, b = (side.ravel() for side in np.meshgrid(*[np.arange(len(strings.words))] * 2))
    for most in ((3, 5), (24, 40), (400, 900)):
        s = Shared(counted(strings), most, (1.0, 0.0))
        for got in (s.pairs(a, b), (s.rows(a, True) * s.rows(b, False)).sum(1)):
            assert (got + 1e-3 >= strings.shared(a, b)).all()
    exact = strings.length[a] <= 32
    assert np.allclose(s.pairs(a, b)[exact], strings.shared(a, b)[exact])


def test_completeness_prepares_once(spark, sf, monkeypatch):
    from approxdup.catalog import core

    found, brute = (core.Q[name][0](spark, sf).select("id1", "id2").collect() for name in ("dup_pairs", "all_pairs_scan"))
    reads, plain = [], core.views.read_table
    monkeypatch.setattr(core.views, "read_table", lambda *a: reads.append(a) or plain(*a))
    got = core.Q["completeness_queue"][0](spark, sf).collect()
    both = {tuple(sorted(r)) for r in found} & {tuple(sorted(r)) for r in brute}
    assert [(r["found"], r["brute"]) for r in got] == [(len(both), len(brute))] and len(reads) == 1
