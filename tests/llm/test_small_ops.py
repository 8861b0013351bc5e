"""Mixing, sharding, HTML, language, toxicity and quality on small tables."""

import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from approxdup.llm import htmltext, langid, mixing, quality, sharding, toxicity

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def table(spark, rows):
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows, and columns named like results."""
    rows = [(1, "alpha beta gamma", "en", "b", 5), (1, "alpha beta gamma", "en", "b", 5), (2, None, None, "a", None), (3, "", "en", None, 0), (None, "one two", "fr", "a", 7),
            (4, "long " * 20_000, "en", "b", 1), (5, "\t \n", None, None, None), (6, "ÄÖ ß 你好 \U0001f600", "de", "c", 9)]
    df = table(spark, rows)
    return df.withColumns({c: F.lit("x") for c in ("size", "shard", "slot", "taken", "target", "score", "lang_pred", "copies")})


# ---- mixing ------------------------------------------------------------------------------------


def test_targets_by_hand():
    spec = mixing.MixSpec()
    assert mixing.targets([100, 100, 100], spec) == [200.0, pytest.approx(500 / 3), pytest.approx(250 / 3)]
    assert mixing.targets([10, 1000, 1000], spec)[0] == 20.0
    assert mixing.targets([], spec) == [] and mixing.targets([0, 0], spec) == [0.0, 0.0]
    assert sum(mixing.targets([7, 90, 3, 55, 1], spec)) == pytest.approx(1.5 * 156)


def test_schedule_is_whole_and_even(spark):
    need = [500, 120, 3, 0, 1]
    rows = mixing.schedule(spark, [{"no": i, "slots": n} for i, n in enumerate(need)], 4096).collect()
    by = {i: sorted(r["rank"] for r in rows if r["source_no"] == i) for i in range(5)}
    assert [by[i] == list(range(n)) for i, n in enumerate(need)] == [True] * 5
    assert len({r["slot"] for r in rows}) == len(rows)
    placed = sorted((r["slot"], r["source_no"], r["rank"]) for r in rows)
    assert all(a < b for i in range(5) for a, b in zip(*[[k for _, n, k in placed if n == i][j:] for j in (0, 1)], strict=False))  # ranks come in slot order


@pytest.mark.parametrize("need", [[500, 120, 3, 0, 1], [4000, 4000, 1000], [1, 2, 3, 5000, 700, 40]])
def test_every_prefix_of_the_schedule_is_near_its_shares(spark, need):
    rows = mixing.schedule(spark, [{"no": i, "slots": n} for i, n in enumerate(need)], 4096).collect()
    order = np.array([r["source_no"] for r in sorted(rows, key=lambda r: r["slot"])])
    total = sum(need)
    most = 2 + np.log2(total)
    for i, n in enumerate(need):
        seen = np.cumsum(order == i)
        assert abs(seen - np.arange(1, len(order) + 1) * n / total).max() <= most
        tail = sum(r["slot"] >= total and r["source_no"] == i for r in rows)
        assert tail <= most  # what the sequence leaves short is a few slots, whatever its length


@pytest.mark.parametrize("block", [1, 3, 64, 4096])
def test_mix_reaches_targets(spark, block):
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(["w"] * int(rng.integers(0, 30))), "en", f"s{i % 7 % 4}", 0) for i in range(200)]
    out = mixing.mix(table(spark, rows), mixing.MixSpec(block_tokens=block)).collect()
    assert len(out) == 200
    for s in {r["source"] for r in out}:
        mine = [r for r in out if r["source"] == s]
        assert mine[0]["source_size"] == sum(r["size"] for r in mine)
        assert abs(sum(r["taken"] for r in mine) - mine[0]["target"]) <= 1
    assert all(0 <= r["taken"] <= 2 * r["size"] for r in out)
    again = mixing.mix(table(spark, rows).repartition(5), mixing.MixSpec(block_tokens=block)).collect()
    assert sorted((r["doc_id"], r["taken"]) for r in out) == sorted((r["doc_id"], r["taken"]) for r in again)


def test_mix_of_odd_rows(spark, odd):
    out = mixing.mix(odd).collect()
    assert len(out) == 8 and sum(r["size"] for r in out) == 3 + 3 + 2 + 20_000 + 4
    assert all(r["taken"] == 0 for r in out if not r["size"])
    assert mixing.mix(odd.limit(0)).count() == 0


def sequences():
    """Point sequences by name; made here so that they travel to the workers by value."""

    def van_der_corput(index):
        return sum(((index >> k) & 1) * 0.5 ** (k + 1) for k in range(32))

    def in_order(index):  # source after source: as far from low discrepancy as can be
        return np.minimum((index - 1) / 200.0, 0.999)

    return {"golden": mixing.golden_points, "corput": van_der_corput, "in_order": in_order}


def plain_mix(rows, spec, spark, points):
    """Order of the mix written out: every slot of the schedule reads its block of its source's stream."""
    sources = sorted({s for _, _, s in rows}, key=lambda s: (s is None, s or ""))
    stream = {s: [] for s in sources}
    h = {r["doc_id"]: r["h"] for r in spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string").select("doc_id", F.xxhash64("doc_id", "text").alias("h")).collect()}
    for i, t, s in sorted(rows, key=lambda r: (h[r[0]], r[0])):
        stream[s] += [(i, k) for k in range(len(t.split()))]
    aims = mixing.targets([len(stream[s]) for s in sources], spec)
    stop = [min(round(a), int(spec.most * len(stream[s]))) for a, s in zip(aims, sources, strict=True)]
    b = spec.block_tokens
    need = [mixing._slots_needed(len(stream[s]), n, b) for s, n in zip(sources, stop, strict=True)]
    read, first = [], {}
    for slot, no, rank in sorted(map(tuple, mixing.schedule(spark, [{"no": i, "slots": n} for i, n in enumerate(need)], b, points).select("slot", "source_no", "rank").collect())):
        words, blocks = stream[sources[no]], -(-len(stream[sources[no]]) // b)
        at = rank % blocks * b
        before = rank // blocks * len(words) + at
        for doc, k in words[at : at + b][: max(0, stop[no] - before)]:
            read.append(doc)
            if k == 0:
                first.setdefault(doc, slot)
    return read, first


@pytest.mark.parametrize("name", ["golden", "corput", "in_order"])
def test_mix_against_reading_the_schedule(spark, tmp_path, name):
    points = sequences()[name]
    rng = np.random.default_rng(3)
    rows = [(i, " ".join(["w"] * int(rng.integers(1, 40))), [None, "a", "b", "c"][int(rng.integers(0, 4)) if i % 9 else 1]) for i in range(150)]
    spec = mixing.MixSpec(block_tokens=16)
    d = spark.createDataFrame([(i, t, "en", s, 0) for i, t, s in rows], DOCS)
    read, first = plain_mix(rows, spec, spark, points)
    out = mixing.mix(d, spec, points=points).collect()
    assert {r["doc_id"]: r["taken"] for r in out} == {i: read.count(i) for i, *_ in rows}
    assert {r["doc_id"]: r["slots"][0] for r in out if r["slots"]} == first
    d.write.parquet(str(tmp_path / "d"))
    mixed = mixing.apply_mix(spark.read.parquet(str(tmp_path / "d")), spec, order="at", points=points)
    mixed.write.parquet(str(tmp_path / "m"))
    got = mixed.collect()
    assert [r["at"] for r in got] == sorted(r["at"] for r in got) and len(got) == sum(r["copies"] for r in out)


def test_another_sequence_is_another_order(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    spec = mixing.MixSpec(block_tokens=64)
    order = lambda p: [r["doc_id"] for r in mixing.apply_mix(docs, spec, points=p).collect()]
    golden, corput, in_order = map(order, sequences().values())
    assert golden == order(mixing.golden_points) and golden != corput and golden != in_order


def test_applied_mix_keeps_columns(spark, odd, tmp_path):
    odd.write.parquet(str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d"))
    got = mixing.apply_mix(d)
    assert got.columns == d.columns
    assert got.count() == sum(r["copies"] for r in mixing.mix(d).collect())


# ---- sharding ----------------------------------------------------------------------------------


def jump(key: int, shards: int) -> int:
    b, j = -1, 0
    while j < shards:
        b = j
        key = (key * 2862933555777941757 + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / ((key >> 33) + 1)))
    return b


def test_jump_hash():
    keys = np.array([0, 1, 7, 2**63, 2**64 - 1, 123456789], np.uint64)
    for n in (1, 2, 8, 9, 100):
        assert sharding.jump_shards(keys, n).tolist() == [jump(int(k), n) for k in keys]
    many = np.arange(20_000, dtype=np.uint64)
    a, b = sharding.jump_shards(many, 8), sharding.jump_shards(many, 9)
    assert set(b[a != b]) == {8} and abs((a != b).mean() - 1 / 9) < 0.02


def test_place(spark, odd):
    rows = sharding.place(odd, 3).collect()
    assert len(rows) == 8 and set(odd.columns) <= set(rows[0].asDict())
    for s in range(3):
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(sum(r["shard"] == s for r in rows)))
    for r in rows:
        raw = (r["text"] or "").encode()
        assert (r["size"], r["text_crc32"]) == (len(raw) + 1, zlib.crc32(raw))
        assert r["doc_id"] is None or r["shard"] == jump(r["doc_id"], 3)
        assert r["grown_shard"] in (r["shard"], 3)
    assert sharding.place(odd.limit(0), 3).count() == 0


def test_slots_do_not_depend_on_the_number_of_buckets(spark, sf, monkeypatch):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    found = []
    for buckets in (1, 7, 64):
        monkeypatch.setattr(sharding, "_buckets", lambda *_, n=buckets: n)
        found.append(sorted(tuple(r) for r in sharding.place(docs, 5).select("doc_id", "shard", "slot").collect()))
    assert found[0] == found[1] == found[2]


# ---- HTML --------------------------------------------------------------------------------------

PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style><script>var a="</p><p>no</p>";</script></head>
<body class="has-sidebar"><header><h1>Site</h1></header><nav><ul><li><a href=x>Home</a><li><a>About</a></ul></nav><div class="cookie-notice">We use cookies on this page, accept them please, all of them.</div>
<div class="main-column"><h2>A &lt;title&gt;</h2><p>First   long paragraph &amp; its
text, which goes on for quite some time until it ends.<p>Short.</p><ul><li>One item of a list that belongs to the text</li></ul><blockquote>Quoted words of some length stand here.</blockquote></div>
<div id="comments"><p>A reader wrote a very long comment here about the article and its author.</p></div><aside><p>Something else entirely, at some length, beside the text.</p></aside>
<form><p>Subscribe to our letter with your mail address today</p><input></form><footer>&copy; us</footer></body></html>"""


def test_page_without_article_element():
    assert htmltext.main_text(PAGE).split("\n") == [
        "A <title>", "First long paragraph & its text, which goes on for quite some time until it ends.", "Short.", "One item of a list that belongs to the text", "Quoted words of some length stand here.",
    ]


def plain_stretches(weights, window, surge):
    """Surge and dive written out: a line is kept if a chain of non-empty windows leads from it to a surge."""
    sums = [sum(weights[i : i + window]) for i in range(len(weights))]
    kept = set()
    for i, s in enumerate(sums):
        if s >= surge:
            lo = hi = i
            while lo > 0 and sums[lo - 1] > 0:
                lo -= 1
            while hi < len(sums) and sums[hi] > 0:
                hi += 1
            kept |= {j for j in range(lo, hi) if weights[j]}
    return kept


def test_curve_against_plain_surge_and_dive():
    rng = np.random.default_rng(11)
    for _ in range(300):
        lines = [htmltext.Line("x" * int(rng.integers(1, 60)), 0, int(rng.choice([0, 0, 0, 1, 2, 3, 9])), False) for _ in range(int(rng.integers(1, 25)))]
        lines = [htmltext.Line(x.text, len(x.text) if rng.random() < 0.3 else 0, x.borders, False) for x in lines]
        weights, numbers = [], []
        for i, x in enumerate(lines):
            blanks = min(x.borders, 3) if i else 0
            weights += [0] * blanks + [0 if x.linked else len(x.text)]
            numbers += [None] * blanks + [i]
        want = {numbers[j] for j in plain_stretches(weights, 3, 40)}
        got = {j for r in htmltext.stretches(lines) for j in r}
        assert {j for j in got if not lines[j].linked} == want
        assert all(r.start in want and r.stop - 1 in want for r in htmltext.stretches(lines))


def stripped_of_names(page):
    """The page with every structural element a div and no class, id or role."""
    page = re.sub(r"(</?)(article|main|nav|header|footer|aside)\b", r"\1div", page)
    return re.sub(r"""\s(class|id|role)=("[^"]*"|'[^']*')""", "", page)


def test_the_curve_alone_finds_most_articles(spark):
    pages = [r["html"] for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()]
    told = [htmltext.main_text(p) for p in pages]
    renamed = [htmltext.main_text(re.sub(r"(</?)(article|main)\b", r"\1div", p)) for p in pages]
    assert renamed == told  # article and main elements decide nothing
    bare = [htmltext.main_text(stripped_of_names(p)) for p in pages]
    assert sum(a == b for a, b in zip(told, bare, strict=True)) >= 0.95 * len(pages)


def test_class_of_a_wrapper_is_not_believed():
    page = "<body><div class='page right-sidebar'><h1>Title</h1><p>" + "Text of the article. " * 20 + "</p></div><div class=sidebar><p>Other things of the day.</p></div>"
    assert htmltext.main_text(page).startswith("Title\nText of the article.")


def test_links_inside_a_stretch_stay():
    page = "<div><p>" + "Plain words before. " * 5 + "</p><p><a href=x>A line that is one link</a></p><p>" + "Plain words after. " * 5 + "</p></div>"
    assert "A line that is one link" in htmltext.main_text(page)


@pytest.mark.parametrize("page, text", [(None, ""), ("", ""), ("<p></p>", ""), ("plain", "plain"), ("<p>a<p>b", "a\nb"), ("<p>x &#233;&nbsp;y</p>", "x é y"), ("<p>a<!-- no --> b<script>c", "a b"), ("<p>1 < 2 and 3 > 2</p>", "1 < 2 and 3 > 2")])
def test_fragments(page, text):
    assert htmltext.main_text(page) == text


def test_extract_keeps_rows_and_replaces_the_column(spark):
    df = spark.createDataFrame([(1, None, "old"), (2, "<p>a</p>", "old"), (2, "<p>a</p>", "old"), (3, "<p>" + "w " * 50_000 + "</p>", "old")], "page_id long, html string, text string")
    rows = htmltext.extract(df).orderBy("page_id").collect()
    assert [r["text"] for r in rows[:3]] == ["", "a", "a"] and len(rows[3]["text"]) == 99_999
    assert htmltext.extract(df.limit(0)).count() == 0


def test_given_pages_hold_their_documents(spark, sf):
    texts = {" ".join(r["text"].split()) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = htmltext.op5_htmltext(spark, sf).collect()
    assert all(" ".join(r["text"].split("\n", 1)[1].split()) in texts for r in rows if "\n" in r["text"])


# ---- language ----------------------------------------------------------------------------------


def test_languages_of_the_given_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r["doc_id"]: r for r in langid.op8_langid(spark, sf).collect()}
    held = [(r["lang"], rows[r["doc_id"]]) for r in docs.collect() if rows[r["doc_id"]]["held_out"]]
    assert sum(x == r["lang_pred"] for x, r in held) >= 0.95 * len(held)
    assert all(0 <= r["score"] <= 1 for r in rows.values())


def test_language_edge_rows(spark, odd):
    train = table(spark, [(i, t, x, "s", 0) for i, (t, x) in enumerate([("the cat and the dog", "en")] * 8 + [("le chat et le chien", "fr")] * 8 + [(None, "fr"), ("abc", None)])])
    f = langid.train(train)
    rows = langid.predict(odd, f).collect()
    assert len(rows) == 8 and all(r["lang_pred"] == "und" and r["score"] == 0 for r in rows if not any(map(str.isalpha, r["text"] or "")))
    assert all(r["lang_pred"] in ("en", "fr") for r in rows if r["text"] and any(map(str.isalpha, r["text"])))
    assert f.predict("the dog")[0] == "en" and f.predict("LE CHIEN!")[0] == "fr"
    assert langid.predict(odd.limit(0), f).count() == 0
    none = langid.train(train.limit(0))
    assert none.predict("word") == ("und", 0.0)


def test_filters_against_sets(spark, sf):
    """Every n-gram of a language's set is in its filter; few others are; sets alone decide as the filters do."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    spec = langid.LangSpec()
    f = langid.train(docs.where(langid.fold_of(F.col("doc_id"), 4) != 2), spec=spec)
    rows = docs.collect()
    counts = {x: {} for x in f.languages}
    for r in rows:
        if zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2 and r["lang"] and r["text"] is not None:
            for h in langid.gram_hashes(r["text"], spec.gram, spec.step):
                for g in h.tolist():
                    counts[r["lang"]][g] = counts[r["lang"]].get(g, 0) + 1
    size = {x: sum(c.values()) for x, c in counts.items()}
    top = {}
    for x, c in counts.items():
        for g, n in c.items():
            top[g] = max(top.get(g, 0.0), n / size[x])
    own = [{g for g, n in counts[x].items() if n >= spec.least and n / size[x] >= spec.rival * top[g]} for x in f.languages]
    for i, grams in enumerate(own):
        inside = f.masks(np.array(sorted(grams), np.uint64))[:, 0] >> np.uint64(i) & np.uint64(1)
        assert inside.all()
        foreign = np.random.default_rng(i).integers(0, 2**63, 20_000).astype(np.uint64)
        assert abs((f.masks(foreign)[:, 0] >> np.uint64(i) & np.uint64(1)).mean() - f.false[i]) < 0.01
    same = told = 0
    for r in rows:
        if r["text"] and any(map(str.isalpha, r["text"])):
            hits = [0] * len(own)
            for h in langid.gram_hashes(r["text"], spec.gram, spec.step):
                hits = [n + sum(g in s for g in h.tolist()) for n, s in zip(hits, own, strict=True)]
            if sorted(hits)[-1] > 1.2 * sorted(hits)[-2]:  # clear of what false positives can turn
                told += 1
                same += f.predict(r["text"])[0] == f.languages[hits.index(max(hits))]
    assert told > 100 and same == told


def test_a_language_keeps_its_most_frequent_grams(spark):
    train = table(spark, [(i, t, x, "s", 0) for i, (t, x) in enumerate([("the cat and the dog " * 3, "en")] * 8 + [("le chat et le chien " * 3, "fr")] * 8)])
    f = langid.train(train, spec=langid.LangSpec(grams_per_language=6))
    assert f.predict("the dog and the cat")[0] == "en" and f.predict("le chien et le chat")[0] == "fr"


def test_pieces_of_a_long_text_agree():
    text = "Das ist ein Satz, der weitergeht. " * 50
    whole = np.concatenate(list(langid.gram_hashes(text, 4, 1 << 20)))
    parts = np.concatenate(list(langid.gram_hashes(text, 4, 100)))
    assert abs(len(whole) - len(parts)) <= 2 * (len(text) // 100 + 1)
    assert len(set(whole) - set(parts)) <= 2


# ---- toxicity and quality ----------------------------------------------------------------------


def test_block_max_search_is_exact():
    rng = np.random.default_rng(0)
    vectors = []
    for _ in range(500):
        at = np.sort(rng.choice(40, rng.integers(1, 8), replace=False))
        w = rng.random(len(at))
        vectors.append((at, w / np.linalg.norm(w)))
    index = toxicity.BlockMaxIndex(np.concatenate([a for a, _ in vectors]), np.concatenate([w for _, w in vectors]), np.array([len(a) for a, _ in vectors]), 40, 16)
    dense = np.zeros((500, 40))
    for i, (at, w) in enumerate(vectors):
        dense[i, at] = w
    for at, w in vectors[:60]:
        near, sims = index.nearest(at, w, 9)
        full = dense[:, at] @ w
        best = np.sort(full)[::-1][:9]
        assert np.allclose(sims, best) and np.allclose(full[near], sims)


def labelled(spark, n=240):
    rows, marks = [], []
    for i in range(n):
        bad, junk = i % 5 == 0, i % 4 == 0
        text = f"some plain words number {i} of a text that goes on " + ("you idiot scumbag fool " if bad else "with kind greetings ") + ("!!! ### BUY BUY BUY " * 6 if junk else "")
        rows.append((i, text, "en", "s", 0))
        marks.append((i, 0 if junk else 1, int(bad)))
    return table(spark, rows), spark.createDataFrame([*marks, (None, 1, 1), (3, None, None), (9999, 1, 1)], "doc_id long, quality int, toxic int")


def test_toxicity_and_quality_learn(spark, odd):
    docs, labels = labelled(spark)
    model = toxicity.train(docs, labels)
    assert model.score("what an idiot and scumbag")[0] > 0.6 > 0.3 > model.score("kind words of a text")[0]
    got = toxicity.score(odd, model, evidence="why").collect()
    assert len(got) == 8 and all(0 <= r["score"] <= 1 for r in got)
    near = toxicity.score(docs.limit(1), model, evidence="why").first()["why"]
    assert near and all(0 < e["cosine"] <= 1 + 1e-9 for e in near)
    left = toxicity.reject(docs, model)
    assert left.columns == docs.columns and 150 < left.count() < 240
    q = quality.train(docs, labels)
    rows = quality.score(docs, q).collect()
    assert np.mean([(r["score"] >= 0.3) == (r["doc_id"] % 4 != 0) for r in rows]) > 0.97
    assert all(0 <= r["score"] <= 1 for r in quality.score(odd, q).collect())


def test_neighbours_against_dense_cosine(spark, sf):
    """Vectors, cosines and votes of the model from its own weights, written out with dictionaries."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.train(docs, labels)
    texts = {r["doc_id"]: r["text"] or "" for r in docs.collect()}
    number = {int(h): i for i, h in enumerate(model.vocabulary.hashes)}
    openings = set(model.vocabulary.openings.tolist())

    def vector(text):
        n = {}
        for w in re.findall(r"[^\x00-\x60\x7b-\x7f]+", text.lower()):
            raw = w.encode()
            word = toxicity.Words(raw + b" ", np.array([len(raw) + 1]))
            found = [int(word.hashes[0])] + [int(h) for k in range(4, 9) for h in word.openings(k)[1] if int(h) in openings]
            for h in found:
                if h in number:
                    n[number[h]] = n.get(number[h], 0) + 1
        v = {t: (1 + np.log(c)) * float(model.vocabulary.weight[t]) for t, c in n.items()}
        norm = np.sqrt(sum(x * x for x in v.values()))
        return {t: x / norm for t, x in v.items()}

    examples = [vector(texts[int(i)]) for i in model.ids]
    for text in [texts[i] for i in sorted(texts)[:12]] + ["", "zzz"]:
        q = vector(text)
        sims = np.array([sum(x * e.get(t, 0.0) for t, x in q.items()) for e in examples])
        best = np.sort(sims[sims > 0])[::-1][:15]
        value, near, got = model.score(text)
        assert np.allclose(got, best, atol=1e-5) and np.allclose(sims[near], got, atol=1e-5)
        vote = np.minimum(got, 1.0) ** 2 * model.times[near]
        want = (sum(v for v, i in zip(vote, near, strict=True) if model.y[i]) + 0.5 * model.base) / (sum(vote) + 0.5) if len(near) else model.base
        assert value == pytest.approx(want, abs=1e-6)


def test_words_are_the_same_in_pieces(monkeypatch):
    texts = ["Ab cd-ef " * 50, "", "one" * 300, " x y", "ÄÖ ß tail"]
    whole = [(int(t), int(h)) for w in toxicity.words_of(texts) for t, h in zip(w.text, w.hashes, strict=True)]
    monkeypatch.setattr(toxicity, "PIECE", 64)
    parts = [(int(t), int(h)) for w in toxicity.words_of(texts) for t, h in zip(w.text, w.hashes, strict=True)]
    assert parts == whole and len(whole) == 150 + 1 + 2 + 3 and len({h for _, h in whole}) == 3 + 1 + 2 + 3


def test_words_that_are_not_chosen_count_too(spark):
    docs, labels = labelled(spark)
    docs = docs.unionByName(table(spark, [(i, f"rare insult of sort {i} zyzzyva quagga", "en", "s", 0) for i in (1000, 1001)]))
    labels = labels.unionByName(spark.createDataFrame([(1000, 1, 1), (1001, 1, 1)], labels.schema))
    model = toxicity.train(docs, labels)  # both words are in fewer examples than a chosen term needs
    assert set(model.ids[model.score("zyzzyva quagga")[1]].tolist()) <= {1000, 1001} and model.score("zyzzyva quagga")[0] > 0.5
    plain = model.score("kind greetings")
    assert len(plain[1]) == 15 and plain[0] < 0.3


def test_rarer_label_is_sampled_whole(spark):
    rows = [(i, "t", "en", "s", 0) for i in range(2000)]
    marks = spark.createDataFrame([(i, int(i % 20 == 0)) for i in range(2000)], "doc_id long, toxic int")
    from approxdup.llm.labelled import labelled_sample

    got = labelled_sample(table(spark, rows), marks, "toxic", 4, 2, 400, rare_whole=True).collect()
    rare = {i for i in range(0, 2000, 20) if zlib.crc32(str(i).encode()) % 4 != 2}
    kept = [r for r in got if r["y"] == 0]
    assert {r["doc_id"] for r in got if r["y"]} == rare and 250 < len(kept) < 400
    assert all(r["times"] == 1.0 for r in got if r["y"]) and len({r["times"] for r in kept}) == 1 and kept[0]["times"] > 4


def test_ranking_minimises_the_pair_loss():
    rng = np.random.default_rng(2)
    x = rng.normal(size=(60, len(quality.FEATURES)))
    y = (x[:, 0] + 0.7 * x[:, 3] + rng.normal(size=60) > 0).astype(int)
    spec = quality.QualitySpec(steps=4000, ridge=0.02)
    model = quality.fit(x, y, spec)
    z = np.clip((x - model.mean) / model.scale, -6, 6)
    z = np.concatenate([z, z * z / 6], 1)
    draws = np.random.default_rng(spec.seed)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    n = min(spec.pairs, len(good) * len(bad))
    pairs = list(zip(draws.choice(good, n).tolist(), draws.choice(bad, n).tolist(), strict=True))

    def loss(w):
        return sum(np.log1p(np.exp(-(z[g] @ w - z[b] @ w))) for g, b in pairs) / len(pairs) + spec.ridge / 2 * (w @ w)

    least = loss(model.weight)
    for _ in range(40):
        assert loss(model.weight + rng.normal(size=len(model.weight)) * 0.05) > least
    raw = model.raw(x)
    assert (raw < model.cut).sum() == (y == 0).sum()  # the cut is the quantile of the share of bad documents
    assert ((model.score(x) < quality.THRESHOLD) == (raw < model.cut)).all()


def test_ties_and_repeated_rows_score_alike(spark):
    docs, labels = labelled(spark)
    twice = docs.unionByName(docs)
    for got, col in ((toxicity.score(twice, toxicity.train(docs, labels)), "score"), (quality.score(twice, quality.train(docs, labels)), "score"),
                     (langid.predict(twice, langid.train(docs)), "score")):
        assert got.groupBy("doc_id").agg(F.count_distinct(col).alias("n"), F.count(F.lit(1)).alias("m")).where("n <> 1 or m <> 2").count() == 0


def test_models_without_labels(spark, odd):
    empty = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    t, q = toxicity.train(odd, empty), quality.train(odd, empty)
    assert all(r["score"] == t.base for r in toxicity.score(odd, t).collect())
    assert all(0 <= r["score"] <= 1 for r in quality.score(odd, q).collect())
    assert toxicity.score(odd.limit(0), t).count() == 0 == quality.score(odd.limit(0), q).count()


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    # recall and precision: a classifier that never says "toxic" would be right on most documents
    for query, label, recall, precision in ((toxicity.op9_toxicity, "toxic", 0.5, 0.9), (quality.op10_quality, "quality", 0.95, 0.95)):
        rows = [(r["predicted"], labels[r["doc_id"]][label]) for r in query(spark, sf).collect() if r["held_out"] and r["doc_id"] in labels]
        both = sum(p == y == 1 for p, y in rows)
        assert both >= recall * sum(y for _, y in rows) and both >= precision * sum(p for p, _ in rows)


def test_ranking_takes_every_labelled_document_and_every_pair(spark):
    """One document in the whole table is enough to move the measures, far beyond what a sample would hold."""
    rows = [(i, ("good words stand in a line here " if i % 3 else "BAD!! $$$ ## 11 22 ") * (1 + i % 5) + str(i)) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i, _ in rows], "doc_id long, quality int")
    kept = [i for i, _ in rows if zlib.crc32(str(i).encode()) % 5]
    x, y = np.array([quality.features(rows[i][1]) for i in kept]), np.array([int(i % 3 > 0) for i in kept])
    got, want = quality.train(docs, labels), quality.fit(x, y)
    assert np.allclose(got.mean, x.mean(0)) and np.allclose(got.scale, np.maximum(x.std(0), 1e-6))
    assert np.allclose(got.weight, want.weight, rtol=1e-3, atol=1e-4) and abs(got.cut - want.cut) < 1e-3 and abs(got.slope - want.slope) < 1e-2 * want.slope
    assert not hasattr(quality.QualitySpec(), "examples")
    rng = np.random.default_rng(4)
    x, y = rng.normal(size=(80, len(quality.FEATURES))), rng.integers(0, 2, 80)
    model = quality.fit(x, y, quality.QualitySpec(ridge=0.05))
    s = quality._spread(x, model.mean, model.scale)
    gap = (s[y == 1][:, None] - s[y == 0][None]).reshape(-1, s.shape[1])
    slope = (gap / (1 + np.exp(gap @ model.weight))[:, None]).mean(0) - 0.05 * model.weight
    assert np.abs(slope).max() < 2e-3  # no weight would lessen the loss over all pairs


def test_score_at_a_place_is_exact(spark):
    values = [float(v) for v in np.random.default_rng(1).normal(size=500)] + [0.25] * 300
    scores = spark.createDataFrame([(v,) for v in values], "s double")
    for k in (0, 399, 400, 799):
        assert quality._at_place(scores, k, 10) == sorted(values)[k]


def test_quality_joins_measures_and_no_texts(spark, odd, monkeypatch):
    """Texts pass no join or exchange, which would write them to disk once more."""
    docs, labels = labelled(spark)
    plans, kept = [], quality.staged
    monkeypatch.setattr(quality, "staged", lambda df, *a, **k: (plans.append(df._jdf.queryExecution().optimizedPlan().toString()), kept(df, *a, **k))[1])
    model = quality.train(docs, labels)
    joins = [p for p in plans if "Join" in p]
    assert joins and not any("text#" in p for p in joins)
    for table_ in (docs.unionByName(docs.limit(5)), odd, odd.limit(0)):
        want = sorted((str(r["doc_id"]), r["score"]) for r in quality.score(table_, model).collect())
        got = quality.score_measured(quality.measured(table_.select("doc_id", "text")), model)
        assert got.columns == ["doc_id", "score"] and sorted((str(r["doc_id"]), r["score"]) for r in got.collect()) == want
