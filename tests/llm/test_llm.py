"""The training-data operators against libraries, brute force and round trips, on small tables with nulls, ties and odd texts."""

import collections
import hashlib
import math
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from clickbasin.llm import banding, bpe, graph, jpeg, line_dedup, lm, media, near_dedup, packing, quality, runs, substring_dedup, textkit, topk_search, toxicity
from clickbasin.llm.textkit import word_hashes, words

ODD = [None, "", " ", "a", "\n\n\n", "Hello  WORLD's é́ <|endoftext|> x1234!! ΑΣ", "x" * 3000, "tab\tand\x1cmore", "İ ǅ ½ 中文字 🎉"]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def documents(spark, texts):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def hashes(text):
    return word_hashes(words(text))


def prose(seed, n):
    rng = np.random.default_rng(seed)
    return " ".join(f"w{int(k)}" for k in rng.integers(0, 4000, n))


def test_bpe_equals_library():
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("clickbasin._tokenizer_assets")
    path = public.path("word_bpe_49k.json")
    own, lib = bpe.WordBPE(path), tokenizers.Tokenizer.from_file(path)
    for t in [*filter(None, ODD), "don't 'S <|EndOfText|><|startoftext|>x " + prose(1, 50)]:
        ids = lib.encode(t, add_special_tokens=False).ids
        back = lib.decode(ids, skip_special_tokens=False)
        assert own.encode(t) == ids and own.decode(ids) == back
        assert own.digest(t) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(back.encode()).hexdigest())


def test_byte_chunks_equal_library():
    tokenizers, public = pytest.importorskip("tokenizers"), pytest.importorskip("clickbasin._tokenizer_assets")
    own, lib = packing.ByteBPE(packing.token_file()), tokenizers.Tokenizer.from_file(public.path("byte_bpe_50k.json"))
    for t in [*filter(None, ODD), "a  b. c,\nD e <|endoftext|> f\n\ng", prose(2, 80)]:
        assert np.frombuffer(own.encode(t), "<u4").tolist() == lib.encode(t, add_special_tokens=False).ids


def test_jpeg_round_trip_and_general_decoder(spark):
    texts = [t or "" for t in ODD] + ["é" * 500, "\x00\x01"]
    pads = [media.payload_of(t)[1] for t in texts]
    files = media.store(pads)
    assert [p for p, _, _ in media.load(files)] == pads
    for p, f in zip(pads, files, strict=True):
        coef = jpeg.decode(f)["components"][0]["coef"].reshape(-1)
        assert (coef[: len(p)] - 1).astype(np.uint8).tobytes() == p
    df = spark.createDataFrame([(1, bytearray(files[3])), (2, None), (3, bytearray(b"no image"))], "id int, img binary")
    got = {r["key"]: r for r in media.image_features(df, "id", "img").collect()}
    assert got[1]["width"] == 24 and got[2]["error"] and got[3]["error"]


def test_topk_equals_brute_force(spark):
    rng = np.random.default_rng(4)
    v = rng.integers(-900, 900, (300, 12))
    v[5] = v[9]
    v[7] = 0
    rows = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(v)], "vec_id bigint, v array<bigint>")
    got = collections.defaultdict(list)
    for r in topk_search.top_k(rows, rows.where("vec_id % 50 = 0"), query_bytes=300).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["score"], r["vec_id"]))
    for q in range(0, 300, 50):
        want = sorted((-int(v[q] @ v[i]), i) for i in range(300) if i != q)[:10]
        assert got[q] == [(-s, i) for s, i in want]
    assert topk_search.top_k(rows.limit(0), rows.limit(0)).count() == 0


def test_components(spark):
    e = spark.createDataFrame([(5, 3), (3, 9), (9, 9), (7, 8), (8, 2), (None, 1)], "a bigint, b bigint")
    assert {(r["id"], r["root"]) for r in graph.components(e).collect()} == {(3, 3), (5, 3), (9, 3), (2, 2), (7, 2), (8, 2)}


@pytest.mark.parametrize("few", [0, graph.FEW_EDGES])
def test_components_equal_plain_search(spark, monkeypatch, few):
    monkeypatch.setattr(graph, "FEW_EDGES", few)
    rng = np.random.default_rng(11)
    names = rng.permutation(2**40 - np.arange(900))  # a path, a star around its largest vertex, random edges, one pair below zero
    pairs = [*zip(names[:299], names[1:300]), *((max(names[300:500]), x) for x in names[300:500]), *names[500 + rng.integers(0, 400, (300, 2))], (-5, -7)]
    pairs = [(int(x), int(y)) for x, y in pairs]
    root = {x: x for p in pairs for x in p if p[0] != p[1]}
    changed = True
    while changed:
        changed = False
        for x, y in pairs:
            if x != y and root[x] != root[y]:
                root[x] = root[y] = min(root[x], root[y])
                changed = True
    found = graph.components(spark.createDataFrame(pairs, "a bigint, b bigint")).collect()
    assert sorted((r["id"], r["root"]) for r in found) == sorted(root.items())


def test_few_edges_take_few_tasks(spark):
    # by rounds of contraction this chain took 119 tasks over 4 shuffle partitions
    e = textkit.kept(spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b")))
    spark.sparkContext.setJobGroup("few-edges", "components")
    found = graph.components(e)
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    tracker = spark.sparkContext.statusTracker()
    stages = {s for j in tracker.getJobIdsForGroup("few-edges") for s in tracker.getJobInfo(j).stageIds}
    assert 0 < sum(tracker.getStageInfo(s).numCompletedTasks for s in stages) <= 20
    assert found.where("root = 0").count() == 301


def test_near_dedup_equals_brute_force(spark):
    base = prose(3, 120).split()
    texts = [None, "", "one two", "one two", " ".join(base), " ".join(base), " ".join(base[:118]), " ".join(["zz", *base]), " ".join(base[:60]), prose(8, 90)]
    got = {r["doc_id"]: r for r in near_dedup.near_components(documents(spark, texts)).collect()}
    sets = []
    for t in texts:
        w = words(t)
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(texts)))
    for _ in texts:
        for a in range(len(texts)):
            for b in range(a):
                if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                    root[a] = root[b] = min(root[a], root[b])
    for i in range(len(texts)):
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (len(sets[i]), root[i], root[i] == i)
    assert near_dedup.near_components(documents(spark, texts).limit(0)).count() == 0


def test_near_stage_links_from_four_fifths(spark):
    import corpus_pipeline

    base = prose(50, 104).split()  # 100 shingles; one changed word spoils five of them
    near = [("new1" if i == 20 else "new2" if i == 60 else w) for i, w in enumerate(base)]  # 90 of 110: 0.818
    far = [("new3" if i in (15, 40, 80) else w) for i, w in enumerate(base)]  # 85 of 115 at most: 0.739
    d = documents(spark, [" ".join(w) for w in (base, near, far)])
    assert {r["doc_id"] for r in corpus_pipeline.near_stage(spark, d, "").collect()} == {0, 2}
    assert near_dedup.drop_near(d).count() == 3


def test_large_group_just_under_the_limit(spark):
    """A bucket of many members: some within the limit of the first, most too far from all, two alike far from the first."""
    rng, base = np.random.default_rng(4), prose(11, 200).split()
    texts = []
    for i in range(90):
        w = list(base)
        for at in rng.choice(200, (0, 1, 2, 4, 5, 6)[i % 6], replace=False):
            w[at] = f"own{i}x{at}"
        texts.append(" ".join(w))
    texts += [texts[5] + " more", texts[4].replace("own4x", "again4x", 1)]
    sets = []
    for t in texts:
        w = words(t)
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)})
    near = {(a, b) for a in range(len(texts)) for b in range(a + 1, len(texts)) if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])}
    root = list(range(len(texts)))
    for _ in texts:
        for a, b in near:
            root[a] = root[b] = min(root[a], root[b])
    assert len(set(root)) > 20 and near
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_components(documents(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == root


def test_bounds_lose_no_link(spark):
    rng = np.random.default_rng(9)
    pool = [set(rng.choice(60, int(rng.integers(8, 50)), replace=False).tolist()) for _ in range(60)]
    pool += [s - {min(s)} for s in pool[:20]] + [s | {1000 + i} for i, s in enumerate(pool[:20])]
    df = spark.createDataFrame([(i, sorted(s)) for i, s in enumerate(pool)], "id bigint, s array<bigint>")
    roots = spark.createDataFrame([(i, i) for i in range(len(pool))], "id bigint, root bigint")
    rows = {r["id"]: r for r in banding.bounded(df, roots, 0.8).collect()}
    count = collections.Counter(h for s in pool for h in s)
    for i, r in rows.items():
        assert (r["n"], r["u"]) == (len(pool[i]), sum(count[h] == 1 for h in pool[i]))
    for a in range(len(pool)):
        for b in range(len(pool)):
            if a != b and 5 * len(pool[a] & pool[b]) >= 4 * len(pool[a] | pool[b]):
                assert rows[a]["lo"] <= len(pool[b]) <= rows[a]["hi"]


def test_tuned_bands_reach_recall():
    for limit in (0.8, 0.85):
        lanes, rows = banding.tuned(limit)
        assert (1 - limit**rows) ** (lanes // rows) <= 1e-5 and 0 < banding.slack_of(limit, lanes) < 0.25
    with pytest.raises(ValueError):
        banding.tuned(0.05)


def test_substring_dedup(spark):
    p, q = prose(5, 60), prose(6, 70)
    near = " ".join(["changed", *p.split()[1:]])
    d = documents(spark, [f"intro\n{p}\nend", f"other\n{p}", f"{near}\n{q}", None, q + " tail", "short\nshort"])
    out = {r["doc_id"]: r["text"] for r in substring_dedup.drop_repeats(d).collect()}
    assert out == {0: f"intro\n{p}\nend", 1: "other", 2: q, 3: None, 4: "", 5: "short\nshort"}
    rep = {r["doc_id"]: r for r in substring_dedup.report(d).collect()}
    assert {i: r["text"] for i, r in rep.items()} == out
    assert rep[1]["first_docs"] == [0] and 0 in rep[2]["first_docs"] and rep[5]["first_docs"] == [] and rep[2]["n_removed"] == 1


def test_substring_dedup_joins_short_lines(spark):
    p = prose(15, 90).split()
    lines = lambda w, *at: "\n".join(" ".join(w[a:b]) for a, b in zip((0, *at), (*at, len(w)), strict=True))
    copy, near = lines(p, 38, 62, 71), lines(["new", *p[1:45], "new", *p[46:]], 20, 45)
    d = documents(spark, [copy, copy, f"head\n\n{near}\n\nend", " ".join(p), lines(prose(16, 80).split(), 40)])
    rep = {r["doc_id"]: r for r in substring_dedup.report(d).collect()}
    assert [rep[i]["n_repeated"] > 0 for i in range(5)] == [True, True, True, True, False]
    assert [rep[i]["first_docs"] for i in range(5)] == [[0], [0], [0], [0], []]
    out = {r["doc_id"]: r["text"] for r in substring_dedup.drop_repeats(d).collect()}
    assert out[0] == copy and out[1] == "" and out[2] == "head\n\n\nend" and out[3] == "" and out[4] == lines(prose(16, 80).split(), 40)


def test_substring_dedup_finds_runs_inside_lines(spark):
    r, wrap = prose(21, 60), [prose(30 + i, 40) for i in range(4)]
    broken = " ".join(r.split()[:22]) + "\n" + " ".join(r.split()[22:])
    texts = [f"{wrap[0]} {r} {wrap[1]}", f"{wrap[2]} {r.upper()} {wrap[3]}", f"{prose(40, 30)}\n{broken} tail", " ".join(r.split()[:49]), "spam " * 200, None]
    rep = {x["doc_id"]: x for x in substring_dedup.report(documents(spark, texts)).collect()}
    assert [rep[i]["first_docs"] for i in range(6)] == [[0], [0], [0], [], [4], []] and [rep[i]["n_removed"] for i in range(6)] == [0, 1, 1, 0, 1, 0]
    assert rep[0]["n_repeated"] == 1 and rep[3]["n_repeated"] == 0 and rep[2]["first_docs"] == [0]
    out = {x["doc_id"]: x["text"] for x in substring_dedup.drop_repeats(documents(spark, texts)).collect()}
    assert out == {0: texts[0], 1: f"{wrap[2]} {wrap[3]}", 2: f"{prose(40, 30)}\ntail", 3: texts[3], 4: ("spam " * 50).strip(), 5: None}


def test_anchors_lose_no_window():
    rng = np.random.default_rng(12)
    text = " ".join(f"v{int(k)}" for k in rng.integers(0, 3, 400))
    for n in (7, 50):
        for at in (0, 13, 300):
            part = runs.anchored(hashes(" ".join(text.split()[at : at + n])), n)
            whole = runs.anchored(hashes(text), n)
            assert (whole[1][at], whole[2][at]) == (part[1][0], part[2][0])
        w = text.split()
        assert len(set(runs.anchored(hashes(text), n)[2].tolist())) == len({tuple(w[i : i + n]) for i in range(len(w) - n + 1)})


def test_line_dedup(spark):
    d = documents(spark, ["a\nb\nc\nd", "x\na\nb\nc\nd\ny", None, "", "a\nb", "\n\n\n\n", "q\nq\nq\nq"])
    out = {r["doc_id"]: r["text"] for r in line_dedup.drop_lines(d).collect()}
    assert out == {0: "a\nb\nc\nd", 1: "x\ny", 2: None, 3: "", 4: "a\nb", 5: "\n\n\n\n", 6: "q"}


def test_line_dedup_clashing_names_repeats_and_empty(spark):
    d = spark.createDataFrame([(1, "a\nb\nc", 7, "x"), (1, "a\nb\nc", 8, "x"), (2, "a\nb\nc\nd", 9, "y"), (None, "a\nb\nc", 1, "z")], "doc_id bigint, text string, lines int, own string")
    got = sorted((r["doc_id"] or 0, r["text"], r["lines"], r["own"]) for r in line_dedup.drop_lines(d).collect())
    assert got == [(0, "a\nb\nc", 1, "z"), (1, "a\nb\nc", 7, "x"), (1, "a\nb\nc", 8, "x"), (2, "d", 9, "y")]
    assert line_dedup.drop_lines(d.limit(0)).count() == 0


def test_near_dedup_repeated_ids_keep_all_links(spark):
    a, b = prose(60, 80), prose(61, 80)
    rows = [(5, a), (5, b), (3, a + " more"), (4, b + " more"), (9, prose(62, 80)), (None, a)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sorted((r["doc_id"], r["component_id"]) for r in near_dedup.near_components(d).where("doc_id is not null").collect())
    assert got == [(3, 3), (4, 3), (5, 3), (5, 3), (9, 9)]


def test_substring_dedup_clashing_names_and_empty(spark):
    p = prose(70, 60)
    d = spark.createDataFrame([(1, p, "k", 1), (1, p, "k", 2), (2, "x " + p, "q", 3), (None, p, None, 4)], "doc_id bigint, text string, key string, spans int")
    got = {r["spans"]: r["text"] for r in substring_dedup.drop_repeats(d).collect()}
    assert got == {1: p, 2: p, 3: "", 4: p}
    assert substring_dedup.drop_repeats(d.limit(0)).count() == 0


def test_lm_counts_base_and_shards(spark):
    texts = [prose(7, 200), prose(7, 100) + " unseen", "w1 w2", None, ""]
    train = documents(spark, texts[:1] + texts[2:3])
    count = collections.Counter(w for t in (texts[0], texts[2]) for w in [*words(t), None])
    total, distinct = sum(count.values()), len(count)
    scores = []
    for most in (lm.MAX_FILTER, 1):
        m = lm.train_model(train, max_filter=most)
        assert (m.total, m.distinct) == (total, distinct)
        got = {r["doc_id"]: r for r in m.score(documents(spark, texts)).collect()}
        for i, t in enumerate(texts):
            w = [*words(t), None]
            assert got[i]["base_score"] == pytest.approx(sum(math.log10((count[x] + 1) / (total + distinct + 1)) for x in w))
            assert (got[i]["n_tokens"], got[i]["n_known"]) == (len(w), sum(count[x] > 0 for x in w))
        scores.append([got[i]["score"] for i in range(len(texts))])
    assert scores[0] == pytest.approx(scores[1])


def test_lm_filter_reaches_the_driver_in_pieces(spark, monkeypatch):
    docs = documents(spark, [prose(i, 300) for i in range(12)])
    whole = {r["doc_id"]: r.asDict() for r in lm.train_model(docs).score(docs).collect()}
    monkeypatch.setattr(lm, "SEGMENT_BYTES", 2000)
    monkeypatch.setattr(lm, "PIECE", 1500)
    monkeypatch.setattr(lm, "HEAD", 40)
    for most in (None, 4000):
        m = lm.train_model(docs, max_filter=most)
        assert (len(m.groups) > 1) == (most is not None)
        sent = [piece.value for group in m.groups for piece in m.load(group)]
        assert len(sent) > 3 and all(len(x) == 1 or sum(map(len, x.values())) <= 1500 for x in sent)
        assert sorted(seg for x in sent for seg in x) == sorted(r[0] for r in m.segments.select("seg").collect())
        u, c = m.head()
        counts = sorted((r["c"] for r in m.words.collect()), reverse=True)
        assert 0 < len(u) <= 40 and sorted(c, reverse=True) == counts[: len(u)]
        for r in m.score(docs).collect():
            want = whole[r["doc_id"]]
            assert (r["n_tokens"], r["n_known"]) == (want["n_tokens"], want["n_known"])
            assert r["base_score"] == pytest.approx(want["base_score"]) and r["score"] == pytest.approx(want["score"], rel=0.05)


def test_bloom_levels():
    g = np.arange(1, 3000, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    want = lm.levels_of(np.arange(1, 3000))
    seg = lm.segment_of(g, 3)
    f = lm.Filter({k: lm.filter_words(g[seg == k], want[seg == k]).tobytes() for k in (2, 0)}, 3)
    got = np.full(len(g), -1)
    f.fill(g, got)
    assert (got[seg == 1] == -1).all() and (got[seg != 1] >= want[seg != 1]).all() and (got == want)[seg != 1].mean() > 0.9
    other = np.full(len(g), -1)
    f.fill(g + np.uint64(12345), other)
    assert (other > 0).mean() < 0.15


def test_lm_score_equals_formula(spark):
    """With exact counts the score is the stated formula; levels and the filter add their known error only."""
    texts = ["a b a b c", "a b", None, "b c a b"]
    m = lm.train_model(documents(spark, texts))
    per = [[b"^", *words(t), None] for t in texts]
    one = collections.Counter(x for w in per for x in w[1:])
    context = collections.Counter(x for w in per for x in w[:-1])
    pair = collections.Counter(p for w in per for p in zip(w, w[1:], strict=False))
    for r in m.score(documents(spark, texts)).collect():
        want = 0.0
        for v, t in zip(per[r["doc_id"]], per[r["doc_id"]][1:], strict=False):
            w = m.weights[int(math.log2(context[v]))]
            want += math.log10(w * pair[v, t] / context[v] + (1 - w) * (one[t] + 1) / (sum(one.values()) + len(one) + 1))
        assert r["score"] == pytest.approx(want, abs=0.5)
    empty = documents(spark, []).select("doc_id", "text")
    assert lm.train_model(empty).score(empty).count() == 0
    r = lm.train_model(empty).score(documents(spark, ["x y"])).first()
    assert (r["n_tokens"], r["n_known"], r["base_score"]) == (3, 0, 0.0)


def test_toxicity_kernel_tolerates_gaps():
    assert toxicity.kernel("^idiot$", "^idiot$") == pytest.approx(1)
    assert toxicity.kernel("^idiot$", "^idi*ot$") > 0.6 > toxicity.kernel("^idiot$", "^island$")
    assert "^idiot$" in toxicity.chunks("what an i d i o t !")


def test_toxicity_bound_leaves_out_no_near_word(monkeypatch):
    rng = np.random.default_rng(5)
    marks = ["^idiot$", "^stupid$", "^loser", "^scum", "^größe$", "^moron$"]
    words = ["^" + "".join(rng.choice(list("abcdefghilmnoprstuß"), int(n))) + "$" for n in rng.integers(1, 14, 1500)]
    words += ["^idi*ot$", "^stupiid$", "^idiots$", "^closer$", "^中idiot🎉$", "^\ud800moron$", "^größer$", "^scum$"]
    normed = []
    norms = toxicity.Pooler._norms
    monkeypatch.setattr(toxicity.Pooler, "_norms", staticmethod(lambda keys, weight: normed.append(len(keys)) or norms(keys, weight)))
    pool = toxicity.Pooler(marks)
    pool.learn(set(words))
    for w in words:
        want = np.array([k if (k := toxicity.kernel(w, z)) >= toxicity.FLOOR else 0 for z in marks])
        got = pool.known[w]
        assert np.zeros(len(marks)) == pytest.approx(want) if got is None else got == pytest.approx(want, abs=1e-5)
    assert sum(normed) < 100  # nearly all random words share some triple with a landmark


def test_toxicity_learns(spark):
    rows = [(i, prose(i, 30) + (" you idiot" if i % 3 == 0 else ""), int(i % 3 == 0)) for i in range(90)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")
    m = toxicity.fit(d, d)
    probe = spark.createDataFrame([(1, prose(500, 30) + " an idi.ot"), (2, prose(501, 30)), (3, None)], "doc_id bigint, text string")
    got = {r["doc_id"]: r["score"] for r in toxicity.score(probe, m).collect()}
    assert got[1] > 0.5 > got[2] and 0 <= got[3] < 0.5
    assert toxicity.fit(d, d.limit(0)) == {"rate": 0.0}


def test_quality_keeps_good(spark):
    rows = [(i, prose(i, 40) if i % 2 else " ".join(w + "%%%" for w in prose(i, 40).split()), "en", "s", 1) for i in range(120)] + [(500, None, None, None, None)]
    d = spark.createDataFrame(rows, SCHEMA)
    labels = spark.createDataFrame([(i, i % 2) for i in range(0, 90)], "doc_id bigint, quality int")
    kept = {r["doc_id"] for r in quality.good_documents(d, labels).collect()}
    assert {i for i in range(120) if i % 2} <= kept and not {i for i in range(120) if i % 2 == 0} & kept
    assert quality.good_documents(d, labels.limit(0)).count() == 121


def test_packing_is_exact_and_tight(spark):
    pytest.importorskip("clickbasin._tokenizer_assets")
    d = documents(spark, [None, "", *[prose(i, 40 + 37 * i) for i in range(40)], prose(1, 40)])
    got = packing.pack(d, packing.token_file()).toPandas()
    own = packing.ByteBPE(packing.token_file())
    for r in got.itertuples():
        text = d.where(f"doc_id = {r.doc_id}").first()["text"] if r.doc_id < 2 else None
        if text is not None or r.doc_id == 0:
            assert r.ids_crc32 == zlib.crc32(own.encode(text or "") + b"\0\0\0\0")
    for _, g in got.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g["offset"].tolist() == [0, *g["length"].cumsum().tolist()[:-1]] and g["length"].sum() <= 1024
    assert (got.groupby("doc_id")["length"].sum() == got.groupby("doc_id")["doc_tokens"].first()).all()


def test_cutting_stock_meets_demand():
    rng = np.random.default_rng(2)
    demand = {int(k): int(n) for k, n in zip(rng.choice(np.arange(1, 1024), 60, replace=False), rng.integers(1, 50, 60), strict=True)}
    patterns, bound = packing.solve(demand)
    used, cost = collections.Counter(), 0.0
    for p, n in patterns:
        fill = sum(k * c for k, c in p.items())
        assert fill <= 1024
        cost += packing.sequence_cost(1024)[fill] * n
        used.update({k: c * n for k, c in p.items()})
    assert used == collections.Counter(demand) and bound <= cost <= 1.1 * bound + 3


def test_stage_tables_keep_columns(spark):
    d = spark.createDataFrame([(1, "a", "en", "s", 1), (2, None, None, None, None)], SCHEMA)
    assert line_dedup.drop_lines(d).columns == d.columns == near_dedup.drop_near(d).columns


@pytest.mark.parametrize("blocks", [1, 3, 4096])
def test_sift_loses_no_key(spark, monkeypatch, blocks):
    monkeypatch.setattr(textkit, "MOST_BLOCKS", blocks)
    rows = spark.range(40_000).select(F.col("id").alias("a"), F.md5(F.col("id").cast("string")).alias("bits"), F.lit(None).cast("int").alias("block"))
    small = rows.where("a % 7 = 3").select(F.col("a").alias("x"), F.col("bits").alias("y"))
    got = textkit.sifted(rows, ["a", "bits"], small, small.count(), ["x", "y"], "maybe")
    assert got.columns == [*rows.columns, "maybe"]
    n = got.groupBy(F.col("a") % 7 == 3).agg(F.count("*").alias("n"), F.count_if("maybe").alias("m")).toDF("in", "n", "m").collect()
    found = {r["in"]: (r["n"], r["m"]) for r in n}
    assert found[True] == (5714, 5714)
    assert found[False][0] == 34286
    assert found[False][1] < (34286 if blocks == 1 else 3000)
    assert textkit.sifted(rows, ["a", "bits"], small.limit(0), 0, ["x", "y"], "maybe").where("maybe").isEmpty()
    assert textkit.among(rows, small.toDF("a", "other"), ["a"]).count() == 5714


def test_kept_trims_native_memory(spark, monkeypatch):
    asked = []
    freed = textkit.freed
    monkeypatch.setattr(textkit, "freed", lambda s: asked.append(freed(s)))
    assert textkit.kept(spark.range(3)).count() == 3 and asked == [True]
    monkeypatch.setattr(textkit, "TRIM", "noSuchCommand")
    assert textkit.kept(spark.range(2)).count() == 2 and asked == [True, False]
