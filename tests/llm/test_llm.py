"""Operators on training data: brute force, round trips, and awkward tables."""

import collections
import random
import re
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from critroute.llm import chat, common, cover_tree, html_text, language_model, licenses, metric_tree, mixing, near_text, packing, quality

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def odd_docs(spark):
    rng = random.Random(3)
    words = [f"w{i}" for i in range(400)]
    base = [rng.choice(words) for _ in range(120)]
    near = [*base[:60], "changed", *base[61:]]
    rows = [
        (0, " ".join(base), "en", "a", 1), (1, " ".join(near), "en", "a", 1), (2, " ".join(base), "en", None, 1),
        (3, None, None, None, None), (4, "", "en", "b", 0), (5, "Licensed under the Apache License, CC BY", "en", "b", 9),
        (6, " ".join(rng.choice(words) for _ in range(6000)), "en", "b", 9), (6, "one two", "en", "b", 7), (None, "no id here", "en", "b", 7), (7, "<|endoftext|> x", "en", "b", 7),
    ]
    return spark.createDataFrame(rows, DOCS).withColumn("score", F.lit(1)).withColumn("rank", F.lit("clash"))


def test_license_places(odd_docs):
    got = {r.doc_id: r for r in licenses.scan(odd_docs.where("doc_id <> 6")).collect()}
    assert (got[5].n_base, got[5].first_word, got[5].last_word, got[5].base_labels) == (2, 3, 5, "apache,cc-by")
    assert (got[3].n_words, got[3].labels, got[3].score) == (0, "", 0.0)


def test_license_votes_of_repeated_rows_count_once(spark):
    part, whole = "the gnu general public domain", "GNU General Public License"
    rows = [(1, part), (1, part), (2, whole), (2, whole), (3, part), (None, part), (None, part), (4, " ".join([part, whole, "cc by"]))]
    got = licenses.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id or 0, r.n_base, r.base_labels) for r in got) == [(0, 0, ""), (0, 0, ""), (1, 0, ""), (1, 0, ""), (2, 1, "gpl"), (2, 1, "gpl"), (3, 0, ""), (4, 2, "cc-by,gpl")]
    assert all(r.score == 0.0 for r in got if r.doc_id in (1, 3, None))


def test_license_notice_needs_its_pairs_not_one_pair_often(spark):
    notice = "you may not use this file except in compliance with the license you may obtain a copy of the license at".split()
    rows = [(1, " ".join(notice)), (2, " ".join([*notice[:9], "x", *notice[9:]])), (3, "of the license " * 40), (4, "the license you may " * 20)]
    got = {r.doc_id: r.labels for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert "apache-notice" in got[1] and "apache-notice" in got[2] and got[3] == got[4] == ""


def test_page_text():
    page = "<body><nav><a>menu</a></nav><article><h1>T &amp; U</h1><p>one  <b>two</b><br>three<p>four five</article><div class='comments'><p>reader says hi</p></div></body>"
    assert html_text.extract(page) == "T & U\n\none two three\n\nfour five"
    assert html_text.extract(None) == "" and html_text.extract("<p>") == ""


def test_best_run_matches_brute_force():
    rng = random.Random(8)
    for _ in range(300):
        x = [rng.choice([-1.0, -0.5, 0.25, 0.5, 2.0]) for _ in range(rng.randint(0, 14))]
        i, j = html_text.best_run(x)
        assert sum(x[i:j]) == max([0.0, *[sum(x[a:b]) for a in range(len(x)) for b in range(a + 1, len(x) + 1)]])
        assert i == j == 0 or x[i] >= 0 and x[j - 1] > 0


def test_long_pages_of_unclosed_elements_take_linear_time():
    began = time.process_time()
    text = html_text.extract("<div>some words here " * 30_000)
    assert text.count("some words here") == 30_000 and time.process_time() - began < 20


def test_page_table_with_odd_rows(spark):
    rows = [(1, "u", None, 1), (1, "u", None, 1), (None, None, "<p>one two</p>", 2), (3, "u", "", 3)]
    table = spark.createDataFrame(rows, "page_id long, url string, html string, n_chars int")
    got = sorted(((r.page_id or 0), r.text, r.n_chars) for r in html_text.extract_pages(table).collect())
    assert got == [(0, "one two", 7), (1, "", 0), (1, "", 0), (3, "", 0)]
    assert html_text.extract_pages(table.limit(0)).count() == 0


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    """A folder of documents and labels: good and junk texts, copies, nulls and a long text."""
    rng, where = random.Random(6), str(tmp_path_factory.mktemp("corpus"))
    good = [f"word{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(120):
        junk = i % 4 == 3
        text = " ".join(["click here buy now"] * 12) + f" {i}" if junk else " ".join(rng.choice(good) for _ in range(60))
        rows.append((i, text, "en", f"s{i % 3}", len(text)))
        labels.append((i, 0 if junk else 1, 0))
    rows += [(200, rows[0][1], "en", "s0", 1), (201, rows[1][1] + " more", "en", "s1", 1), (202, None, None, None, None), (203, " ".join(rng.choice(good) for _ in range(9000)), "en", "s2", 9)]
    spark.createDataFrame(rows, DOCS).write.parquet(f"{where}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{where}/labels.parquet")
    return where


def test_pipeline_stages(spark, corpus):
    import corpus_pipeline as pipeline

    assert [n for n, _ in pipeline.STAGES] == ["quality classifier", "near-duplicates", "source mixing", "best-fit packing"]
    docs, labels = common.load(spark, corpus, "documents"), common.load(spark, corpus, "labels")
    stage = dict(pipeline.STAGES)
    good = common.staged(stage["quality classifier"](spark, docs, corpus), "test")
    scores = {r.doc_id: r.score for r in quality.scored(docs, labels).collect()}
    ids = lambda df: sorted(r.doc_id for r in df.select("doc_id").collect())
    assert good.columns == docs.columns and ids(good) == sorted(i for i, s in scores.items() if s >= quality.THRESHOLD)
    assert all(scores[i] >= quality.THRESHOLD for i in range(120) if i % 4 != 3)
    one = common.staged(stage["near-duplicates"](spark, good, corpus), "test")
    texts = {r.doc_id: (r.text or "").lower().split() for r in good.collect()}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set() for i, w in texts.items()}
    low = {i: i for i in sets}
    for _ in sets:
        low = {i: min(low[k] for k in sets if k == i or 100 * len(sets[i] & sets[k]) >= 75 * len(sets[i] | sets[k]) > 0) for i in sets}
    assert one.columns == docs.columns and ids(one) == sorted(i for i in sets if low[i] == i)
    mixed = common.staged(stage["source mixing"](spark, one, corpus), "test")
    drawn = collections.Counter(ids(mixing.replicate(one)))
    whole = {r.doc_id: tuple(r) for r in one.collect()}
    assert mixed.columns == docs.columns and collections.Counter(ids(mixed)) == drawn and all(tuple(r) == whole[r.doc_id] for r in mixed.collect())
    packed = stage["best-fit packing"](spark, mixed, corpus).collect()
    encode, length = packing.Encoder(packing.tokenizer_paths()), collections.Counter()
    for r in packed:
        length[r.doc_id] += r.length
    assert length == collections.Counter({i: n * (len(encode(whole[i][1] or "")) + 1) for i, n in drawn.items()})
    assert sorted((r.doc_id, r.piece, r.length) for r in pipeline.run(spark, corpus).collect()) == sorted((r.doc_id, r.piece, r.length) for r in packed)


@pytest.mark.parametrize("opening", ["div class='layout with-sidebar'", "section id='discussion'", "div class='content legal-news'", "div class='no-ads'"])
def test_page_wrappers_are_no_surroundings(opening):
    name = opening.split()[0]
    assert html_text.extract(f"<body><nav><a>menu</a></nav><{opening}><p>one two three</p><p>four five</p></{name}></body>") == "one two three\n\nfour five"


def test_page_headings_and_closed_drawings():
    assert html_text.extract("<article><p>one two</p><h2 id='more-results'>three</h2><h2 id='comments-on-x'>four</h2><p>five six</p></article>") == "one two\n\nthree\n\nfour\n\nfive six"
    assert html_text.extract("<article><p>one two</p><svg viewBox='0 0 1 1'/><p>three</p></article>") == "one two\n\nthree"
    for around in ("sidebar", "cookie-notice", "post-comments", "siteFooter", "related-posts", "ad-slot-3", "main-nav"):
        assert html_text.extract(f"<body><article><p>one two three</p></article><div class='{around}'><p>four five</p></div></body>") == "one two three"


def test_chat_round_trip():
    turns = [("system\n", "\\ [INST] <s>"), ("user", "</s>[INST] ok [/INST]"), ("assistant", "</s>\\n")]
    out, mask = chat.render(turns)
    assert chat.parse(out) == turns
    assert [chat.unescape(out[i:j]) for i, j in mask] == ["</s>\\n"]


def test_reply_trees_take_the_best_branch(spark):
    nodes = spark.createDataFrame([(1, 1, None, "user", "q", 0.0), (1, 2, 1, "assistant", "bad", 1.0), (1, 3, 1, "assistant", "good", 2.0), (1, 4, 3, "user", "thanks", 0.0)], "tree_id long, node_id long, parent_id long, role string, text string, score double")
    got = chat.format_trees(nodes).collect()
    assert [chat.parse(r.formatted) for r in got] == [[("user", "q"), ("assistant", "good"), ("user", "thanks")]]


def test_reply_trees_with_circles_and_repeated_nodes(spark):
    shape = "tree_id long, node_id long, parent_id long, role string, text string, score double"
    circle = spark.createDataFrame([(1, 1, 2, "user", "a", 0.0), (1, 2, 1, "assistant", "b", 0.0)], shape)
    with pytest.raises(ValueError, match="cycle"):
        chat.format_trees(circle)
    twice = [(1, 1, None, "user", "q", 0.0), (1, 1, None, "user", "q", 0.0), (1, 2, 1, "assistant", "b", 1.0), (1, 2, 1, "assistant", "a", 1.0)]
    got = chat.format_trees(spark.createDataFrame(twice, shape)).collect()
    assert [chat.parse(r.formatted) for r in got] == [[("user", "q"), ("assistant", "a")]]
    clash = spark.createDataFrame(twice[::2], shape).withColumn("anc", F.lit("x")).withColumn("turns", F.lit(1))
    assert len(chat.format_trees(clash).collect()) == 1 and chat.format_trees(spark.createDataFrame([], shape)).count() == 0


def test_near_groups_match_brute_force(odd_docs):
    got = {(r.doc_id, r.n_shingles): r for r in near_text.near_groups(odd_docs).collect()}
    by_id = {k[0]: v for k, v in got.items()}
    assert by_id[1].component_id == 0 and by_id[2].component_id == 0 and not by_id[2].kept
    assert by_id[3].n_shingles == 0 and by_id[3].kept and by_id[None].kept and by_id[None].component_id is None
    kept = near_text.keep_one(odd_docs)
    assert kept.columns == odd_docs.columns
    assert sorted(r.doc_id for r in kept.where("doc_id is not null").collect()) == [0, 3, 4, 5, 6, 6, 7]
    assert kept.where("doc_id is null").count() == 1


def test_near_groups_of_repeated_ids_follow_each_text(spark):
    words = [f"w{i}" for i in range(80)]
    other = [f"v{i}" for i in range(80)]
    a, a2, b = " ".join(words), " ".join([*words[:40], "x", *words[41:]]), " ".join(other)
    rows = [(5, a, 1), (5, b, 2), (5, b, 3), (3, a2, 4), (9, b, 5), (9, a, 6), (5, "", 7), (5, None, 8)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _nth int")
    got = sorted((r.doc_id, r.n_shingles > 0, r.component_id, r.kept) for r in near_text.near_groups(docs).collect())
    assert got == [(3, True, 3, True), (5, False, 5, True), (5, False, 5, True), (5, True, 3, False), (5, True, 5, True), (5, True, 5, True), (9, True, 3, False), (9, True, 5, False)]
    kept = near_text.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted((r.doc_id, r.text or "") for r in kept.collect()) == [(3, a2), (5, ""), (5, b)]


def test_words_are_hashed_alike_in_pieces_and_whole(monkeypatch):
    rng = random.Random(1)
    texts = ["", " \t ", "A b  C\x0b d\re\nf", "é Ü ü " * 30, "x" * 300 + " y " + "z" * 200, "The the THE"] + [" ".join(rng.choice("abc") for _ in range(rng.randint(0, 60))) for _ in range(40)]
    column = pa.array([b"before", *(t.encode() for t in texts)], pa.binary()).slice(1)
    whole = [w.tolist() for _, _, ws in near_text._texts(column) for w in ws]
    monkeypatch.setattr(near_text, "PIECE", 64)
    assert [w.tolist() for _, _, ws in near_text._texts(column) for w in ws] == whole
    seen = {}
    for text, hashes in zip(texts, whole, strict=True):
        words = re.findall(r"[^\x20\x09-\x0D]+", text.translate(str.maketrans(common.UPPER, common.LOWER)))
        assert len(words) == len(hashes) and all(seen.setdefault(w, h) == h for w, h in zip(words, hashes, strict=True))
    assert len(set(seen.values())) == len(seen)


def test_signatures_of_short_texts_keep_links():
    rng, pairs = np.random.default_rng(4), 1000
    for shared, each in ((6, 1), (9, 1.5), (30, 5)):  # 3 in 4 of the union are shared
        a, b, sets = int(each), int(2 * each) - int(each), []
        for _ in range(pairs):
            x = rng.integers(0, 2**63, shared + a + b, dtype=np.uint64)
            sets += [x[: shared + a], np.concatenate([x[:shared], x[shared + a :]])]
        sig = near_text.packed(near_text.minima(np.concatenate(sets), np.cumsum([len(x) for x in sets])))
        lanes = (sig.view(np.uint64)[:, :, None] >> np.arange(0, 64, near_text.BITS, dtype=np.uint64)) & np.uint64((1 << near_text.BITS) - 1)
        chance = 1 / (1 << near_text.BITS)
        estimates = ((lanes[::2] == lanes[1::2]).mean(axis=(1, 2)) - chance) / (1 - chance)
        assert abs(estimates.mean() - 0.75) < 0.005 and estimates.std() < 0.02
        assert (estimates < near_text.LEAST_ESTIMATE).sum() == 0


def test_packing_is_gapless_and_exact(odd_docs):
    rows = packing.pack_documents(odd_docs, 64).collect()
    places = collections.defaultdict(list)
    for r in rows:
        places[r.sequence_id].append((r.offset, r.length))
    for spans in places.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 64
    encode = packing.Encoder(packing.tokenizer_paths())
    total = sum(len(encode(r.text or "")) + 1 for r in odd_docs.collect())
    assert sum(r.length for r in rows) == total
    assert encode("<|endoftext|>") == [50256]


def test_pieces_hold_the_ids_of_their_documents(odd_docs):
    encode, rows = packing.Encoder(packing.tokenizer_paths()), packing.pack_documents(odd_docs, 64).collect()
    expected = collections.Counter()
    for r in odd_docs.collect():
        ids = np.array([*encode(r.text or ""), 0], dtype="<u4")
        cut = (len(ids) - 1) % 64 + 1 if len(ids) > 64 else len(ids)
        starts = [0, *range(cut, len(ids), 64)]
        for i, (a, b) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True)):
            expected[r.doc_id, i, a, b - a, zlib.crc32(ids[a:b].tobytes())] += 1
    assert collections.Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows) == expected


def test_plan_uses_every_piece():
    rng = np.random.default_rng(0)
    counts = collections.Counter(rng.integers(1, 101, 500).tolist())
    slots = packing.plan(dict(counts), 100)
    assert slots["times"].sum() == 500
    bins = int((slots["sequence"] + slots["times"]).max())
    over_half = sum(n for k, n in counts.items() if k > 50)  # no two of them share a sequence
    assert bins <= max(over_half, -(-sum(k * n for k, n in counts.items()) // 100)) + 5


def test_mixing_means(spark):
    docs = spark.range(4000).select(F.col("id").alias("doc_id"), F.lit("x" * 10).alias("text"), F.when(F.col("id") < 3000, "big").alias("source"))
    out = mixing.replicate(docs, {"big": 1.0, "": 1.0}).groupBy("source").count().collect()
    counts = {r["source"]: r["count"] for r in out}
    assert abs(counts["big"] - 2000) < 200 and abs(counts[None] - 2000) < 300


def test_quality_learns(spark):
    good = [(i, f"plain words number {i % 17} of a calm text", 1) for i in range(300)]
    bad = [(i + 300, f"BUY!! NOW!! {i % 13} ###", 0) for i in range(300)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t, _ in good + bad], DOCS)
    labels = spark.createDataFrame([(i, q, 0) for i, _, q in good + bad], "doc_id long, quality int, toxic int")
    got = quality.scored(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert sum(r.predicted == r.quality for r in got) / len(got) > 0.95


def test_language_model_counts(odd_docs, spark):
    rows = language_model.scores(odd_docs).collect()
    text = {r.doc_id: r.text for r in odd_docs.collect() if r.doc_id != 6}
    import zlib
    train = [r for r in odd_docs.collect() if zlib.crc32(("" if r.doc_id is None else str(r.doc_id)).encode()) % 7 != 2]
    counts = collections.Counter(w for r in train for w in [*language_model.tokens((r.text or "").encode()), language_model.END])
    n, v = sum(counts.values()), len(counts)
    for r in rows:
        if r.doc_id == 6:
            continue
        words = [*language_model.tokens((text[r.doc_id] or "").encode()), language_model.END]
        assert r.train_tokens == n and r.n_tokens == len(words)
        assert r.base_score == pytest.approx(sum(np.log10((counts[w] + 1) / (n + v + 1)) for w in words))
        assert r.score < 0


def test_language_model_sums_to_one_and_grows():
    n = 40_000
    own = language_model.own_words(n)
    assert language_model.own_words(n) > language_model.own_words(n // 4) > 0 and own > 511
    classes = language_model.Classes([b"%d" % i for i in range(own)], own)
    assert len({int(classes.ids([b"rare%d" % i])[2]) for i in range(200)}) > 150
    p = language_model.start(np.full(classes.n, 1 / classes.n), classes)
    p.x[:] += np.random.default_rng(1).normal(0, 0.5, p.x.shape)
    every = np.arange(classes.n)
    got = language_model.Scorer(p, classes).log10(np.full(classes.n, 3), np.full(classes.n, own + 5), every)
    assert (10**got).sum() == pytest.approx(1, abs=1e-4)


def test_language_model_tells_contexts_of_rarer_words_apart():
    classes = language_model.Classes([b"f%d" % i for i in range(511)], 511)
    share = np.full(classes.n, 1 / classes.n)
    own, rng = language_model.Trainer(language_model.start(share, classes), share, classes, 5), random.Random(5)
    for _ in range(60):
        own.texts([classes.ids([w for k in rng.choices(range(20), k=200) for w in (b"f%d" % rng.randrange(511), b"left%d" % k, b"right%d" % k)]) for _ in range(5)])
    scorer, gain = language_model.Scorer(own.p, classes), []
    for k in range(20):
        ids = classes.ids([b"f1", b"left%d" % k, b"right%d" % k])
        other = classes.ids([b"f1", b"left%d" % ((k + 1) % 20)])
        gain.append(float(scorer.log10(ids[2:3], ids[3:4], ids[4:5])[0] - scorer.log10(other[2:3], other[3:4], ids[4:5])[0]))
    assert np.mean(gain) > 0.3


def test_language_model_texts_in_bulk_are_cut_like_single_ones():
    texts = [None, b"", b"  ", b" A b\tA\x0b\n", "\u00c9T\u00c9\u00a0x \u2028y".encode(), b"\xff\xfe Q\x1c\x1fq", b"a" * 70000, b"the The THE end", bytes(range(256))]
    classes = language_model.Classes([b"a", language_model.END, b"the"], 511)
    for part in (pa.array(texts, pa.binary()), pa.array([b"x", *texts], pa.binary())[1:]):
        n, flat, words = language_model.coded(part)
        words = words.to_pylist()
        got = [[words[i] for i in x] for x in np.split(flat, np.cumsum(n)[:-1])]
        assert got == [[*language_model.tokens(t), language_model.END] for t in texts]
        assert all((x == classes.ids(language_model.tokens(t))).all() for x, t in zip(classes.ids_of_texts(part), texts, strict=True))


def test_language_model_slices_keep_every_text(monkeypatch):
    monkeypatch.setattr(language_model, "TEXTS", 3)
    monkeypatch.setattr(language_model, "BYTES", 10)
    texts = [b"a" * n for n in (4, 4, 4, 50, 0, 0, 0, 0, 10, 1)] + [None]
    got = list(language_model._slices(iter([pa.record_batch([pa.array(texts, pa.binary())], names=["text"]), pa.record_batch([pa.array([], pa.binary())], names=["text"])])))
    assert [t for b in got for t in b.column("text").to_pylist()] == texts
    assert all(b.num_rows == 1 or b.num_rows <= 3 and sum(len(t or b"") for t in b.column("text").to_pylist()) <= 10 for b in got)


@pytest.mark.parametrize("spread", [0.3, 3, 12])  # of the vectors: small, medium and such that exponentials overflow
def test_language_model_scores_by_products_match_brute_force(spread):
    classes, rng = language_model.Classes([], 511), np.random.default_rng(4)
    p = language_model.start(np.full(classes.n, 1 / classes.n), classes)
    p.x[:] += rng.normal(0, spread, p.x.shape)
    for before in (5, classes.n):  # few classes stand before many tokens, or all
        two, one, now = rng.integers(0, before, 3000), rng.integers(0, before, 3000), rng.integers(0, classes.n, 3000)
        c = p.r[one] @ p.near + p.r[two] @ p.far
        group, inner = c @ p.group.T + p.group_b, c @ p.q.T + p.b
        of = now // classes.width
        inner[np.arange(classes.n) // classes.width != of[:, None]] = -np.inf
        norm = lambda s: s.max(axis=1) + np.log(np.exp(s - s.max(axis=1, keepdims=True)).sum(axis=1))
        at = np.arange(3000)
        want = (group[at, of] - norm(group) + inner[at, now] - norm(inner)) / np.log(10)
        assert language_model.Scorer(p, classes).log10(two, one, now) == pytest.approx(want, rel=1e-4, abs=1e-4 * max(1, spread**3))


def test_language_model_batch_matches_steps_token_by_token():
    dim, classes, rng = language_model.DIM, language_model.Classes([], 511), np.random.default_rng(6)
    share = rng.dirichlet(np.ones(classes.n))
    first = language_model.start(share, classes)
    own, other = (language_model.Trainer(first, share, classes, 5) for _ in range(2))
    two, one, now = (np.minimum(rng.zipf(1.3, 700), classes.n) - 1 for _ in range(3))
    own.batch(two, one, now)
    inner = other._inner_noise()
    of_group = classes.by_group(share)
    drawn = np.minimum(np.searchsorted(np.cumsum(of_group), other.rng.random(language_model.NOISE) * of_group.sum()), classes.groups - 1)
    g = language_model.Parameters(np.zeros_like(first.x), classes.n)
    for a, b, w in zip(two, one, now, strict=True):
        c, pull, k = first.r[b] @ first.near + first.r[a] @ first.far, np.zeros(dim), w // classes.width
        met = [(first.group, first.group_b, g.group, g.group_b, i, i == k and n == 0, language_model.NOISE * of_group[i]) for n, i in enumerate([k, *drawn])]
        met += [(first.q, first.b, g.q, g.b, i, n == 0, language_model.INNER * share[i] / of_group[k]) for n, i in enumerate([w, *inner[k]])]
        for x, bias, gx, gb, i, true, noise in met:
            step = true - 1 / (1 + np.exp(np.log(noise) - x[i] @ c - bias[i]))
            gx[i] += step * c
            gb[i] += step
            pull += step * x[i]
        g.r[b] += first.near @ pull
        g.r[a] += first.far @ pull
        g.near[:] += np.outer(first.r[b], pull) / len(now)
        g.far[:] += np.outer(first.r[a], pull) / len(now)
    want = language_model.Parameters(first.x + language_model.RATE * g.x / np.sqrt(1e-3 + g.x**2), classes.n)
    for name in ("q", "r", "b", "group", "group_b", "near", "far"):
        assert getattr(own.p, name) == pytest.approx(getattr(want, name), abs=2e-4), name


def test_vectors_match_brute_force(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(220, 6))
    x[100:140] = x[0] + rng.normal(scale=0.05, size=(40, 6))
    x[150:160] = x[1]
    rows = [(i, [float(f) for f in v], 0) for i, v in enumerate(x)] + [(300, None, 0), (301, [0.0] * 6, 0), (302, [float("nan")] * 6, 0)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = unit @ unit.T >= 0.95
    got = {r.vec_id: r for r in cover_tree.near_groups(table).collect()}
    assert all(got[i].n_links == near[i].sum() - 1 for i in range(220))
    assert got[300].n_links == 0 and got[302].kept and len(got) == 223
    top = metric_tree.nearest_by_product(table, F.col("vec_id") % 50 == 0).collect()
    ints = {**dict(enumerate(np.floor(256 * x).astype(int))), 301: np.zeros(6, int)}
    for q in (0, 50, 100, 150, 200):
        want = sorted(((-int(ints[q] @ v), i) for i, v in ints.items() if i != q))[:5]
        assert [(-r.score, r.vec_id) for r in sorted(top, key=lambda r: r["rank"]) if r.query_id == q] == want


def test_top_products_with_ties_shards_and_very_low_scores(spark, monkeypatch):
    monkeypatch.setattr(metric_tree, "SHARD_ROWS", 16)
    rng = np.random.default_rng(2)
    x = rng.integers(-2, 3, size=(120, 3)).astype(float)
    x[50] = [-(2.0**20)] * 3
    x[:5] = [2.0**20] * 3
    table = spark.createDataFrame([(i, v.tolist(), "a", 1) for i, v in enumerate(x)], "vec_id long, embedding array<double>, shard string, score int")
    ints = np.floor(256 * x).astype(int)
    got = metric_tree.nearest_by_product(table.where("vec_id < 5 or vec_id = 50"), F.col("vec_id") == 50).collect()
    assert [(r.vec_id, r.score) for r in sorted(got, key=lambda r: r["rank"])] == [(i, int(ints[50] @ ints[i])) for i in range(5)]
    got = metric_tree.nearest_by_product(table, F.col("vec_id") % 50 == 0).collect()
    for q in (0, 50, 100):
        want = sorted((-int(ints[q] @ ints[i]), i) for i in range(120) if i != q)[:5]
        assert [(-r.score, r.vec_id) for r in sorted(got, key=lambda r: r["rank"]) if r.query_id == q] == want


def test_queries_travel_once_a_group_of_shards(spark, monkeypatch):
    monkeypatch.setattr(metric_tree, "SHARD_ROWS", 8)
    asked, stage = [], common.staged

    def counted(df, label):
        table = stage(df, label)
        if label == "mtree-asked":
            asked.append(table.count())
        return table

    monkeypatch.setattr(common, "staged", counted)
    x = np.random.default_rng(3).normal(size=(1000, 8))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(7, x[7].tolist()), (1050, x[0].tolist()), (1050, x[0].tolist())]
    got = metric_tree.nearest_by_product(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), F.col("vec_id") % 50 == 0).collect()
    ints = np.floor(256 * np.array([v for _, v in rows])).astype(int)
    for q in {i for i, _ in rows if i % 50 == 0}:
        want = sorted((-int(ints[[i for i, _ in rows].index(q)] @ ints[k]), i) for k, (i, _) in enumerate(rows) if i != q)[:5]
        assert [(-r.score, r.vec_id) for r in sorted(got, key=lambda r: r["rank"]) if r.query_id == q] == want
    assert max(asked) < 21 * 125 / 4  # 21 queries, at least 125 shards


def test_deep_trees_do_not_recurse():
    x = np.concatenate([2.0 ** -np.arange(1000)[:, None], np.zeros((8000, 1))])
    nodes = metric_tree.build(np.arange(len(x)), np.hstack([x, np.sqrt(1 - x**2)]))
    assert sorted(i for n in nodes for i in n["ids"]) == list(range(len(x))) and all(n["parent"] < n["node"] for n in nodes)


def test_empty_tables(spark):
    none = spark.createDataFrame([], DOCS)
    for made in (licenses.scan(none), near_text.near_groups(none), packing.pack_documents(none), mixing.replicate(none), language_model.scores(none)):
        assert made.count() == 0
    vectors = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert cover_tree.near_groups(vectors).count() == 0
    assert metric_tree.nearest_by_product(vectors, F.col("vec_id") % 50 == 0).count() == 0


def test_tree_walk_counts_links_as_brute_force_does():
    from critroute.llm.cover_tree import CoverTree, Walk

    rng = np.random.default_rng(1)
    for _ in range(25):
        n, d = int(rng.integers(2, 90)), int(rng.integers(2, 9))
        x = rng.normal(size=(n, d))
        near = x[rng.integers(0, n, size=n)] * rng.uniform(0.5, 2, size=(n, 1)) + rng.normal(size=(n, d)) * rng.choice([0, 0.05, 0.2])
        x = np.where(rng.random((n, 1)) < 0.7, near, x)
        x /= np.linalg.norm(x, axis=1)[:, None]
        many, half = rng.integers(1, 4, size=n), n // 2
        whole = CoverTree(x)
        links = (x @ x.T) >= 0.95
        np.fill_diagonal(links, False)
        assert (Walk(whole, whole, many, many, 0.95).links[0] == links @ many).all()
        one = Walk(CoverTree(x[:half]), CoverTree(x[half:]), many[:half], many[half:], 0.95)
        links = (x[:half] @ x[half:].T) >= 0.95
        assert (one.links[0] == links @ many[half:]).all()
        assert (one.links[1] == links.T @ many[:half]).all()
