"""Operators do the whole job: nothing is cut by size, rows without clean ids count."""

import math

from pyspark.sql import functions as F

import corpus_pipeline
from deltafix.llm import lm_score


def test_language_models_grow_with_the_corpus(spark):
    many = [(i, " ".join(f"w{j}" for j in range(i * 1000, i * 1000 + 1001))) for i in range(70)]
    docs = spark.createDataFrame(many, "doc_id long, text string").repartition(3)
    m = lm_score.fit(docs, docs.select("doc_id"))
    assert m.words == 70_001 and m.tokens == (70_070, 70_070)
    labels = spark.range(60_000).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality"))
    assert lm_score.target_documents(labels).count() == 60_000


def test_language_models_of_every_pair_in_many_slices(spark):
    texts = [(1, "a b a b a b"), (2, "a b a c"), (3, "x y z x y z"), (4, None), (5, ""), (None, "x y a"), (3, "z z b")]
    rows = spark.createDataFrame([(i, t, i in (1, 2)) for i, t in texts], "doc_id long, text string, wanted boolean")
    slices = lm_score.coded(rows.repartition(4))
    m = lm_score.count(slices, back_off=2.0, part_tokens=3)
    assert slices.count() > 2 and m.parts > 2
    listed = lambda df: sorted((str(r.doc_id), r.n_tokens, r.ce_target, r.ce_background) for r in df.collect() if r.n_tokens)
    got = listed(lm_score.scored(slices, m))
    assert got == listed(lm_score.scored_by_own(slices, back_off=2.0, part_tokens=3))
    every, mine = [t.split() for _, t in texts if t], [t.split() for i, t in texts if i in (1, 2)]
    vocabulary = {w for t in every for w in t}

    def model(some):
        n, follow = sum(map(len, some)), [p for t in some for p in zip(["<s>", *t], t)]
        uni = {w: (sum(t.count(w) for t in some) + 1) / (n + len(vocabulary) + 1) for w in vocabulary}
        return lambda h, w: (follow.count((h, w)) + 2.0 * uni[w]) / (sum(p[0] == h for p in follow) + 2.0)

    want = []
    for i, text in texts:
        if text:
            w = text.split()
            want.append((str(i), len(w), *(-sum(math.log2(p(h, x)) for h, x in zip(["<s>", *w], w)) / len(w) for p in (model(mine), model(every)))))
    for g, w in zip(got, sorted(want), strict=True):
        assert g[:2] == w[:2] and math.isclose(g[2], w[2]) and math.isclose(g[3], w[3])


def test_one_row_of_each_group_of_near_copies_stays(spark):
    long = [" ".join(f"{w}{i}" for i in range(200)) for w in "abcdef"]
    rows = [(None, long[0]), (1, long[1]), (1, long[1]), (None, long[1]), (2, long[2]), (3, long[2]), (3, long[3]), (None, long[4]), (None, long[4]), (9, long[5]), (4, long[5])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    kept = corpus_pipeline.drop_near_copies(spark, docs, "")
    got = sorted(((r.doc_id, r.text) for r in kept.collect()), key=lambda r: r[1])
    assert kept.columns == docs.columns
    assert got == [(None, long[0]), (1, long[1]), (2, long[2]), (3, long[3]), (None, long[4]), (4, long[5])]


def test_near_copies_by_five_word_shingles_against_brute_force(spark):
    import random

    from deltafix.llm import simhash

    rng = random.Random(5)
    rows = []
    for g in range(25):
        base = [f"w{rng.randrange(400)}" for _ in range(rng.choice((30, 120, 300)))]
        for _ in range(rng.randrange(1, 5)):
            text = [w if rng.random() > rng.choice((0.0, 0.01, 0.03)) else f"x{rng.randrange(9999)}" for w in base]
            rows.append(" ".join(text))
            base = text if g % 2 else base
    rows += ["", None, " \n", "one two", "One  two", "one two three"]
    docs = spark.createDataFrame(list(enumerate(rows)), "row long, text string").repartition(3)
    sets = [frozenset(simhash.shingle_hashes(t or "", 5)) for t in rows]
    least = list(range(len(rows)))
    for _ in rows:
        for i, a in enumerate(sets):
            for j, b in enumerate(sets[:i]):
                if a == b or a and b and len(a & b) >= 0.8 * len(a | b):
                    least[i] = least[j] = min(least[i], least[j])
    # a group in one tile, and in tiles of about two rows
    for tile in ((2048, 16 << 20), (2, 1 << 20)):
        got = {r.row: r.component for r in simhash.similar(docs, cell_rows=40, tile=tile).collect()}
        assert [got[i] for i in range(len(rows))] == least


def test_a_large_group_of_half_alike_texts_is_compared_by_tiles(spark):
    import random

    from deltafix.llm import simhash

    rng = random.Random(9)
    base = [f"w{k}" for k in range(150)]
    rows = [" ".join(w if rng.random() > rng.choice((0.0, 0.02, 0.05)) else f"x{rng.randrange(99)}" for w in base) for _ in range(300)]
    docs = spark.createDataFrame(list(enumerate(rows)), "row long, text string").repartition(3)
    sets = [frozenset(simhash.shingle_hashes(t, 5)) for t in rows]
    least = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if least[i] != least[j] and len(a & b) >= 0.8 * len(a | b):
                low, high = sorted((least[i], least[j]))
                least = [low if x == high else x for x in least]
    assert 20 < len(set(least)) < 300
    got = {r.row: r.component for r in simhash.similar(docs, tile=(40, 1 << 20)).collect()}
    # no text is joined to one that isn't its like, nor parted from more than the sketch may miss
    assert all(least[got[i]] == least[i] for i in range(len(rows)))
    assert sum(got[i] != least[i] for i in range(len(rows))) <= 3


def test_added_tokens_in_texts_are_cut_as_the_library_does():
    import json
    import random

    import numpy as np
    from deltafix import _tokenizer_assets
    from tokenizers import Tokenizer

    from deltafix.llm import wordcache

    rng = random.Random(1)
    for name in ("word_bpe_49k.json", "byte_bpe_50k.json"):
        file = _tokenizer_assets.path(name)
        with open(file, encoding="utf-8") as f:
            added = [t["content"] for t in json.load(f)["added_tokens"]]
        texts = ["", "plain text", *(f"hi {a} there{a}" for a in added), "a <| b", *(" ".join(rng.choice(["word", "<", "|", *added, "x\n", "  y"]) for _ in range(20)) for _ in range(50))]
        library = Tokenizer.from_file(file)
        for text, ids in zip(texts, wordcache.PieceEncoder(file).encode(texts), strict=True):
            assert np.frombuffer(ids, "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


def test_secrets_of_a_very_long_text_with_many_runs(spark):
    import random
    import re

    from deltafix.llm import secret_scan

    rng = random.Random(3)
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    key = lambda n: "".join(rng.choice(letters) for _ in range(n))
    text = " ".join(rng.choice(["é word", f"password = {key(12)}", key(24), "AKIA" + key(16).upper(), "%032x" % rng.getrandbits(128)]) for _ in range(12_000))
    docs = spark.createDataFrame([(1, text), (2, text[:500]), (3, None), (4, "")], "doc_id long, text string")
    weights = secret_scan.train(docs)
    got = {r.doc_id: r for r in secret_scan.scan(docs, weights).collect()}
    masked = {r.doc_id: r.text for r in secret_scan.masked(docs, weights).collect()}
    access = [m for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    assert got[1].n_access == len(access) > 2000 and got[1].n_assign > 2000
    out, at = "", 0
    for _, a, b in (x.split(":") for x in got[1].spans.split(",")):
        a, b = int(a), int(b)
        if a >= at:
            out += text[at:a] + "[SECRET]"
        at = max(at, b)
    assert masked[1] == out + text[at:] and masked[3] is None and masked[4] == ""


def test_vectors_without_ids_and_of_any_length_link(spark):
    from deltafix.llm import embedding_dedup

    rows = [(None, "a", [1.0, 2.0]), (5, "a", [1.0, 2.0]), (7, "a", [1e200, 2e200]), (8, "a", [1e-200, 2e-200]), (9, "a", [-1.0, 2.0]), (None, "c", [1.0, 0.0]), (None, "c", [1.0, 0.0]), (12, "a", [0.0, 0.0])]
    got = embedding_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, label string, embedding array<double>")).collect()
    want = [(None, 3, 5, False), (5, 3, 5, True), (7, 3, 5, False), (8, 3, 5, False), (9, 0, 9, True), (None, 1, None, True), (None, 1, None, True), (12, 0, 12, True)]
    assert sorted(map(str, (tuple(r) for r in got))) == sorted(map(str, want))


def test_losses_of_a_slice_take_little_memory():
    import tracemalloc

    import numpy as np

    rng, n = np.random.default_rng(1), 400_000
    words = np.sort(rng.integers(1, 2**63, 20_000, dtype=np.uint64))
    tokens = (20_000 * rng.random(n) ** 3).astype("<i4")
    flags, lengths, ids = np.ones(n // 100, bool).tobytes(), np.full(n // 100, 100, "<i4"), np.arange(n // 100)
    row = {"slice": 0, "words": words.tobytes(), "tokens": lm_score.packed(tokens), "lengths": lengths.tobytes(), "ids": ids.tobytes(), "named": flags, "wanted": flags}
    s = lm_score.Slice(row)
    keys, place = s.pairs()
    codes = s.before.astype(np.int64) * (len(words) + 1) + s.tokens
    assert (keys[place] == lm_score.mixed(s.contexts[s.before], s.contexts[s.tokens])).all() and len(keys) == len(np.unique(codes))
    got = {lm_score.PAIRS: np.stack(s.counted(place, len(keys))), lm_score.WORDS: np.stack(s.counted(s.tokens, len(s.contexts)) + s.counted(s.before, len(s.contexts)))}
    of_all, of_before, of_pair = got[lm_score.WORDS][0], got[lm_score.WORDS][2], got[lm_score.PAIRS][0]
    loss = np.log2(of_before + 50.0)[s.before] - np.log2(of_pair[place] + 50.0 * ((of_all + 1) / (n + 20_001))[s.tokens])
    want = loss.reshape(-1, 100).mean(axis=1)
    del s, keys, place, codes, loss
    use = lm_score._losses(lm_score.Models(None, 1, (n, n), 20_000, 50.0, True))
    tracemalloc.start()
    out = list(use(lm_score.Slice(row), got))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert np.allclose(out[0].column("ce_background").to_numpy(), want, rtol=1e-12)
    assert most < 60 * n


def test_near_copies_write_no_texts_and_no_sets_of_small_groups(spark, tmp_path, monkeypatch):
    import corpus_pipeline
    from deltafix.llm import common

    base = [f"w{k}" for k in range(60)]
    rows = [(3, " ".join(base)), (1, " ".join([*base[:-1], "x"])), (2, "other words stand here in a row"), (None, " ".join(base))]
    spark.createDataFrame(rows, "doc_id long, text string").repartition(3).write.parquet(f"{tmp_path}/docs")
    docs = spark.read.parquet(f"{tmp_path}/docs")
    names, written = [], common.written
    monkeypatch.setattr(common, "written", lambda df, name: names.append(name) or written(df, name))
    kept = corpus_pipeline.drop_near_copies(spark, docs, "")
    assert kept.columns == docs.columns and sorted(r.doc_id for r in kept.collect()) == [1, 2]
    assert not {"rows", "near-sets", "near-pairs", "near-members"} & set(names)
    # a file that is read twice has no unique places, so its rows are written with their keys
    twice = common.row_keys(spark.read.parquet(f"{tmp_path}/docs", f"{tmp_path}/docs"), "_row_key")
    assert "rows" in names and twice.count() == 8 and twice.select("_row_key").distinct().count() == 8


def test_kept_rows_are_told_by_bits_and_texts_go_through_no_shuffle(spark):
    from deltafix.llm import common

    rows = spark.range(0, 300, 1, 3).selectExpr("id AS doc_id", "concat('text ', id % 100, ' of a few words more') AS text")
    name = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(name)
    spark.conf.set(name, "-1")
    try:
        kept = corpus_pipeline.drop_near_copies(spark, rows, "")
        assert "SortMergeJoin" not in kept._jdf.queryExecution().executedPlan().toString()
        assert sorted(r.doc_id for r in kept.collect()) == list(range(100))
    finally:
        spark.conf.set(name, before)
    keys = [0, 1, 63, 64, 65, 1 << 40, (1 << 40) + 63, (3 << 33) + 7]
    some = spark.createDataFrame([(k, str(k)) for k in [*keys, 2, 62, 127, (1 << 40) + 1]], "k long, t string")
    chosen = spark.createDataFrame([(k,) for k in keys], "k long")
    for most in (1 << 21, 0):
        got = common.among(some, chosen, "k", most)
        assert got.columns == ["k", "t"] and sorted(map(tuple, got.collect())) == sorted((k, str(k)) for k in keys)


def test_links_of_a_group_are_about_one_for_each_member(spark):
    from deltafix.graph.components import components
    from deltafix.llm import simhash

    # cells that hold much the same rows, each with its own least row
    cells = [(0, range(1, 200)), (1, range(2, 200)), (5, range(6, 200)), (300, range(301, 310))]
    near = spark.createDataFrame([(h, x, None) for h, some in cells for x in some] + [(7, 8, 9)], "u long, v long, alike int")
    got = simhash._grouped(near)
    assert got.count() <= 199 + 9 + 3
    assert {r.node: r.component for r in components(got).collect()} == dict.fromkeys(range(200), 0) | dict.fromkeys(range(300, 310), 300)
    pairs = spark.createDataFrame([(1, 2, 9), (1, 3, 12), (2, 3, 8), (4, 5, 8), (1, 5, None)], "u long, v long, alike int")
    assert sorted(map(tuple, simhash._likeliest(pairs).collect())) == [(1, 2), (1, 3), (2, 3), (4, 5)]
