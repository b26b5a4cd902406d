"""Kernels against brute force, without Spark."""

import itertools
import math
import random
import re
import zlib

import numpy as np
import pytest

from deltafix.llm import decontaminate, embedding_dedup, langid, lm_score, packing, simhash, token_codes, toxicity, warc, wordcache


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_piece_encoder_equals_whole_texts(name):
    rng = random.Random(1)
    enc = wordcache.PieceEncoder(wordcache.tokenizer_file(name), limit=500)
    parts = list("ab' \n\t\r\x0b\x1c\x85\xa0 ́İÉΣς12,.!<|>\x00\x01") + ["<|endoftext|>", "'s", "  ", "\n \n", "the", " the", "你"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(30))) for _ in range(3000)] + ["", " ", "\n", "word. word, word.\nWord"]
    assert enc.encode(texts) == enc._direct(texts)


def test_codes_round_trip_and_random_access():
    rng = np.random.default_rng(3)
    for n in (0, 1, 511, 512, 513, 5000):
        ids = rng.integers(0, 2**20, n).astype("<u4")
        ids[::3] %= 200
        code = token_codes.Codes(token_codes.encode(ids))
        assert (code.all() == ids).all() and len(code) == n
        for i in rng.integers(0, n, 50) if n else []:
            assert code[int(i)] == ids[i]
    with pytest.raises(ValueError):
        token_codes.encode(np.array([1 << 33]))
    with pytest.raises(IndexError):
        code[n]


def _best(ends, prices, capacity, cut_cost, sequence_cost):
    """Least cost over all places, by trying every window."""
    price = dict(zip(ends, prices))
    places = packing.places_to_cut(np.array(ends), capacity, cut_cost).tolist()
    best = {0: 0}
    for j in places:
        options = [best[i] + packing.padding(j - i, capacity) for i in best if 0 < j - i <= capacity]
        best[j] = min(options) + sequence_cost + price.get(j, cut_cost)
    return best[ends[-1]]


def test_packing_is_optimal():
    rng = random.Random(5)
    for _ in range(150):
        capacity = 16
        ends = sorted(rng.sample(range(1, 120), rng.randint(1, 25)))
        prices = [rng.choice([0, 1]) for _ in ends]
        prices[-1] = 0
        got = packing.cuts(np.array(ends), np.array(prices), capacity, 3, 1, least_power=1)
        price = dict(zip(ends, prices))
        sizes = [b - a for a, b in zip([0, *got], got)]
        assert sum(sizes) == ends[-1] and max(sizes) <= capacity
        cost = sum(packing.padding(n, capacity) + 1 + price.get(j, 3) for n, j in zip(sizes, got))
        assert cost == _best(ends, prices, capacity, 3, 1)


def _slow_print(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)
    words = re.findall(r"[^\x20\x09-\x0D]+", low)
    if not words:
        return 0
    from xxhash import xxh64_intdigest

    shingles = [" ".join(words[i : i + 4]) for i in range(len(words) - 3)] or [" ".join(words)]
    hs = [xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hs) * 2 > len(hs))


def test_fingerprints():
    for t in ["", " \n", "one", "A b C d", "a b c d e", "École   x\x1cy z a b", "a a a a a a a"]:
        assert simhash.fingerprint(simhash.shingle_hashes(t)) == _slow_print(t)


def test_covering_codes_miss_no_pair():
    rng = random.Random(7)
    base = [rng.getrandbits(64) for _ in range(40)]
    prints = list(dict.fromkeys([x ^ sum(1 << b for b in rng.sample(range(64), k)) for x in base for k in (0, 1, 3, 4, 5)]))
    fp = np.array(prints, np.uint64)
    near = set()
    for cover, shift in zip(simhash.covers(), (0, 23, 46)):
        values = ((fp >> np.uint64(shift)) & np.uint64((1 << cover.length) - 1)).astype(np.int64)
        row, anchor, home = cover.anchors(values)
        assert (np.bincount(row[home], minlength=len(fp)) == 1).all()
        cells = {}
        for r, a, h in zip(row.tolist(), anchor.tolist(), home.tolist()):
            cells.setdefault(a, []).append((r, h))
        for cell in cells.values():
            near |= {(min(i, j), max(i, j)) for i, h in cell if h for j, _ in cell if i != j}
    for i, j in itertools.combinations(range(len(prints)), 2):
        if (prints[i] ^ prints[j]).bit_count() <= 4:
            assert (i, j) in near


def test_maximal_segments():
    """The best segment of all is among them, none overlap, and each is maximal."""
    rng = random.Random(2)
    for _ in range(300):
        s = [rng.choice([-3, -2, -1, 1, 2, 4]) for _ in range(rng.randrange(1, 14))]
        got = toxicity.maximal_segments(s)
        sums = {(a, b): sum(s[a:b]) for a in range(len(s)) for b in range(a + 1, len(s) + 1)}
        assert all(math.isclose(x, sums[a, b]) for a, b, x in got)
        assert all(p[1] <= q[0] for p, q in zip(got, got[1:]))
        best = max(sums.values())
        if best > 0:
            assert max(x for _, _, x in got) == best
        assert {i for i, x in enumerate(s) if x > 0} <= {i for a, b, _ in got for i in range(a, b)}


def test_filters_know_their_grams_and_correct_by_chance():
    grams = np.arange(1, 4001, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    masks = np.where(np.arange(4000) % 2, 1, 2).astype(np.uint64)
    f = langid.Filters.build(grams, masks, ["a", "b"], bits=14)
    assert (f.masks(grams) & masks.astype(np.uint8) == masks).all()
    names, score = f.predict(["", "12 !", None or ""])
    assert names == ["und"] * 3 and (score == 0).all()
    assert (f.chance > 0).all() and (f.chance < 0.5).all()


def test_gram_hashes_stay_in_their_text():
    both, owner, has = langid.gram_hashes(["ab c", "", "Über 9"])
    for i, t in enumerate(["ab c", "", "Über 9"]):
        alone, _, _ = langid.gram_hashes([t])
        assert sorted(both[owner == i].tolist()) == sorted(alone.tolist())
    assert has.tolist() == [True, False, True]


def test_windows_against_brute_force():
    rng = random.Random(4)
    vocabulary = [f"w{i}" for i in range(60)]
    items = [(i, " ".join(rng.choice(vocabulary) for _ in range(rng.randint(8, 20)))) for i in range(12)] + [(90, "only three words"), (91, ""), (92, None)]
    texts = []
    for _ in range(40):
        words = [rng.choice(vocabulary) for _ in range(rng.randint(0, 50))]
        if rng.random() < 0.7:
            item = (rng.choice(items)[1] or "").split()
            if len(item) > 10 and rng.random() < 0.5:
                item[0] = "changed"
            at = rng.randint(0, len(words))
            words[at:at] = item
        texts.append(" ".join(words).upper())
    index = decontaminate.index_items(items)
    got = {(d, i): round(s, 9) for d, i, _, _, s, _ in decontaminate.matches(texts, index)}
    want = {}
    for d, t in enumerate(texts):
        words = t.lower().split()
        for ix in index:
            h = decontaminate.shingles(decontaminate.word_hashes([t])[0], ix.k)
            for i, item in enumerate(ix.ids):
                n = min(int(ix.lengths[i]), len(words))
                best = max((ix.similarity(h[a : a + n - ix.k + 1], i) for a in range(len(words) - n + 1) if n >= ix.k), default=0)
                if best >= 0.8:
                    want[d, item] = round(best, 9)
    assert got == want and len(want) > 5


def test_index_gives_all_within_the_radius():
    rng = random.Random(8)
    items = decontaminate.index_items([(i, " ".join(str(rng.random()) for _ in range(9))) for i in range(50)])[0]
    for p in items.prints.tolist():
        for k in (0, 5, 23):
            fp = p ^ sum(1 << b for b in rng.sample(range(64), k))
            want = [i for i, x in enumerate(items.prints.tolist()) if (x ^ fp).bit_count() <= 23]
            assert items.within(fp).tolist() == want


def test_tile_links_equal_brute_force():
    rng = np.random.default_rng(1)
    a = rng.normal(size=(60, 16))
    a[30:] = a[:30] + rng.normal(size=(30, 16)) * 0.09
    cos = (a @ a.T) / np.outer(np.linalg.norm(a, axis=1), np.linalg.norm(a, axis=1))
    hit = cos >= 0.98
    np.fill_diagonal(hit, False)
    assert 0 < hit.sum()
    copies = rng.integers(1, 4, 60)
    one = {"rep": np.arange(60), "copies": copies, "vectors": a}
    got = {r: n for r, n, _ in embedding_dedup.tile_links(one, None, 0.98)}
    assert got == {i: int(copies[hit[i]].sum()) for i in range(60) if hit[i].any()}
    left, right = ({"rep": np.arange(60)[s], "copies": copies[s], "vectors": a[s]} for s in (slice(0, 30), slice(30, 60)))
    for r, n, least in embedding_dedup.tile_links(left, right, 0.98):
        other = slice(30, 60) if r < 30 else slice(0, 30)
        assert n == int((copies[other] * hit[r, other]).sum()) and least <= r


def test_quantisation_bounds_hold():
    rng = np.random.default_rng(2)
    u = embedding_dedup.unit_rows(rng.normal(size=(80, 32)))
    q, s, e, n = embedding_dedup.quantised(u)
    about = (q.astype(float) @ q.T.astype(float)) * np.outer(s, s)
    assert (np.abs(u @ u.T - about) <= e[:, None] + n[:, None] * e[None, :] + 1e-12).all()


def test_words_and_lookup():
    texts = ["a b a b c", "a c c", "b a"]
    h, at, c = lm_score.word_hashes(texts)
    assert c.tolist() == [5, 3, 2] and len(h) == 3 and len(at) == 10
    words = np.unique(h)[:2]
    ids = lm_score.word_ids(words, h)[at]
    assert set(ids.tolist()) <= {0, 1, 2}
    codes = np.sort(np.random.default_rng(4).choice(1 << 30, 5000, replace=False))
    table = lm_score.Lookup(codes)
    assert (table.find(codes) == np.arange(5000)).all()
    asked = np.arange(20000) * 53687
    assert (table.find(asked) >= 0).tolist() == np.isin(asked, codes).tolist()
    assert lm_score.Lookup(codes[:0]).find(asked[:3]).tolist() == [-1] * 3
    assert lm_score.starts_of(np.array([2, 0, 3])).tolist() == [0, 2]


def test_warc_round_trip():
    rows = [{"record_id": "<urn:1>", "kind": "response", "url": "http://a/", "ts": "2024-01-01T00:00:00Z", "status": 200, "headers": {"etag": '"x"'}, "payload": b"abc\r\n\r\nWARC/1.0"}, {"record_id": "<urn:2>", "kind": "revisit", "url": "http://a/", "ts": "2024-01-02T00:00:00Z", "status": 304, "headers": {}, "payload": b""}]
    assert list(warc.parse(warc.serialise(rows))) == rows
    assert zlib.crc32(b"") == 0


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_pieces_met_once_are_not_held(name):
    every, some = (wordcache.PieceEncoder(wordcache.tokenizer_file(name), repeats=r) for r in (False, True))
    texts = [f"the word{i} and  x{i}y" for i in range(500)] + ["the word3 and", "a \n b"]
    for part in (texts[:200], texts[200:], texts):
        assert every.encode(part) == some.encode(part) == some._direct(part)
    once = [f"q{i}z" for i in range(1000)]
    held = len(some.cache)
    assert some.encode([" ".join(once)]) == some._direct([" ".join(once)])
    assert len(some.cache) < held + 20
    some.encode([" ".join(once)])
    assert len(some.cache) >= held + 1000
