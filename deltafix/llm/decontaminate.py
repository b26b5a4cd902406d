"""Benchmark items found in documents by SimHash of item-sized windows.

Each document is read in windows as long as an item. A window has the SimHash of
its weighted five-word shingles. Items are indexed by the eight bytes of their
fingerprints: for each byte and each of its 256 values, the items whose byte is
within 2 bits. Fingerprints that differ in at most 23 bits differ in at most 2
bits of some byte, so the index gives every item within 23 bits of a window. A
pair that it gives counts if the weighted Jaccard similarity of the shingles,
counted with repeats, is at least `threshold`.

Only windows that share a shingle with an item of their length are made: no
other can be similar. A shingle weighs log(1 + items / items that have it),
one that no item has as much as one that a single item has.

Items are held by every worker, in blocks of at most `block_bytes` of text; more
blocks mean more passes over the documents.

Defined results: words are runs of letters, digits and _ in lower case. An item
of fewer than five words is one shingle of all its words; an item without words
matches nothing, nor does a null or empty text. A document shorter than an item
is one window. Repeated items and rows are reported each; of a document and item
the most similar window is reported, the first of equals. Other columns pass
through `clean`, which keeps the documents without a match, and are ignored
elsewhere.
"""

from __future__ import annotations

import math
import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

_WORD = re.compile(r"\w+")
_FACTOR = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1
_memo: dict[str, bytes] = {}


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, number of words of each text)."""
    from xxhash import xxh64_digest

    common.own_memory("decontaminate", _memo.clear)
    out, counts = [], []
    get = _memo.get
    for t in texts:
        raw = t.lower().split()
        got = list(map(get, raw))
        if None in got:
            for i, x in enumerate(got):
                if x is None:
                    got[i] = _memo[raw[i]] = b"".join(xxh64_digest(w.encode("utf-8", "surrogatepass"))[::-1] for w in _WORD.findall(raw[i]))
        whole = b"".join(got)
        out.append(whole)
        counts.append(len(whole) // 8)
    if len(_memo) > 400_000:
        _memo.clear()
    return np.frombuffer(b"".join(out), "<u8"), np.array(counts, np.int64)


def shingles(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k words; those across two texts are for the caller to drop."""
    if len(words) < k:
        return np.zeros(0, np.uint64)
    n = len(words) - k + 1
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = (h + words[i : i + n]) * np.uint64(_FACTOR)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ h >> np.uint64(29)


def bit_signs(hashes: np.ndarray) -> np.ndarray:
    return np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float64) * 2 - 1


def packed(signs: np.ndarray) -> np.ndarray:
    return np.packbits(signs > 1e-9, axis=1, bitorder="little").view("<u8").reshape(-1)


@dataclass
class Items:
    """The index of one block of items that have shingles of k words."""

    k: int
    ids: list
    lengths: np.ndarray  # in words
    counts: list[dict[int, int]]  # shingles of each item, with repeats
    weight: dict[int, float]
    alone: float
    radius: int
    prints: np.ndarray = field(init=False)

    def __post_init__(self):
        self.totals = np.array([sum(self.weight[s] * c for s, c in x.items()) for x in self.counts])
        owners = defaultdict(list)
        for i, x in enumerate(self.counts):
            for s in x:
                owners[s].append(i)
        self.known = np.array(sorted(owners), np.uint64)
        self.owners = [owners[int(s)] for s in self.known]
        self.known_weight = np.array([self.weight[int(s)] for s in self.known])
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[(self.known & np.uint64((1 << 20) - 1)).astype(np.int64)] = True
        prints = []
        for x in self.counts:
            keys = np.array(list(x), np.uint64)
            mass = np.array([self.weight[s] * c for s, c in x.items()])
            prints.append((bit_signs(keys) * mass[:, None]).sum(axis=0))
        self.prints = packed(np.array(prints)) if prints else np.zeros(0, np.uint64)
        # multi-index: for each byte and value, the items near it there, as bitmaps
        each = self.radius // 8
        values = np.arange(256)
        near = np.bitwise_count((values[:, None] ^ values[None, :]).astype(np.uint8)) <= each
        self.index = [np.packbits(near[:, self.prints.view(np.uint8).reshape(-1, 8)[:, b]], axis=1) for b in range(8)] if prints else []

    def within(self, fp: int) -> np.ndarray:
        """Items whose fingerprint is within the radius of `fp`: all of them."""
        row = np.zeros_like(self.index[0][0])
        for b, table in enumerate(self.index):
            row = row | table[fp >> 8 * b & 255]
        some = np.flatnonzero(np.unpackbits(row, count=len(self.ids)))
        return some[np.bitwise_count(self.prints[some] ^ np.uint64(fp)) <= self.radius]

    def hits(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position, index of the known shingle) of each shingle that an item has."""
        at = np.flatnonzero(self.sieve[(h & np.uint64((1 << 20) - 1)).astype(np.int64)])
        if not len(at) or not len(self.known):
            return at[:0], at[:0]
        which = np.minimum(np.searchsorted(self.known, h[at]), len(self.known) - 1)
        ok = self.known[which] == h[at]
        return at[ok], which[ok]

    def similarity(self, window: np.ndarray, i: int) -> float:
        """Weighted Jaccard similarity, with repeats."""
        mine, other = Counter(window.tolist()), self.counts[i]
        total = sum(self.weight.get(s, self.alone) * c for s, c in mine.items())
        shared = sum(self.weight[s] * min(c, other[s]) for s, c in mine.items() if s in other)
        return shared / (total + self.totals[i] - shared)


def index_items(rows: list[tuple], shingle: int = 5, radius: int = 23) -> list[Items]:
    """rows: (item_id, text). One index for each shingle length that occurs."""
    by_k: dict[int, list] = defaultdict(list)
    for item, text in rows:
        words, _ = word_hashes([text or ""])
        if len(words):
            by_k[min(shingle, len(words))].append((item, words))
    out = []
    for k, some in sorted(by_k.items()):
        counts = [dict(Counter(shingles(w, k).tolist())) for _, w in some]
        has = Counter(s for x in counts for s in x)
        m = len(some)
        out.append(Items(k, [i for i, _ in some], np.array([len(w) for _, w in some]), counts, {s: math.log(1 + m / n) for s, n in has.items()}, math.log(1 + m), radius))
    return out


def matches(texts: list[str], indexes: list[Items], threshold: float = 0.8) -> list[tuple]:
    """(index of the text, item_id, first word, words, similarity, differing bits)."""
    words, counts = word_hashes(texts)
    ends = np.cumsum(counts)
    starts = ends - counts
    out = []
    for items in indexes:
        k = items.k
        h = shingles(words, k)
        at, which = items.hits(h)
        doc = np.searchsorted(ends, at, side="right")
        inside = at + k <= ends[doc]
        at, which, doc = at[inside], which[inside], doc[inside]
        if not len(at):
            continue
        for d in np.unique(doc):
            mine = doc == d
            spots = defaultdict(list)
            for p, s in zip(at[mine].tolist(), which[mine].tolist(), strict=True):
                for i in items.owners[s]:
                    spots[int(items.lengths[i])].append(p)
            found: dict = {}
            for length, places in spots.items():
                _windows(items, h, int(starts[d]), int(ends[d]), length, sorted(set(places)), threshold, found)
            out += [(int(d), items.ids[i], a - int(starts[d]), n, sim, bits) for i, (sim, a, n, bits) in sorted(found.items())]
    return out


def _windows(items: Items, h: np.ndarray, start: int, end: int, length: int, places: list[int], threshold: float, found: dict) -> None:
    """Try each window of `length` words in [start, end) that holds one of the places."""
    k = items.k
    size = min(length, end - start)
    per = size - k + 1
    at = 0
    while at < len(places):
        lo = max(start, places[at] - per + 1)
        to = at
        while to + 1 < len(places) and places[to + 1] - per + 1 <= places[to] + 1:
            to += 1
        hi = min(places[to], end - size)
        at = to + 1
        if hi < lo:
            continue
        region = h[lo : hi + per]
        here, which = items.hits(region)
        mass = np.full(len(region), items.alone)
        mass[here] = items.known_weight[which]
        sums = np.concatenate([np.zeros((1, 64)), np.cumsum(bit_signs(region) * mass[:, None], axis=0)])
        prints = packed(sums[per:] - sums[:-per])
        total = np.concatenate([[0.0], np.cumsum(mass)])
        total = total[per:] - total[:-per]
        shared: dict[int, np.ndarray] = {}
        for w, fp in enumerate(prints.tolist()):
            for i in items.within(fp).tolist():
                if items.lengths[i] != length:
                    continue
                if i not in shared:
                    line = np.where(np.isin(region, np.array(list(items.counts[i]), np.uint64)), mass, 0.0)
                    line = np.concatenate([[0.0], np.cumsum(line)])
                    shared[i] = line[per:] - line[:-per]
                # counting every repeat as shared, it can only look more similar
                most = min(shared[i][w], items.totals[i])
                if most < (threshold - 1e-9) * (total[w] + items.totals[i] - most):
                    continue
                sim = items.similarity(region[w : w + per], i)
                if sim >= threshold and (i not in found or sim > found[i][0]):
                    found[i] = (sim, lo + w, size, int(fp ^ int(items.prints[i])).bit_count())


def _blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[list[tuple]]:
    """The items, in blocks of about `block_bytes` of text."""
    rows = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    n = max(1, -(-size // block_bytes))
    for b in range(n):
        part = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == b) if n > 1 else rows
        yield [(r.item_id, r.text) for r in part.collect()]


def find(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.8, radius: int = 23, block_bytes: int = 16 << 20) -> DataFrame:
    """(doc_id, item_id, first_word, n_words, similarity, distance)."""
    spark = docs.sparkSession
    common.ship(spark)
    out = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("first_word", pa.int64()), ("n_words", pa.int64()), ("similarity", pa.float64()), ("distance", pa.int32())])
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    whole = None
    for block in _blocks(benchmark, block_bytes):
        held = spark.sparkContext.broadcast(index_items(block, radius=radius))

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in common.slices(batch, "text"):
                    ids = part.column("doc_id").to_pylist()
                    found = matches(common.texts_of(part, "text"), held.value, threshold)
                    if found:
                        cols = list(zip(*((ids[d], *rest) for d, *rest in found), strict=True))
                        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(cols, out, strict=True)], schema=out)

        now = rows.mapInArrow(run, "doc_id long, item_id long, first_word long, n_words long, similarity double, distance int")
        whole = now if whole is None else whole.union(now)
    return whole


def clean(docs: DataFrame, benchmark: DataFrame, threshold: float = 0.8, radius: int = 23, block_bytes: int = 16 << 20) -> DataFrame:
    """The documents in which no item is found, with all their columns."""
    spark = docs.sparkSession
    common.ship(spark)
    for block in _blocks(benchmark, block_bytes):
        held = spark.sparkContext.broadcast(index_items(block, radius=radius))

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in common.slices(batch, "text"):
                    keep = np.ones(part.num_rows, bool)
                    keep[[m[0] for m in matches(common.texts_of(part, "text"), held.value, threshold)]] = False
                    yield part.filter(pa.array(keep))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
