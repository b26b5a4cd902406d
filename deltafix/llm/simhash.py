"""SimHash fingerprints of whole texts, linked through anchors of covering codes.

The 64 bits are three blocks of 23, 23 and 18. Fingerprints that differ in at
most 4 bits differ in at most one bit of some block. For each block there is a
code whose words ("anchors") cover every value: the perfect Golay code (within 3
bits of any 23) and a Hamming code on 15 bits with 3 free bits (within 1). A
value's home is its nearest anchor, at most R away; whoever differs from it in
one bit is at most R + 1 away from that anchor. So each fingerprint goes to
every anchor within R + 1 in each block, and per anchor those at home are
compared with all that came. No pair is missed and each comparison is of all 64
bits. The anchors of a value follow from its syndrome: every error pattern of
weight R + 1 or less with that syndrome leads to one.

Equal fingerprints are one class before any of this. A cell gives a spanning
forest of its links, no more rows than came to it; cells with more than
`cell_rows` rows are dealt over several tasks (those at home are split, the
others copied), whatever their number.

Defined results: null or empty texts and texts without words have fingerprint
zero and link like any other; a null doc_id keeps its row, gets its class's
component and is never a component's name; repeated rows stay; columns other
than doc_id and text are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from deltafix.graph.components import components

from . import common

#: Generator polynomial of the binary Golay code of length 23 (fixed value).
GOLAY = 0b101011100011


def shingle_hashes(text: str, words: int = 4, seed: int = 42) -> list[int]:
    """Unsigned XXH64 of each shingle, repeats included."""
    from xxhash import xxh64_intdigest

    # of bytes, lower() changes A-Z alone and split() cuts at the six characters that no word holds
    parts = text.encode("utf-8").lower().split()
    if not parts:
        return []
    if len(parts) <= words:
        return [xxh64_intdigest(b" ".join(parts), seed)]
    line = b" ".join(parts)
    ends, at = [], -1
    for n in map(len, parts):
        at += n + 1
        ends.append(at)
    starts = [0] + [e + 1 for e in ends]
    return [xxh64_intdigest(line[a:b], seed) for a, b in zip(starts, ends[words - 1 :], strict=False)]


def fingerprint(hashes: list[int] | np.ndarray) -> int:
    """A bit is 1 if it is set in over half of the hashes."""
    if not len(hashes):
        return 0
    bits = np.unpackbits(np.array(hashes, "<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    # sums of 255 rows fit a byte
    some = np.add.reduceat(bits, np.arange(0, len(bits), 255), axis=0, dtype=np.uint8)
    return int.from_bytes(np.packbits(some.sum(axis=0, dtype=np.int64) * 2 > len(hashes), bitorder="little").tobytes(), "little")


class Cover:
    """A linear covering code on `length` bits, given by the syndrome of each bit."""

    def __init__(self, checks: list[int], free: int, radius: int):
        self.length, self.radius = len(checks) + free, radius
        columns = np.array(checks + [0] * free, np.int64)
        size = 1 << max(checks).bit_length()
        half = self.length // 2
        self.low, self.high, self.half = self._table(columns[:half]), self._table(columns[half:]), half
        lists: list[list[int]] = [[] for _ in range(size)]
        for weight in range(radius + 2):
            for places in itertools.combinations(range(self.length), weight):
                s = 0
                for p in places:
                    s ^= int(columns[p])
                lists[s].append(sum(1 << p for p in places))
        self.counts = np.array([len(x) for x in lists])
        self.patterns = np.zeros((size, self.counts.max()), np.int64)
        self.home = np.zeros((size, self.counts.max()), bool)
        for s, x in enumerate(lists):
            self.patterns[s, : len(x)] = x
            # the nearest anchor: patterns come by weight, a free bit is never flipped for it
            self.home[s, 0] = True
        if any(bin(x[0]).count("1") > radius for x in lists):
            raise ValueError("the code doesn't cover")

    @staticmethod
    def _table(columns: np.ndarray) -> np.ndarray:
        out = np.zeros(1, np.int64)
        for c in columns:
            out = np.concatenate([out, out ^ c])
        return out

    def anchors(self, values: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(index into values, anchor, whether it is that value's home)."""
        s = self.low[values & ((1 << self.half) - 1)] ^ self.high[values >> self.half]
        n = self.counts[s]
        row = np.repeat(np.arange(len(values)), n)
        k = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
        return row, values[row] ^ self.patterns[s[row], k], self.home[s[row], k]


def _golay_checks() -> list[int]:
    out = []
    for bit in range(23):
        x = 1 << bit
        for k in range(bit, 10, -1):
            if x >> k & 1:
                x ^= GOLAY << (k - 11)
        out.append(x)
    return out


_covers: list[Cover] = []


def covers() -> list[Cover]:
    if not _covers:
        golay = Cover(_golay_checks(), 0, 3)
        _covers.extend([golay, golay, Cover(list(range(1, 16)), 3, 1)])
    return _covers


_SHIFTS = (0, 23, 46)


def fingerprints(docs: DataFrame, words: int = 4) -> DataFrame:
    """(doc_id, fp long): the fingerprint as a signed integer."""
    common.ship(docs.sparkSession)
    out = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common.own_memory("simhash", lambda: None)
        for batch in batches:
            for part in common.slices(batch, "text"):
                fps = np.array([fingerprint(shingle_hashes(t, words)) for t in common.texts_of(part, "text")], np.uint64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(fps.view(np.int64))], schema=out)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, fp long")


def replicated(classes: DataFrame) -> DataFrame:
    """Each (fp, rep) at every anchor it can meet a neighbour at: (cell, fp, rep, home)."""
    out = pa.schema([("cell", pa.int64()), ("fp", pa.int64()), ("rep", pa.int64()), ("home", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 20_000):
                part = batch.slice(at, 20_000)
                fp = part.column("fp").to_numpy(zero_copy_only=False)
                rep = part.column("rep").to_numpy(zero_copy_only=False)
                for block, (cover, shift) in enumerate(zip(covers(), _SHIFTS, strict=True)):
                    values = ((fp.view(np.uint64) >> np.uint64(shift)) & np.uint64((1 << cover.length) - 1)).astype(np.int64)
                    row, anchor, home = cover.anchors(values)
                    yield pa.RecordBatch.from_arrays([pa.array(anchor | block << 32), pa.array(fp[row]), pa.array(rep[row]), pa.array(home)], schema=out)

    return classes.select("fp", "rep").mapInArrow(run, "cell long, fp long, rep long, home boolean")


def forest(fp: np.ndarray, rep: np.ndarray, home: np.ndarray, radius: int) -> Iterator[tuple[int, int]]:
    """A spanning forest of the links between those at home and all in a cell."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    h = np.flatnonzero(home)
    fp = fp.view(np.uint64)
    for at in range(0, len(h), max(1, 4_000_000 // max(1, len(fp)))):
        rows = h[at : at + max(1, 4_000_000 // max(1, len(fp)))]
        i, j = np.nonzero(np.bitwise_count(fp[rows][:, None] ^ fp[None, :]) <= radius)
        i = rows[i]
        keep = rep[i] != rep[j]
        for a, b in zip(rep[i[keep]].tolist(), rep[j[keep]].tolist(), strict=True):
            x, y = root(a), root(b)
            if x != y:
                parent[max(x, y)] = min(x, y)
                yield a, b


def _dealt(copies: DataFrame, cell_rows: int) -> DataFrame:
    """Rows by cell and share, sorted: those at home are split over the shares of a
    cell that is too large for one task, the others copied to each."""
    rest = [c for c in copies.columns if c not in ("cell", "home")]
    full = copies.groupBy("cell").count().where(F.col("count") > cell_rows).select("cell", F.ceil(F.col("count") / cell_rows).cast("int").alias("shares"))
    full = common.written(full, "cells")
    if full.limit(1).count():
        dealt = copies.join(full, "cell", "left").withColumn("shares", F.coalesce("shares", F.lit(1)))
        own = F.pmod(F.xxhash64("rep"), F.col("shares").cast("long")).cast("int")
        every = F.sequence(F.lit(0), F.col("shares") - 1)
        copies = dealt.select("cell", *rest, "home", own.alias("own"), F.explode(every).alias("share")).select("cell", "share", *rest, (F.col("home") & (F.col("own") == F.col("share"))).alias("home"))
    else:
        copies = copies.select("cell", F.lit(0).alias("share"), *rest, "home")
    return copies.repartition("cell", "share").sortWithinPartitions("cell", "share")


def _cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Each share of a cell with more than one row, whole."""
    rest = None
    for batch in batches:
        now = pa.Table.from_batches([batch] if rest is None else [*rest.to_batches(), batch])
        cell, share = now.column("cell").to_numpy(), now.column("share").to_numpy()
        new = (np.flatnonzero((np.diff(cell) != 0) | (np.diff(share) != 0)) + 1).tolist()
        for a, b in zip([0, *new], new, strict=False):
            if b - a > 1:
                yield now.slice(a, b - a)
        rest = now.slice(new[-1] if new else 0)
    if rest is not None and rest.num_rows > 1:
        yield rest


_LINK = pa.schema([("u", pa.int64()), ("v", pa.int64())])
_NEAR = pa.schema([*_LINK, ("alike", pa.int32())])


def _found(cells: Iterator[pa.Table], pairs, schema: pa.Schema = _LINK) -> Iterator[pa.RecordBatch]:
    """What `pairs` gives for each cell, many in a batch."""
    found: list[tuple] = []
    batch = lambda: pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*found, strict=True), schema, strict=True)], schema=schema)
    for cell in cells:
        found += pairs(cell)
        if len(found) > 50_000:
            yield batch()
            found = []
    if found:
        yield batch()


def links(classes: DataFrame, radius: int = 4, cell_rows: int = 1 << 16) -> DataFrame:
    """(u, v) edges between class names that connect all fingerprints linked."""
    if radius > 5:
        raise ValueError("three blocks leave at most one differing bit in one of them only up to 5 bits")

    def pairs(cell: pa.Table) -> Iterator[tuple[int, int]]:
        return forest(*(cell.column(c).to_numpy() for c in ("fp", "rep", "home")), radius)

    return _dealt(replicated(classes), cell_rows).mapInArrow(lambda batches: _found(_cells(batches), pairs), "u long, v long")


def near_duplicates(docs: DataFrame, words: int = 4, radius: int = 4) -> DataFrame:
    """(doc_id, fingerprint, component_id, copies): one row for each document."""
    fps = common.written(fingerprints(docs, words), "fingerprints")
    classes = common.written(fps.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies")), "classes")
    joined = components(links(classes.where("rep IS NOT NULL"), radius))
    named = classes.join(joined, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("component", "rep").alias("component_id"), "copies")
    return fps.join(named, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "copies")


#: Blocks of 23 bits of the word prints, two from each of three 64-bit prints.
_BLOCKS, _SKETCH = 6, 16
_FACTORS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9)


def _spread(h: np.ndarray, factor: int) -> np.ndarray:
    x = h * np.uint64(factor)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def marks(text: str, words: int) -> tuple[bytes, list[int], bytes, int]:
    """(digest of the set of shingles, block values of the SimHash of the set of
    words, a byte of each of some minima over the shingles, their number)."""
    from hashlib import blake2b

    from xxhash import xxh64_intdigest

    some = np.unique(np.array(shingle_hashes(text, words), "<u8"))
    digest = blake2b(some.tobytes(), digest_size=16).digest()
    if not len(some):
        return digest, [0] * _BLOCKS, bytes(_SKETCH), 0
    each = np.array([xxh64_intdigest(w, 42) for w in set(text.encode("utf-8").lower().split())], np.uint64)
    prints = [fingerprint(_spread(each, f)) for f in _FACTORS]
    blocks = [p >> shift & (1 << 23) - 1 for p in prints for shift in (0, 23)]
    odd = np.arange(1, 2 * _SKETCH, 2, dtype=np.uint64) * np.uint64(_FACTORS[0]) | np.uint64(1)
    least = np.concatenate([(some[a : a + 4096, None] * odd).min(axis=0)[None] for a in range(0, len(some), 256)]).min(axis=0)
    return digest, blocks, (_spread(least, _FACTORS[1]) >> np.uint64(56)).astype(np.uint8).tobytes(), len(some)


def _marked(docs: DataFrame, words: int) -> DataFrame:
    """(row, digest, blocks, sketch, shingles)."""
    common.ship(docs.sparkSession)
    out = pa.schema([("row", pa.int64()), ("digest", pa.binary()), ("blocks", pa.list_(pa.int32())), ("sketch", pa.binary()), ("shingles", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common.own_memory("simhash", lambda: None)
        for batch in batches:
            for part in common.slices(batch, "text"):
                got = [marks(t, words) for t in common.texts_of(part, "text")]
                yield pa.RecordBatch.from_arrays([part.column("row"), *(pa.array(c, f.type) for c, f in zip(zip(*got, strict=True), list(out)[1:], strict=True))], schema=out)

    return docs.select("row", "text").mapInArrow(run, "row long, digest binary, blocks array<int>, sketch binary, shingles long")


def _at_anchors(classes: DataFrame) -> DataFrame:
    """Each class at every anchor, of each block, that it can meet a neighbour at."""
    out = pa.schema([("cell", pa.int64()), ("value", pa.int32()), ("rep", pa.int64()), ("sketch", pa.binary()), ("home", pa.bool_())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cover = covers()[0]
        for batch in batches:
            for at in range(0, batch.num_rows, 10_000):
                part = batch.slice(at, 10_000)
                values = part.column("blocks").flatten().to_numpy().reshape(-1, _BLOCKS).astype(np.int64)
                for block in range(_BLOCKS):
                    row, anchor, home = cover.anchors(values[:, block])
                    yield pa.RecordBatch.from_arrays([pa.array(anchor | block << 32), pa.array(values[row, block].astype(np.int32)), *(part.column(c).take(pa.array(row)) for c in ("rep", "sketch")), pa.array(home)], schema=out)

    return classes.select("blocks", "rep", "sketch").mapInArrow(run, "cell long, value int, rep long, sketch binary, home boolean")


class _Roots(dict):
    """Classes under union; a name stands for itself until it is joined."""

    def root(self, x: int) -> int:
        while self.setdefault(x, x) != x:
            self[x] = x = self[self[x]]
        return x

    def join(self, a: int, b: int) -> bool:
        """Whether the two were apart."""
        x, y = self.root(a), self.root(b)
        self[max(x, y)] = min(x, y)
        return x != y


def _sketches(table: pa.Table) -> np.ndarray:
    return np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint8).reshape(-1, _SKETCH)


def _likely(cell: pa.Table, least: int) -> Iterator[tuple[int, int, int]]:
    """A spanning forest of the pairs in a cell that differ in at most one bit of its
    block and agree in `least` bytes of their sketches, with the number of these, the
    most alike first."""
    value, rep = cell.column("value").to_numpy(), cell.column("rep").to_numpy()
    home = np.flatnonzero(cell.column("home").to_numpy(zero_copy_only=False))
    sketch, known = _sketches(cell), _Roots()
    step = max(1, 1_000_000 // len(value))
    for at in range(0, len(home), step):
        i, j = np.nonzero(np.bitwise_count(value[home[at : at + step]][:, None] ^ value[None, :]) <= 1)
        i = home[at + i]
        apart = rep[i] != rep[j]
        i, j = i[apart], j[apart]
        same = (sketch[i] == sketch[j]).sum(axis=1)
        order = np.argsort(-same, kind="stable")
        order = order[same[order] >= least]
        for a, b, n in zip(rep[i[order]].tolist(), rep[j[order]].tolist(), same[order].tolist(), strict=True):
            if known.join(a, b):
                yield min(a, b), max(a, b), n


def _candidates(cell: pa.Table, least: int) -> Iterator[tuple[int, int, int | None]]:
    """The pairs of `_likely`, and each class of them as a star: (hub, member, null), the
    hub its least. Cells that hold much the same rows have the same hubs."""
    known = _Roots()
    for a, b, n in _likely(cell, least):
        known.join(a, b)
        yield a, b, n
    for x in list(known):
        if known.root(x) != x:
            yield known.root(x), x, None


def _grouped(near: DataFrame) -> DataFrame:
    """(u, v): links that join what the stars of `near` join, about one for each member:
    of the hubs of a member the least stays with it, the others hang on that one."""
    hubs = near.where("alike IS NULL").groupBy("v").agg(F.array_sort(F.collect_set("u")).alias("hubs"))
    hung = hubs.select(F.expr("hubs[0]").alias("u"), F.explode(F.expr("concat(array(v), slice(hubs, 2, size(hubs)))")).alias("v"))
    return hung.where("u <> v").distinct()


def _likeliest(near: DataFrame) -> DataFrame:
    """(u, v): of the pairs in `near` that which is the most alike for each u and each v."""
    pairs = near.where("alike IS NOT NULL")
    best = lambda own, other: pairs.groupBy(own).agg(F.max_by(other, F.struct("alike", other)).alias(other)).select("u", "v")
    return best("u", "v").union(best("v", "u")).distinct()


def _sets(rows: DataFrame, docs: DataFrame, words: int) -> DataFrame:
    """Some rows (row and other columns), with the sorted set of shingles of each."""
    kind = T.StructType([*rows.schema.fields, T.StructField("hashes", T.BinaryType())])
    out = pa.schema([(f.name, common.arrow_type(f.dataType)) for f in kind])

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in common.slices(batch, "text"):
                sets = [np.unique(np.array(shingle_hashes(t, words), "<u8")).tobytes() for t in common.texts_of(part, "text")]
                yield pa.RecordBatch.from_arrays([*(part.column(n) for n in out.names[:-1]), pa.array(sets, pa.binary())], schema=out)

    # the rows go to the texts as long as they fit; else no text but theirs is shuffled
    texts = docs.select("row", "text")
    if rows.count() <= 250_000:
        rows = F.broadcast(rows)
    else:
        texts = common.among(texts, rows, "row")
    return texts.join(rows, "row").select(*rows.columns, "text").mapInArrow(listed, kind)


def _alike(x: pa.Scalar, y: pa.Scalar, similarity: float) -> bool:
    p, q = (np.frombuffer(z.as_buffer(), "<u8") for z in (x, y))
    if min(len(p), len(q)) < similarity * max(len(p), len(q)):
        return False
    shared = len(np.intersect1d(p, q, assume_unique=True))
    return shared >= similarity * (len(p) + len(q) - shared)


def _checked(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """(u, v, ok): whether the sets of two rows are that similar, exactly."""
    both = pairs.join(sets.select(F.col("row").alias("u"), F.col("hashes").alias("a")), "u").join(sets.select(F.col("row").alias("v"), F.col("hashes").alias("b")), "v")

    def compared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ok = [_alike(x, y, similarity) for x, y in zip(batch.column("a"), batch.column("b"), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("u"), batch.column("v"), pa.array(ok, pa.bool_())], names=["u", "v", "ok"])

    return common.written(both.select("u", "v", "a", "b").mapInArrow(compared, "u long, v long, ok boolean"), "near-pairs")


def _tiles(members: DataFrame, tile: tuple[int, int]) -> DataFrame:
    """Members (cell, row, shingles, ...) of groups, and in how many tiles of about
    `tile` rows or bytes their group is cut."""
    size = members.groupBy("cell").agg(F.count("*").alias("n"), (F.sum("shingles") * 8).alias("bytes"))
    tiles = F.greatest(F.ceil(F.col("n") / tile[0]), F.ceil(F.col("bytes") / tile[1]), F.lit(1)).cast("int")
    return members.join(size.select("cell", tiles.alias("tiles")), "cell").drop("shingles")


def _tiled(members: DataFrame) -> DataFrame:
    """Members with their sets at every pair of tiles of their group: `side` is 0 for
    the first tile of a pair, 1 for the second, 2 where both are one."""
    of = members.withColumn("own", F.pmod(F.xxhash64("row"), F.col("tiles").cast("long")).cast("int"))
    met = of.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    low, high = F.least("own", "other"), F.greatest("own", "other")
    side = F.when(F.col("own") == F.col("other"), 2).when(F.col("own") < F.col("other"), 0).otherwise(1)
    dealt = met.select("cell", (low.cast("long") * F.col("tiles") + high).alias("share"), side.alias("side"), F.col("row").alias("rep"), "root", "sketch", "hashes")
    return dealt.repartition("cell", "share").sortWithinPartitions("cell", "share")


def _solved(members: DataFrame, similarity: float, least: int) -> DataFrame:
    """(u, v): links of each group that join all of it which is similar. Pairs that
    agree in `least` bytes of their sketches are compared exactly, but for those which
    links already found (`root`), or found in the same pair of tiles, have joined."""

    def pairs(group: pa.Table) -> Iterator[tuple[int, int]]:
        rep, hashes, side = group.column("rep").to_pylist(), group.column("hashes"), group.column("side").to_numpy()
        sketch, known = _sketches(group), _Roots(zip(group.column("root").to_pylist(), group.column("root").to_pylist(), strict=True))
        root = group.column("root").to_numpy()
        # a root may be a member too: links go between roots, which name their classes
        for i in range(len(rep)):
            j = np.flatnonzero((side[:i] == 2) | (side[:i] != side[i]))
            j = j[root[j] != root[i]]
            for k in j[(sketch[j] == sketch[i]).sum(axis=1) >= least].tolist():
                a, b = int(root[i]), int(root[k])
                if known.root(a) != known.root(b) and _alike(hashes[i], hashes[k], similarity):
                    known.join(a, b)
                    yield min(rep[i], rep[k]), max(rep[i], rep[k])

    return _tiled(members).mapInArrow(lambda batches: _found(_cells(batches), pairs), "u long, v long")


def similar(docs: DataFrame, words: int = 5, similarity: float = 0.8, cell_rows: int = 1 << 14, tile: tuple[int, int] = (2048, 16 << 20)) -> DataFrame:
    """(row, component): classes of documents whose sets of shingles have a Jaccard
    similarity of at least `similarity`, joined by links.

    docs: (row, text), `row` a unique long; a component goes by its least row.
    Rows of equal sets are one class first (so texts without words are). SimHash is
    taken of the set of words, three times 64 bits, as of two documents with much
    the same shingles it differs in few bits; what meets at an anchor of one of six
    blocks of 23 bits and has at most one bit there that differs is a candidate. A
    cell gives a spanning forest of its candidates; all candidates of a row are in its
    group. A group of one tile (at most `tile` rows and bytes) goes to a task with its
    sets, which compares all pairs that are not joined yet, exactly. Of a larger group
    each row's likeliest pairs are compared first; where those that hold join it all, the
    group is a class, and in the others all pairs not joined yet are compared, by pairs of tiles.
    A pair is lost only if no block, or not enough of the sketch, brings it together.
    """
    marked = common.written(_marked(docs, words), "marks")
    classes = common.written(marked.groupBy("digest").agg(F.min_by(F.struct("blocks", "sketch", "shingles"), "row").alias("m"), F.min("row").alias("rep")).select("digest", "rep", "m.*"), "mark-classes")
    # a minimum is shared with the probability of the similarity; three deviations less
    least = max(1, int(_SKETCH * similarity - 3 * (_SKETCH * similarity * (1 - similarity)) ** 0.5))
    near = _dealt(_at_anchors(classes), cell_rows).mapInArrow(lambda batches: _found(_cells(batches), lambda c: _candidates(c, least), _NEAR), "u long, v long, alike int")
    near = common.written(near, "near-candidates")
    groups = components(_grouped(near), "u", "v").select(F.col("component").alias("cell"), F.col("node").alias("row"))
    of = common.written(_tiles(groups.join(classes.select(F.col("rep").alias("row"), "sketch", "shingles"), "row"), tile), "near-groups")
    alone = F.col("row").alias("root")
    small = of.where("tiles = 1").select("*", alone)
    # each set travels once
    found = common.written(_solved(_sets(small, docs, words), similarity, least), "near-solved")
    made = [near, of]
    if of.where("tiles > 1").limit(1).count():
        large = of.where("tiles > 1")
        sets = common.written(_sets(large.select("row"), docs, words), "near-sets")
        checked = _checked(_likeliest(near.join(large.select(F.col("row").alias("u")), "u")), sets, similarity)
        held = common.written(checked.where("ok").select("u", "v"), "near-held")
        made += [sets, checked]
        found = found.union(held)
        joined = components(held, "u", "v").select(F.col("node").alias("row"), F.col("component").alias("root"))
        rooted = common.written(large.join(joined, "row", "left").withColumn("root", F.coalesce("root", "row")), "near-rooted")
        made.append(rooted)
        apart = rooted.groupBy("cell").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
        rest = rooted.join(apart.select("cell"), "cell", "left_semi")
        found = found.union(common.written(_solved(rest.join(sets, "row"), similarity, least), "near-solved"))
    joined = components(found, "u", "v")
    for table in made:
        common.discard(table)
    named = classes.join(joined, F.col("rep") == F.col("node"), "left").select("digest", F.coalesce("component", "rep").alias("component"))
    return marked.select("row", "digest").join(named, "digest").select("row", "component")
