"""Documents scored by the cross-entropy difference of two n-gram models.

The target model counts documents of the wanted kind, the background model all
documents. Both have one vocabulary (every word of the corpus), one set of
explicit bigrams (all of the corpus, or only those of the target) and one form:

    p(w)     = (c(w) + 1) / (tokens + words + 1)
    p(w | h) = (c(h, w) + back_off * p(w)) / (c(h) + back_off)

where c(h) counts h before the explicit bigrams only, so every p(. | h) sums to
one (with one part for words that the corpus lacks). A document's score is the
mean over its tokens of

    log2 p_background - log2 p_target, subtracted from zero:
    score = cross-entropy under target - cross-entropy under background,

lower for documents nearer to the target.

Nothing is cut by size: both models are a table of hash partitions that grows
with the corpus. Texts are tokenized once, into slices of some million tokens
with a dictionary of their own. A slice sends its distinct keys (words, pairs)
with their counts to the partitions, which sum them; to score, it asks the
partitions for its keys and gets the counts in the order it asked (at once with
the sums, if the slices that are counted are those that are scored). No task
holds more than one partition or one slice.

Defined results: null and texts without words have 0 tokens and null scores;
rows of a repeated doc_id are scored each; columns other than doc_id and text
are ignored; with no target documents the target is the uniform start of p(w).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common

_EDGES = "".join(map(chr, range(33, 48))) + ":;<=>?@[\\]^_`{|}~¡¿«»“”„‘’…—–"
_memo: dict[str, bytes] = {}


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signed 64-bit hash of each distinct word, place of each token among them,
    number of words of each text)."""
    import pyarrow.compute as pc
    from xxhash import xxh64_digest

    common.own_memory("lm_score", _memo.clear)
    common.return_arrays()
    # each distinct word of these texts is hashed or looked up once
    parts = pc.utf8_split_whitespace(pa.array([t.lower() for t in texts], pa.large_string()))
    coded = parts.values.dictionary_encode()
    words, at = coded.dictionary.to_pylist(), coded.indices.to_numpy()
    got = list(map(_memo.get, words))
    for i, x in enumerate(got):
        if x is None:
            w = words[i]
            got[i] = _memo[w] = xxh64_digest(w.strip(_EDGES).encode("utf-8", "surrogatepass"))[::-1]
    if len(_memo) > 200_000:
        _memo.clear()
    hashes = np.frombuffer(b"".join(got), "<i8")
    # white space at a text's ends leaves empty pieces, which are no words
    real = np.fromiter((w != "" for w in words), bool, len(words))[at]
    before = np.concatenate([[0], np.cumsum(real)])
    offsets = parts.offsets.to_numpy()
    return hashes, at[real], before[offsets[1:]] - before[offsets[:-1]]


def flagged(docs: DataFrame, target_ids: DataFrame) -> DataFrame:
    marked = target_ids.select(F.col("doc_id").cast("long").alias("doc_id"), F.lit(True).alias("wanted")).where("doc_id IS NOT NULL").distinct()
    # moves ids to the texts as long as they fit, texts to the ids beyond that
    if marked.count() <= 5_000_000:
        marked = F.broadcast(marked)
    return _texts(docs).join(marked, "doc_id", "left").withColumn("wanted", F.coalesce("wanted", F.lit(False)))


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


class Lookup:
    """Place of each of some distinct codes (>= 0), by open addressing in arrays."""

    def __init__(self, codes: np.ndarray):
        size = 1 << max(4, (3 * len(codes)).bit_length())
        self.mask = np.uint64(size - 1)
        self.keys, self.places = np.full(size, -1, np.int64), np.zeros(size, np.int32)
        left, step = np.arange(len(codes)), 0
        while len(left):
            slot = self._slot(codes[left], step)
            free = self.keys[slot] == -1
            self.keys[slot[free]] = codes[left[free]]
            put = self.keys[slot] == codes[left]
            self.places[slot[put]] = left[put]
            left, step = left[~put], step + 1

    def _slot(self, codes: np.ndarray, step: int) -> np.ndarray:
        h = codes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return ((h >> np.uint64(32)) + np.uint64(step) & self.mask).astype(np.int64)

    def find(self, codes: np.ndarray) -> np.ndarray:
        """Places; -1 for a code that is not there."""
        out, left, step = np.full(len(codes), -1, np.int64), np.arange(len(codes)), 0
        while len(left):
            mine = codes[left]
            slot = self._slot(mine, step)
            have = self.keys[slot]
            hit = have == mine
            out[left[hit]] = self.places[slot[hit]]
            left, step = left[~hit & (have != -1)], step + 1
        return out


def word_ids(words: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    if not len(words):
        return np.zeros(len(hashes), np.int64)
    at = np.minimum(np.searchsorted(words, hashes), len(words) - 1)
    return np.where(words[at] == hashes, at + 1, 0)


def starts_of(counts: np.ndarray) -> np.ndarray:
    """Index of the first token of each text that has one."""
    return (np.cumsum(counts) - counts)[counts > 0]


#: What stands before a text's first word; greater than any word's hash.
START = np.uint64(2**64 - 1)
#: Tokens of a slice, and tokens of the corpus for each hash partition.
SLICE_TOKENS, PART_TOKENS = 1_500_000, 500_000
#: Tokens whose losses are computed at once.
LOSS_TOKENS = 1 << 17
WORDS, PAIRS = 0, 1
_WIDTH = {WORDS: 4, PAIRS: 2}  # of all and of target documents: itself, for words also as the word before

_CODED = pa.schema([("slice", pa.int64()), ("words", pa.binary()), ("tokens", pa.binary()), ("lengths", pa.binary()), ("ids", pa.binary()), ("named", pa.binary()), ("wanted", pa.binary()), ("n", pa.int64())])
_CODED_SQL = "slice long, words binary, tokens binary, lengths binary, ids binary, named binary, wanted binary, n long"
_SENT = pa.schema([("kind", pa.int32()), ("part", pa.int32()), ("slice", pa.int64()), ("keys", pa.binary()), ("counts", pa.binary())])
_SENT_SQL = "kind int, part int, slice long, keys binary, counts binary"


def coded(rows: DataFrame, slice_tokens: int = SLICE_TOKENS) -> DataFrame:
    """(doc_id, text, wanted) as a written table of slices: distinct hashes of words,
    and each token's place among them."""
    common.ship(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task, done = TaskContext.get().partitionId() << 32, 0
        held, size = [], 0

        def flush() -> pa.RecordBatch:
            hashes, at, counts, ids, flags = zip(*held, strict=True)
            words, place = np.unique(np.concatenate(hashes).view(np.uint64), return_inverse=True)
            before = np.cumsum([0, *map(len, hashes)])
            tokens = np.concatenate([place[x + b] for x, b in zip(at, before, strict=False)])
            used = np.bincount(tokens, minlength=len(words)) > 0
            tokens = (np.cumsum(used) - 1)[tokens]
            ids = pa.concat_arrays(ids)
            parts = (words[used], tokens, np.concatenate(counts).astype("<i4"), ids.fill_null(0).to_numpy(), ids.is_valid().to_numpy(zero_copy_only=False), np.concatenate(flags))
            return pa.RecordBatch.from_arrays([pa.array([task | done]), *(pa.array([packed(x.astype("<i4")) if x is tokens else x.tobytes()], pa.binary()) for x in parts), pa.array([len(tokens)])], schema=_CODED)

        for batch in batches:
            for part in common.slices(batch, "text"):
                hashes, at, counts = word_hashes(common.texts_of(part, "text"))
                held.append((hashes, at, counts, part.column("doc_id"), part.column("wanted").to_numpy(zero_copy_only=False)))
                size += len(at)
                if size >= slice_tokens:
                    yield flush()
                    held, size, done = [], 0, done + 1
        if held:
            yield flush()

    return common.written(rows.select("doc_id", "text", "wanted").mapInArrow(run, _CODED_SQL), "slices")


def packed(x: np.ndarray, differences: bool = False) -> bytes:
    """The bytes by place, so that the codecs of files and shuffles meet the leading
    zeros together; of ascending numbers their differences."""
    if differences:
        x = np.diff(x, prepend=x.dtype.type(0))
    return np.ascontiguousarray(x).view(np.uint8).reshape(-1, x.dtype.itemsize).T.tobytes()


def unpacked(body: bytes, kind: str, differences: bool = False) -> np.ndarray:
    size = np.dtype(kind).itemsize
    x = np.ascontiguousarray(np.frombuffer(body, np.uint8).reshape(size, -1).T).reshape(-1).view(kind)
    return np.cumsum(x, dtype=kind) if differences else x


def slim(counts: np.ndarray) -> bytes:
    """Whole numbers >= 0 in as few bytes each as the largest needs, that number first."""
    most = int(counts.max(initial=0))
    size = next(b for b in (1, 2, 4, 8) if most < 1 << 8 * b)
    return bytes([size]) + packed(counts.astype(f"<u{size}"))


def unslim(body: bytes, width: int) -> np.ndarray:
    """The counts of `slim`, one row for each of `width` kinds."""
    return unpacked(memoryview(body)[1:], f"<u{body[0]}").reshape(width, -1).astype(np.int64)


def mixed(before: np.ndarray, word: np.ndarray) -> np.ndarray:
    """64-bit key of a pair of hashes, in their order."""
    k = before * np.uint64(0x9E3779B97F4A7C15) + word
    k = (k ^ (k >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return k ^ (k >> np.uint64(32))


class Slice:
    def __init__(self, row: dict):
        self.at = row["slice"]
        self.words, self.ids = np.frombuffer(row["words"], np.uint64), np.frombuffer(row["ids"], np.int64)
        self.tokens, self.lengths = unpacked(row["tokens"], "<i4"), np.frombuffer(row["lengths"], "<i4").astype(np.int64)
        self.named, self.wanted = np.frombuffer(row["named"], bool), np.frombuffer(row["wanted"], bool)
        # sorted: START is the last
        self.contexts = np.append(self.words, START)
        self.before = np.concatenate([np.array([len(self.words)], "<i4"), self.tokens])[:-1]
        self.before[starts_of(self.lengths)] = len(self.words)

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        """(sorted keys, each token's place among them)."""
        n = len(self.contexts)
        # as np.unique with its inverse does it, in half the memory
        codes = self.before.astype(np.int64) * n + self.tokens
        order = np.argsort(codes)
        codes = codes[order]
        new = np.ones(len(codes), bool)
        new[1:] = codes[1:] != codes[:-1]
        codes, place = codes[new], np.empty(len(order), np.int32)
        place[order] = np.cumsum(new, dtype=np.int32) - 1
        keys = mixed(self.contexts[codes // n], self.contexts[codes % n])
        order = np.argsort(keys)
        rank = np.empty(len(order), np.int32)
        rank[order] = np.arange(len(order), dtype=np.int32)
        return keys[order], rank[place]

    def counted(self, place: np.ndarray, size: int, some: np.ndarray | None = None) -> list[np.ndarray]:
        """How often each place occurs in all and in target documents, at `some` tokens."""
        mine = np.repeat(self.wanted, self.lengths)
        if some is not None:
            place, mine = place[some], mine[some]
        return [np.bincount(place, minlength=size), np.bincount(place[mine], minlength=size)]


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    # what the worker remembered to make slices is not needed any more
    common.own_memory("lm_tables", lambda: None)
    common.return_arrays()
    for batch in batches:
        for i in range(batch.num_rows):
            yield {n: batch.column(n)[i].as_py() for n in batch.schema.names}


def _parcels(kind: int, at: int, keys: np.ndarray, counts: list[np.ndarray] | None, parts: int) -> Iterator[pa.RecordBatch]:
    """One row for each partition that some of the sorted keys belong to."""
    part = ((keys >> np.uint64(32)) * np.uint64(parts)) >> np.uint64(32)
    bounds = np.searchsorted(part, np.arange(parts + 1).astype(np.uint64))
    counts = None if counts is None else np.stack(counts)
    some = [p for p in range(parts) if bounds[p + 1] > bounds[p]]
    for at_once in range(0, len(some), 256):
        ps = some[at_once : at_once + 256]
        cut = [slice(bounds[p], bounds[p + 1]) for p in ps]
        values = [None if counts is None else slim(counts[:, c]) for c in cut]
        yield pa.RecordBatch.from_arrays([pa.array([kind] * len(ps), pa.int32()), pa.array(ps, pa.int32()), pa.array([at] * len(ps), pa.int64()), pa.array([packed(keys[c], True) for c in cut], pa.binary()), pa.array(values, pa.binary())], schema=_SENT)


def _one(kind: int, part: int, at: int, keys: np.ndarray | None, counts: np.ndarray) -> pa.RecordBatch:
    body = None if keys is None else packed(keys, True)
    return pa.RecordBatch.from_arrays([pa.array([kind], pa.int32()), pa.array([part], pa.int32()), pa.array([at], pa.int64()), pa.array([body], pa.binary()), pa.array([slim(counts)], pa.binary())], schema=_SENT)


def _summed(sent: DataFrame, name: str) -> DataFrame:
    """One row (slice -1) for each partition: its distinct keys, sorted, and their sums."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def merged(kind: int) -> tuple[np.ndarray, np.ndarray]:
            keys, place = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
            counts = np.concatenate([c for _, c in held], axis=1)
            # sums of counts stay far below 2**53
            return keys, np.stack([np.bincount(place, weights=c, minlength=len(keys)) for c in counts]).astype(np.int64)

        held, size, least, now = [], 0, 0, None
        for row in _rows(batches):
            to = row["kind"], row["part"]
            if to != now:
                if held:
                    yield _one(*now, -1, *merged(now[0]))
                held, size, least, now = [], 0, 2 * PART_TOKENS, to
            held.append((unpacked(row["keys"], "<u8", True), unslim(row["counts"], _WIDTH[to[0]])))
            size += len(held[-1][0])
            if size > least:
                held = [merged(to[0])]
                size = len(held[0][0])
                least = 2 * max(size, PART_TOKENS)
        if held:
            yield _one(*now, -1, *merged(now[0]))

    return common.written(sent.repartition("kind", "part").sortWithinPartitions("kind", "part").mapInArrow(run, _SENT_SQL), name)


def _replied(sent: DataFrame) -> DataFrame:
    """To each slice that sent keys the sums of all slices, in the order of its keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def finished() -> pa.RecordBatch:
            place = np.unique(np.concatenate([k for _, k, _ in held]), return_inverse=True)[1]
            sums = np.stack([np.bincount(place, weights=c) for c in np.concatenate([c for _, _, c in held], axis=1)]).astype(np.int64)[:, place]
            ends = np.cumsum([len(k) for _, k, _ in held])
            cut = [slim(sums[:, e - len(k) : e]) for e, (_, k, _) in zip(ends, held, strict=True)]
            n = len(held)
            return pa.RecordBatch.from_arrays([pa.array([now[0]] * n, pa.int32()), pa.array([now[1]] * n, pa.int32()), pa.array([x for x, _, _ in held], pa.int64()), pa.nulls(n, pa.binary()), pa.array(cut, pa.binary())], schema=_SENT)

        held, now = [], None
        for row in _rows(batches):
            to = row["kind"], row["part"]
            if to != now:
                if held:
                    yield finished()
                held, now = [], to
            held.append((row["slice"], unpacked(row["keys"], "<u8", True), unslim(row["counts"], _WIDTH[to[0]])))
        if held:
            yield finished()

    return sent.repartition("kind", "part").sortWithinPartitions("kind", "part").mapInArrow(run, _SENT_SQL)


def _answered(asked: DataFrame, tables: DataFrame) -> DataFrame:
    """The counts of the asked keys, in their order; 0 for a key that no table has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, keys, counts = None, None, None
        for row in _rows(batches):
            to, mine = (row["kind"], row["part"]), unpacked(row["keys"], "<u8", True)
            if to != now:
                now, keys, counts = to, np.zeros(0, np.uint64), np.zeros((_WIDTH[to[0]], 0), np.int64)
            if row["slice"] < 0:
                keys, counts = mine, unslim(row["counts"], len(counts))
                continue
            got = np.zeros((len(counts), len(mine)), np.int64)
            if len(keys):
                at = np.minimum(np.searchsorted(keys, mine), len(keys) - 1)
                hit = keys[at] == mine
                got[:, hit] = counts[:, at[hit]]
            yield _one(*to, row["slice"], None, got)

    both = asked.unionByName(tables.select(*asked.columns))
    return both.repartition("kind", "part").sortWithinPartitions("kind", "part", "slice").mapInArrow(run, _SENT_SQL)


def _met(slices: DataFrame, answers: DataFrame, use, schema: str) -> DataFrame:
    """use(slice, {kind: counts of its keys}) for each slice, with its answers."""
    empty = [F.lit(None).cast(f.dataType).alias(f.name) for f in slices.schema.fields if f.name != "slice"]
    mine = slices.select("slice", *[c for c in slices.columns if c != "slice"], F.lit(-1).alias("kind"), F.lit(-1).alias("part"), F.lit(None).cast("binary").alias("counts"))
    theirs = answers.select("slice", *empty, "kind", "part", "counts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, got = None, {}

        def finished():
            return use(now, {k: np.concatenate(v, axis=1) for k, v in got.items()})

        for row in _rows(batches):
            if row["kind"] < 0:
                if now is not None:
                    yield from finished()
                now, got = Slice(row), {}
            else:
                got.setdefault(row["kind"], []).append(unslim(row["counts"], _WIDTH[row["kind"]]))
        if now is not None:
            yield from finished()

    return mine.unionByName(theirs).repartition("slice").sortWithinPartitions("slice", "kind", "part").mapInArrow(run, schema)


def _sent(slices: DataFrame, use) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(batches):
            yield from use(Slice(row))

    return slices.mapInArrow(run, _SENT_SQL)


@dataclass
class Models:
    """Both models: written tables of counts in `parts` hash partitions of each kind."""

    tables: DataFrame
    parts: int
    tokens: tuple[int, int]  # of all and of target documents
    words: int
    back_off: float
    every_pair: bool


def _parts(slices: DataFrame, part_tokens: int) -> int:
    return (slices.agg(F.sum("n")).first()[0] or 0) // part_tokens + 1


def _pairs(s: Slice, parts: int) -> Iterator[pa.RecordBatch]:
    keys, place = s.pairs()
    yield from _parcels(PAIRS, s.at, keys, s.counted(place, len(keys)), parts)


def _words(s: Slice, parts: int, some: np.ndarray | None = None) -> Iterator[pa.RecordBatch]:
    n = len(s.contexts)
    yield from _parcels(WORDS, s.at, s.contexts, s.counted(s.tokens, n) + s.counted(s.before, n, some), parts)


def _every_key(s: Slice, parts: int) -> Iterator[pa.RecordBatch]:
    yield from _words(s, parts)
    yield from _pairs(s, parts)


def _models(tables: DataFrame, parts: int, back_off: float, every_pair: bool) -> Models:
    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(batches):
            c = unslim(row["counts"], _WIDTH[WORDS])
            yield pa.RecordBatch.from_arrays([pa.array([int(x)]) for x in (c[0].sum(), c[1].sum(), (c[0] > 0).sum())], names=["n", "wanted", "words"])

    got = tables.where(F.col("kind") == WORDS).mapInArrow(sums, "n long, wanted long, words long").agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("n", "wanted", "words"))).first()
    return Models(tables, parts, (got.n, got.wanted), got.words, back_off, every_pair)


def count(slices: DataFrame, back_off: float = 50.0, every_pair: bool = True, part_tokens: int = PART_TOKENS) -> Models:
    """Both models from coded slices; without `every_pair` only bigrams of the target are explicit."""
    parts = _parts(slices, part_tokens)
    if every_pair:
        return _models(_summed(_sent(slices, lambda s: _every_key(s, parts)), "counts"), parts, back_off, True)
    # which tokens follow an explicit bigram's first word is known after pairs are
    explicit = _summed(_sent(slices, lambda s: _pairs(s, parts)), "pairs")
    answers = _answered(_sent(slices, lambda s: _parcels(PAIRS, s.at, s.pairs()[0], None, parts)), explicit)

    def listed(s: Slice, got: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
        yield from _words(s, parts, got[PAIRS][1][s.pairs()[1]] > 0 if PAIRS in got else None)

    return _models(explicit.unionByName(_summed(_met(slices, answers, listed, _SENT_SQL), "words")), parts, back_off, False)


def fit(docs: DataFrame, target_ids: DataFrame, back_off: float = 50.0, every_pair: bool = False) -> Models:
    """Count all documents and build both models."""
    return count(coded(flagged(docs, target_ids)), back_off, every_pair)


_OUT = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ce_target", pa.float64()), ("ce_background", pa.float64()), ("score", pa.float64())])


_OUT_SQL = "doc_id long, n_tokens long, ce_target double, ce_background double, score double"


def _losses(models: Models):
    tokens, words, back_off, every_pair = models.tokens, models.words, models.back_off, models.every_pair

    def use(s: Slice, got: dict[int, np.ndarray]) -> Iterator[pa.RecordBatch]:
        mean = [np.zeros(len(s.lengths))] * 2
        if len(s.tokens):
            place, pairs, mean = s.pairs()[1], got[PAIRS], []
            owner = np.repeat(np.arange(len(s.lengths), dtype=np.int32), s.lengths)
            for which in (1, 0):
                explicit = pairs[which] if every_pair else np.where(pairs[1] > 0, pairs[which], 0)
                p = (got[WORDS][which] + 1) / (tokens[which] + words + 1)
                rest, total = np.log2(got[WORDS][2 + which] + back_off), np.zeros(len(s.lengths))
                # in parts, as a slice's arrays of doubles would take most of a worker's memory
                for at in range(0, len(s.tokens), LOSS_TOKENS):
                    few = slice(at, at + LOSS_TOKENS)
                    loss = rest[s.before[few]] - np.log2(explicit[place[few]] + back_off * p[s.tokens[few]])
                    first = int(owner[at])
                    some = np.bincount(owner[few] - first, weights=loss)
                    total[first : first + len(some)] += some
                mean.append(total / np.maximum(s.lengths, 1))
        none = s.lengths == 0
        yield pa.RecordBatch.from_arrays([pa.array(s.ids, mask=~s.named), pa.array(s.lengths), *(pa.array(x, pa.float64(), mask=none) for x in (*mean, mean[0] - mean[1]))], schema=_OUT)

    return use


def scored(slices: DataFrame, models: Models) -> DataFrame:
    """(doc_id, n_tokens, ce_target, ce_background, score) of coded slices."""
    parts = models.parts

    def asked(s: Slice) -> Iterator[pa.RecordBatch]:
        yield from _parcels(WORDS, s.at, s.contexts, None, parts)
        yield from _parcels(PAIRS, s.at, s.pairs()[0], None, parts)

    return _met(slices, _answered(_sent(slices, asked), models.tables), _losses(models), _OUT_SQL)


def scored_by_own(slices: DataFrame, back_off: float = 50.0, part_tokens: int = PART_TOKENS) -> DataFrame:
    """`scored` by the models of every pair of the same slices: keys travel once."""
    parts = _parts(slices, part_tokens)
    sizes = _models(_summed(_sent(slices, lambda s: _words(s, parts)), "words"), parts, back_off, True)
    return _met(slices, _replied(_sent(slices, lambda s: _every_key(s, parts))), _losses(sizes), _OUT_SQL)


def annotate(docs: DataFrame, models: Models) -> DataFrame:
    """(doc_id, n_tokens, ce_target, ce_background, score)."""
    return scored(coded(_texts(docs).withColumn("wanted", F.lit(False))), models)


def target_documents(labels: DataFrame) -> DataFrame:
    """doc_ids of quality 1, all of them."""
    return labels.where("quality = 1 AND doc_id IS NOT NULL").select("doc_id").distinct()
