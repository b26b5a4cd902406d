"""Order-preserving packing of documents into sequences by dynamic programming.

The documents of a run, in the order they are stored, are one line of tokens.
Cuts are sought at the ends of documents and sentences, and inside a sentence
only where a sequence is full. A sequence of n tokens costs

    padding(n) + sequence_cost + price of the cut at its end,

where padding is 0 for a power of two and else `capacity` - n, and the price is
0 at a document's end, `sentence_cost` at a sentence's and `cut_cost` elsewhere.
best[j] = price(j) + min over i of best[i] + cost(j - i): for padded sequences
that minimum is one of best[i] + i over a sliding window, which a monotone queue
gives in constant time; the lengths that need no padding are looked up one by
one. All sums are whole numbers and ties go to the longer sequence.

A run is a bounded number of tokens of one input partition, so memory is
bounded and nothing is shuffled.

Defined results: null text is empty (its document is only the end id); no text
is cut short; repeated rows are packed as often as they occur; columns other
than doc_id and text are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common, wordcache

OUT = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, sequence_tokens long"
_ARROW = pa.schema([(c.split()[0], pa.int64()) for c in OUT.split(", ")])


def padding(n: int, capacity: int) -> int:
    return 0 if n & (n - 1) == 0 else capacity - n


def places_to_cut(ends: np.ndarray, capacity: int, slack: int) -> np.ndarray:
    """The ends, and places inside sentences where a sequence from some place is
    full and no end lies at most `slack` before that."""
    total = int(ends[-1])
    new, found = np.concatenate([[0], ends]), [ends]
    while len(new):
        full = new + capacity
        full = full[: np.searchsorted(full, total)]
        k = np.searchsorted(ends, full, side="right") - 1
        new = full[(k < 0) | (ends[np.maximum(k, 0)] < full - slack)]
        found.append(new)
    return np.unique(np.concatenate(found))


def cuts(ends: np.ndarray, prices: np.ndarray, capacity: int = 1024, cut_cost: int = 96, sequence_cost: int = 4, least_power: int = 64) -> list[int]:
    """Ends of the best sequences of a line of tokens.

    ends: ascending places where a cut has the price beside it; the last one is
    the line's end. `places_to_cut` adds places that cost `cut_cost`. Lengths
    without padding are tried from `least_power` on, and below it for the rest
    at the line's end.
    """
    ends = np.asarray(ends, np.int64)
    places = places_to_cut(ends, capacity, cut_cost)
    price = np.full(len(places), cut_cost + sequence_cost, np.int64)
    price[np.searchsorted(places, ends)] = np.asarray(prices) + sequence_cost
    places = np.concatenate([[0], places])
    exact: dict[int, list[int]] = {}
    for k in range(capacity.bit_length()):
        p = 1 << k
        at = np.searchsorted(places, places - p) if p >= least_power else np.searchsorted(places, places[-1:] - p)
        j = np.flatnonzero((places[at] == places - p) & (places >= p)) if p >= least_power else np.array([len(places) - 1])[(places[at] == places[-1:] - p)]
        i = at[j] if p >= least_power else at[: len(j)]
        for x, y in zip(j.tolist(), i.tolist(), strict=True):
            exact.setdefault(x, []).append(y)
    pos, price = places.tolist(), [0, *price.tolist()]
    key = [0] * len(pos)  # best[i] + pos[i]
    came = [0] * len(pos)
    window, head = [0], 0  # keys ascend in it; its first is the least in reach
    for j in range(1, len(pos)):
        at = pos[j]
        low = at - capacity
        while pos[window[head]] < low:
            head += 1
        i = window[head]
        least = key[i] + capacity - at
        if j in exact:
            for x in exact[j]:
                if key[x] - pos[x] < least:
                    i, least = x, key[x] - pos[x]
        came[j] = i
        key[j] = mine = least + price[j] + at
        while len(window) > head and key[window[-1]] > mine:
            window.pop()
        window.append(j)
    out, j = [], len(pos) - 1
    while j:
        out.append(pos[j])
        j = came[j]
    return out[::-1]


def sentence_ends(ids: np.ndarray, closing: np.ndarray) -> np.ndarray:
    """Places right after a token that closes a sentence, the last of several in a row."""
    last = closing[ids]
    last[:-1] &= ~last[1:]
    return np.flatnonzero(last) + 1


@cache
def closing_tokens(file: str) -> np.ndarray:
    """For each id of the vocabulary, whether it ends in . ! ? or a new line."""
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(file)
    out = np.zeros(tok.get_vocab_size(), bool)
    for piece, i in tok.get_vocab().items():
        out[i] = piece[-1:] in (".", "!", "?", "Ċ", "\n")
    return out


def pack(docs: DataFrame, tokenizer: str, capacity: int = 1024, end_id: int = 0, run_tokens: int = 1 << 20, sentence_cost: int = 2, cut_cost: int = 96, sequence_cost: int = 4, cache_pieces: int = 1_500_000, chunk_bytes: int = 12 << 20) -> DataFrame:
    """One row for each piece of a document in a sequence; see the module.

    cache_pieces bounds what a worker remembers of the tokenizer's answers,
    chunk_bytes the text that it encodes at once.
    """
    common.ship(docs.sparkSession)
    file = wordcache.tokenizer_file(tokenizer)
    end = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, closing = wordcache.encoder(file, cache_pieces), closing_tokens(file)
        sequence = TaskContext.get().partitionId() << 40
        held: list[tuple[int | None, bytes]] = []
        tokens = 0

        def flush() -> pa.RecordBatch:
            nonlocal sequence
            raw = b"".join(x for _, x in held)
            ids = np.frombuffer(raw, "<u4")
            doc_ends = np.cumsum([len(x) // 4 for _, x in held])
            inner = sentence_ends(ids, closing)
            places = np.union1d(inner, doc_ends)
            prices = np.full(len(places), sentence_cost)
            prices[np.searchsorted(places, doc_ends)] = 0
            seq_ends = np.array(cuts(places, prices, capacity, cut_cost, sequence_cost))
            piece_ends = np.union1d(doc_ends, seq_ends)
            starts = np.concatenate([[0], piece_ends[:-1]])
            d, s = np.searchsorted(doc_ends, piece_ends), np.searchsorted(seq_ends, piece_ends)
            doc_starts, seq_starts = np.concatenate([[0], doc_ends[:-1]]), np.concatenate([[0], seq_ends[:-1]])
            view = memoryview(raw)
            crc = [zlib.crc32(view[a * 4 : b * 4]) for a, b in zip(starts.tolist(), piece_ends.tolist(), strict=True)]
            names = pa.array([x for x, _ in held], pa.int64()).take(pa.array(d))
            out = pa.RecordBatch.from_arrays([names, *(pa.array(x, pa.int64()) for x in (starts - doc_starts[d], piece_ends - starts, crc, (doc_ends - doc_starts)[d], sequence + s, starts - seq_starts[s], (seq_ends - seq_starts)[s]))], schema=_ARROW)
            sequence += len(seq_ends)
            held.clear()
            return out

        for batch in batches:
            for part in common.slices(batch, "text", chunk_bytes):
                for name, x in zip(part.column("doc_id").to_pylist(), code.encode(common.texts_of(part, "text")), strict=True):
                    held.append((name, x + end))
                    tokens += len(x) // 4 + 1
                if tokens >= run_tokens:
                    yield flush()
                    tokens = 0
        if held:
            yield flush()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, OUT)
