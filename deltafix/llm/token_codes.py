"""Token ids in directly addressable codes.

An id is split into chunks of fixed widths, lowest first. Level k holds the
k-th chunk of every id that has one, in order, with a bitmap that says which of
them go on, and a directory with the number of set bits before each block of
512. The position of an id on the next level is the rank of its bit, so any
token is found with one look at each level and no block is decoded.

File format: a table of segments in Parquet (Spark commits its files, so a lost
executor leaves none half written). A segment holds whole documents, in
ascending doc_id, and isn't compressed; its `payload` is one code:

    "DAC1", number of levels (u8), number of ids (u64), then for each level
    chunk width in bits (u8: 8, 16 or 32), number of chunks (u64), the chunks
    (little-endian), the bitmap (bit i of byte j: chunk 8j+i goes on) and the
    directory (u32 for each block of 512 bits).

Defined results: null text counts as empty (only the end id); a null doc_id
sorts first; repeated rows are kept, each with its own place; rows of one doc_id
are ordered by text; columns other than doc_id and text are ignored; an empty
table gives an empty file and no rows.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common, wordcache

BLOCK = 512
_KINDS = {8: np.dtype("u1"), 16: np.dtype("<u2"), 32: np.dtype("<u4")}
SEGMENT_SCHEMA = "shard int, segment long, start_in_shard long, n_tokens long, first_doc long, last_doc long, doc_ids array<long>, lengths array<long>, payload binary"


def encode(ids: np.ndarray, widths: tuple[int, ...] = (8, 8, 16)) -> bytes:
    """One code for unsigned ids below 2**sum(widths)."""
    rest = np.ascontiguousarray(ids, dtype=np.uint64)
    if len(rest) and int(rest.max()) >> sum(widths):
        raise ValueError("an id needs more bits than the widths give")
    levels, head = [], struct.pack("<4sBQ", b"DAC1", 0, len(rest))
    for width in widths:
        chunk = (rest & np.uint64((1 << width) - 1)).astype(_KINDS[width])
        rest = rest >> np.uint64(width)
        on = rest > 0
        bits = np.packbits(on, bitorder="little")
        padded = np.zeros(-(-len(on) // BLOCK) * BLOCK, dtype=np.uint8)
        padded[: len(on)] = on
        per_block = padded.reshape(-1, BLOCK).sum(axis=1, dtype=np.int64)
        before = (np.cumsum(per_block) - per_block).astype("<u4")
        levels.append(struct.pack("<BQ", width, len(chunk)) + chunk.tobytes() + bits.tobytes() + before.tobytes())
        rest = rest[on]
        if not len(rest):
            break
    return head[:4] + bytes([len(levels)]) + head[5:] + b"".join(levels)


class Codes:
    """Random access to one code; nothing is decoded before it is asked for."""

    def __init__(self, payload: bytes):
        magic, count, self.n = struct.unpack_from("<4sBQ", payload)
        if magic != b"DAC1":
            raise ValueError("not a directly addressable code")
        self.levels, at = [], 13
        for _ in range(count):
            width, n = struct.unpack_from("<BQ", payload, at)
            at += 9
            chunks = np.frombuffer(payload, _KINDS[width], n, at)
            at += chunks.nbytes
            bits = np.frombuffer(payload, np.uint8, -(-n // 8), at)
            at += bits.nbytes
            before = np.frombuffer(payload, "<u4", -(-n // BLOCK), at)
            at += before.nbytes
            self.levels.append((width, chunks, bits, before))

    def __len__(self) -> int:
        return self.n

    def __getitem__(self, i: int) -> int:
        if not 0 <= i < self.n:
            raise IndexError(i)
        value = shift = 0
        for width, chunks, bits, before in self.levels:
            value |= int(chunks[i]) << shift
            shift += width
            if not bits[i >> 3] >> (i & 7) & 1:
                break
            block = i // BLOCK
            inside = np.unpackbits(bits[block * BLOCK // 8 : (i >> 3) + 1], bitorder="little")[: i - block * BLOCK]
            i = int(before[block]) + int(inside.sum())
        return value

    def all(self) -> np.ndarray:
        """Every id, as unsigned 32-bit integers."""
        if not self.levels:
            return np.zeros(0, "<u4")
        below = None
        for width, chunks, bits, _ in reversed(self.levels):
            whole = chunks.astype("<u4")
            if below is not None:
                on = np.unpackbits(bits, count=len(chunks), bitorder="little").view(bool)
                whole[on] |= below << np.uint32(width)
            below = whole
        return below


def write(docs: DataFrame, tokenizer: str, path: str, end_id: int = 1, segment_tokens: int = 1 << 18) -> None:
    """Encode every document's whole text and write the file at `path`."""
    common.ship(docs.sparkSession)
    file = wordcache.tokenizer_file(tokenizer)
    end = np.array([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common.return_arrays()
        # beside a sort of texts there is less memory for pieces than in a mere scan
        code = wordcache.encoder(file, repeats=True)
        shard, segment, start = TaskContext.get().partitionId(), 0, 0
        ids: list[bytes] = []
        names: list[int | None] = []
        lengths: list[int] = []

        def flush() -> pa.RecordBatch:
            nonlocal segment, start
            flat = np.frombuffer(b"".join(ids), "<u4")
            known = [x for x in names if x is not None]
            row = {"shard": shard, "segment": segment, "start_in_shard": start, "n_tokens": len(flat), "first_doc": min(known, default=None), "last_doc": max(known, default=None), "doc_ids": list(names), "lengths": list(lengths), "payload": encode(flat)}
            segment, start = segment + 1, start + len(flat)
            ids.clear(), names.clear(), lengths.clear()
            return pa.RecordBatch.from_pylist([row], schema=_ARROW)

        held = 0
        for batch in batches:
            for part in common.slices(batch, "text"):
                for name, x in zip(part.column("doc_id").to_pylist(), code.encode(common.texts_of(part, "text")), strict=True):
                    ids.append(x + end)
                    names.append(name)
                    lengths.append(len(x) // 4 + 1)
                    held += lengths[-1]
                    if held >= segment_tokens:
                        yield flush()
                        held = 0
        if names:
            yield flush()

    with common.small_batches(docs.sparkSession):
        (
            docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
            .repartitionByRange("doc_id")
            .sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
            .mapInArrow(run, SEGMENT_SCHEMA)
            # a payload lies in the file as it is: no page is unpacked to find a token
            .write.option("compression", "none")
            .option("parquet.enable.dictionary#payload", "false")
            .parquet(path)
        )


_ARROW = pa.schema([("shard", pa.int32()), ("segment", pa.int64()), ("start_in_shard", pa.int64()), ("n_tokens", pa.int64()), ("first_doc", pa.int64()), ("last_doc", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("payload", pa.binary())])


def segments(spark: SparkSession, path: str) -> DataFrame:
    """The file's segments, each with `start`: the ids before it in the whole file.

    The starts come from one number for each shard, of which there are as many
    as the writing job had tasks.
    """
    df = spark.read.schema(SEGMENT_SCHEMA).parquet(path)
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    base = df.groupBy("shard").agg(F.sum("n_tokens").alias("shard_tokens")).select("shard", F.coalesce(F.sum("shard_tokens").over(before), F.lit(0)).alias("shard_start"))
    return df.join(F.broadcast(base), "shard").withColumn("start", F.col("shard_start") + F.col("start_in_shard"))


def documents(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, shard, segment), decoded from the file."""
    common.ship(spark)
    out = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64()), ("shard", pa.int32()), ("segment", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = {k: batch.column(k)[i] for k in ("shard", "segment", "start", "doc_ids", "lengths", "payload")}
                ids = memoryview(Codes(row["payload"].as_buffer()).all().tobytes())
                lengths = np.array(row["lengths"].as_py(), np.int64)
                ends = np.cumsum(lengths)
                starts = ends - lengths
                crc = [zlib.crc32(ids[a * 4 : b * 4]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
                n = len(lengths)
                yield pa.RecordBatch.from_arrays([pa.array(row["doc_ids"].as_py(), pa.int64()), pa.array(starts + row["start"].as_py()), pa.array(lengths), pa.array(crc, pa.int64()), pa.array([row["shard"].as_py()] * n, pa.int32()), pa.array([row["segment"].as_py()] * n, pa.int64())], schema=out)

    return segments(spark, path).select("shard", "segment", "start", "doc_ids", "lengths", "payload").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long, shard int, segment long")


def token_at(spark: SparkSession, path: str, doc_id: int, position: int) -> int | None:
    """One token of one document: the scan skips all segments but its own."""
    near = spark.read.schema(SEGMENT_SCHEMA).parquet(path).where((F.col("first_doc") <= doc_id) & (F.col("last_doc") >= doc_id))
    for row in near.select("doc_ids", "lengths", "payload").where(F.array_contains("doc_ids", F.lit(doc_id).cast("long"))).limit(1).collect():
        i = row.doc_ids.index(doc_id)
        if 0 <= position < row.lengths[i]:
            return Codes(bytes(row.payload))[sum(row.lengths[:i]) + position]
    return None
