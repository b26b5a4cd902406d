"""Helpers shared by the operators of this subpackage."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from deltafix.session import discard, fresh_path, ship, written  # noqa: F401

#: Bytes of text that a Python worker turns into Python strings at once.
CHUNK_BYTES = 4 << 20


_owner: list = []
_returns = False


def own_memory(name: str, forget) -> None:
    """Let one operator's cache live in a worker process at a time: the one before
    is forgotten when a task of another operator begins."""
    if not _owner or _owner[0] != name:
        if _owner:
            _owner[1]()
            give_back()
        _owner[:] = [name, forget]


def give_back() -> None:
    """Return what this process has freed to the system, where that can be done."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def return_arrays() -> None:
    """Let arrays of a megabyte or more go back to the system as soon as they are
    freed. By default the allocator keeps ever larger ones, 32 MB at most, in its heap."""
    global _returns
    if not _returns:
        _returns = True
        try:
            ctypes.CDLL(None).mallopt(-3, 1 << 20)  # M_MMAP_THRESHOLD
        except (AttributeError, OSError):
            pass


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Hand rows to Python workers in batches of at most so many: a batch of whole texts
    is held on both sides."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name, None)
    spark.conf.set(name, str(rows))
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def row_keys(docs: DataFrame, name: str) -> DataFrame:
    """`docs` with a unique long `name`, the same in all reads: the place in its file
    of a row of a Parquet table as it was read; other rows are written with theirs."""
    plan = docs._jdf.queryExecution().analyzed()
    taken = {"_metadata", "_path", "_file"} & {c.lower() for c in docs.columns}
    if not taken and plan.getClass().getSimpleName() == "LogicalRelation" and "parquet" in plan.relation().toString().lower():
        place = docs.select(F.col("_metadata.file_path").alias("path"), F.col("_metadata.row_index").alias("place"))
        files = sorted(place.groupBy("path").agg(F.count("*"), F.max("place")).collect())
        # a file that was read twice has more rows than places
        if all(n == most + 1 and n < 1 << 40 for _, n, most in files):
            number = docs.sparkSession.createDataFrame([(p, i) for i, (p, *_) in enumerate(files)], "_path string, _file long")
            keyed = docs.withColumn("_path", F.col("_metadata.file_path")).withColumn(name, F.col("_metadata.row_index"))
            key = F.shiftleft("_file", 40) + F.col(name)
            return keyed.join(F.broadcast(number), "_path").withColumn(name, key).select(*docs.columns, name)
    return written(docs.withColumn(name, F.monotonically_increasing_id()), "rows")


def among(df: DataFrame, rows: DataFrame, key: str, most_words: int = 1 << 21) -> DataFrame:
    """Rows of `df` whose long `key` is in `rows`. Keys of `row_keys` lie close together,
    so they travel as bits, 64 to a row, and `df` through no shuffle; only if even these
    are too many for the driver do both meet by key."""
    word, bit = F.shiftright(key, 6), f"CAST(`{key}` & 63 AS INT)"
    bits = written(rows.where(F.col(key).isNotNull()).groupBy(word.alias("_key_word")).agg(F.bit_or(F.expr(f"shiftleft(1L, {bit})")).alias("_key_bits")), "key-bits")
    if bits.count() > most_words:
        return df.join(rows.select(key), key, "left_semi").select(*df.columns)
    return df.withColumn("_key_word", word).join(F.broadcast(bits), "_key_word").where(F.expr(f"getbit(_key_bits, {bit}) = 1")).select(*df.columns)


def fold(column: str, folds: int):
    """crc32 of a column's text, modulo `folds`; null counts as the text ''."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(folds))


def sampled(df: DataFrame, column: str, rows: int, at_most: int) -> DataFrame:
    """About `at_most` of `rows` rows, picked by the hash of a column: the bound
    of what a classifier is fitted on. All rows if there are no more."""
    if rows <= at_most:
        return df
    part = 1_000_000
    return df.where(F.pmod(F.xxhash64(F.col(column)), F.lit(part)) < int(part * at_most / rows))


def slices(batch: pa.RecordBatch, column: str, limit: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about `limit` bytes of text each, one row at least."""
    n = batch.num_rows
    if not n:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(sizes.astype(np.int64))
    at = 0
    while at < n:
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + limit, side="right")))
        yield batch.slice(at, to - at)
        at = to
    pa.default_memory_pool().release_unused()


def texts_of(batch: pa.RecordBatch, column: str) -> list[str]:
    return [t or "" for t in batch.column(column).to_pylist()]


def arrow_type(kind: T.DataType) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


def appended(schema: T.StructType, fields: list[T.StructField]) -> T.StructType:
    """The schema with these fields at its end; a field of the same name gives way."""
    new = {f.name.lower() for f in fields}
    return T.StructType([f for f in schema.fields if f.name.lower() not in new] + fields)


def with_arrays(batch: pa.RecordBatch, schema: T.StructType, arrays: dict[str, pa.Array]) -> pa.RecordBatch:
    """The batch's columns and new ones, in the order of `schema`."""
    columns = [arrays[f.name] if f.name in arrays else batch.column(f.name) for f in schema.fields]
    return pa.RecordBatch.from_arrays(columns, names=schema.names)
