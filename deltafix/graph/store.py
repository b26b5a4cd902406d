"""Tables that are read by key, and small results that are held on the driver.

A `Keyed` table lies in folders by its key's remainder, about `BUCKET_ROWS` rows
each, so a few keys read a few folders however large the table is. Rows that came
later stand in a small log that is laid over it; the log is merged into a new
table when it outgrows `LOCAL_ROWS`.

Frontiers of at most `LOCAL_ROWS` rows are held as local relations: their size is
known, so joins with them are broadcast joins by a checked bound, and their keys
name the folders to read. Larger ones are written as tables and joined by shuffle.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from deltafix.session import fresh_path, measured
from deltafix.session import written as _written

LOCAL_ROWS = 100_000
PRUNE_KEYS = 2_000
BUCKET_ROWS = 1 << 16
#: From so many folders on they get fewer and larger, by the root: each is a file to open.
MANY_BUCKETS = 64
MOST_BUCKETS = 1 << 14
#: Rows that joins of local frontiers with arcs have met so far.
met = 0


def local_rows(df: DataFrame | None) -> int | None:
    """The number of rows of a frontier that is held locally; None of any other."""
    rows = getattr(df, "_rows", None)
    return None if rows is None else rows.num_rows


def written(df: DataFrame, name: str) -> DataFrame:
    with measured(df.sparkSession):
        return _written(df, name)


def as_local(spark: SparkSession, rows, schema) -> DataFrame:
    out = spark.createDataFrame(rows, schema) if rows.num_rows else spark.createDataFrame([], schema)
    out._rows = rows = rows.combine_chunks()
    out.toArrow = lambda: rows  # no job to read what is held
    return out


def held(df: DataFrame, name: str, expect: int | None = None) -> tuple[DataFrame, int]:
    """`df` computed once, and its number of rows.

    expect: about how many rows there may be. If so many can be held locally, at
    most `LOCAL_ROWS` come to the driver; else, or if there turn out to be more, a
    table is written.
    """
    if local_rows(df) is not None:
        return df, local_rows(df)
    if expect is not None and expect <= LOCAL_ROWS:
        with measured(df.sparkSession):
            rows = df.limit(LOCAL_ROWS + 1).toArrow()
        if rows.num_rows <= LOCAL_ROWS:
            return as_local(df.sparkSession, rows, df.schema), rows.num_rows
    seen, spark, path = Observation(), df.sparkSession, fresh_path(df.sparkSession, name)
    with measured(spark):
        df.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), seen.get["n"]


def beside(df: DataFrame, name: str, frontier: DataFrame) -> DataFrame:
    """`df`, made from a frontier: held if that is local, as it is otherwise."""
    global met
    n = local_rows(frontier)
    if n is None:
        return df
    out, n = held(df, name, n)
    met += n
    return out


def keys_of(frontier: DataFrame, column: str) -> list[int] | None:
    """The distinct keys of a local frontier, if they are few."""
    import pyarrow.compute as pc

    rows = getattr(frontier, "_rows", None)
    if rows is None or column not in rows.column_names:
        return None
    keys = pc.unique(rows.column(column))
    return keys.to_pylist() if len(keys) <= PRUNE_KEYS else None


def joined(a, b, on: list[str], how: str = "left outer"):
    """A join of two Arrow tables, of held frontiers."""
    if "left" in how and "outer" in how and not b.num_rows:
        for f in b.schema:
            if f.name not in on:
                a = a.append_column(f.name, pa.nulls(a.num_rows, f.type))
        return a
    return a.join(b, on, join_type=how)


def looked_up(state: DataFrame, rows, ids: list[str], columns: list[str]):
    """The rows of a state for the keys of an Arrow table, as one."""
    wanted = rows.select(ids).group_by(ids).aggregate([])
    few = as_local(state.sparkSession, wanted, ", ".join(f"{k} {dict(state.dtypes)[k]}" for k in ids))
    return held(at(state, few, "v", tuple(ids)).select(*columns), "looked-up", wanted.num_rows)[0].toArrow().select(columns)


@dataclass(frozen=True)
class Keyed:
    """base: a written table, `_b` its folders; log: rows laid over those of the same
    `ids`, `_op` '-' where one is gone."""

    base: DataFrame
    key: str
    buckets: int
    ids: tuple[str, ...]
    log: DataFrame | None = None

    @classmethod
    def write(cls, df: DataFrame, key: str, ids: tuple[str, ...], name: str, rows: int | None = None) -> Keyed:
        spark, path = df.sparkSession, fresh_path(df.sparkSession, name)
        with measured(spark):
            rows = df.count() if rows is None else rows
            n = max(1, rows // BUCKET_ROWS)
            n = min(MOST_BUCKETS, n if n <= MANY_BUCKETS else round((n * MANY_BUCKETS) ** 0.5))
            dealt = df.withColumn("_b", F.pmod(F.col(key), F.lit(n)).cast("int")).repartition(n, "_b").sortWithinPartitions("_b", key)
            dealt.write.partitionBy("_b").parquet(path)
        return cls(spark.read.schema(dealt.schema).parquet(path), key, n, ids)

    def near(self, frontier: DataFrame | None = None, column: str | None = None) -> DataFrame:
        """All rows, or at least those whose key a frontier has."""
        keys = None if frontier is None else keys_of(frontier, column or self.key)
        base = self.base
        if keys is not None and self.buckets > 1:
            base = base.where(F.col("_b").isin(sorted({k % self.buckets for k in keys})))
        base = base.drop("_b")
        if self.log is None:
            return base
        later = self.log.where("_op <> '-'").select(*base.columns)
        return base.join(F.broadcast(self.log.select(*self.ids)), list(self.ids), "left_anti").select(*base.columns).unionByName(later)

    def over(self, changes: DataFrame, name: str) -> Keyed:
        """This table with later rows, and `_op`, laid over it."""
        if self.log is not None:
            changes = self.log.join(changes.select(*self.ids), list(self.ids), "left_anti").unionByName(changes.select(*self.log.columns))
        log, n = held(changes, f"{name}-log", 0)
        if n <= LOCAL_ROWS:
            return replace(self, log=log)
        # merge: the whole table is written anew
        whole = self.base.drop("_b").join(log.select(*self.ids), list(self.ids), "left_anti")
        return Keyed.write(whole.unionByName(log.where("_op <> '-'").select(*whole.columns)), self.key, self.ids, name)


def at(df: DataFrame, frontier: DataFrame, column: str = "v", ids: tuple[str, ...] | None = None) -> DataFrame:
    """The rows of a state that a frontier asks for (by `column`, or several ids): of
    a local frontier no more than it has, so they may be broadcast; else all."""
    if local_rows(frontier) is None:
        return df
    ids = ids or (column,)
    table: Keyed | None = getattr(df, "_keyed", None)
    rows = df if table is None else table.near(frontier, column)
    other = [c for c in ids if c != column]
    wanted = frontier.select(*other, F.col(column).alias("v")).distinct() if column != "v" else frontier.select(*ids).distinct()
    return F.broadcast(rows.join(F.broadcast(wanted), [*other, "v"], "left_semi").select(*df.columns))


def keyed(df: DataFrame, name: str, ids: tuple[str, ...], rows: int | None = None) -> DataFrame:
    """A state as a written table in folders by `v`."""
    table = Keyed.write(df, "v", ids, name, rows)
    out = table.near()
    out._keyed = table
    return out


def laid_over(state: DataFrame, changes: DataFrame, ids: tuple[str, ...], name: str) -> DataFrame:
    """A state with changed rows (`_op` '-' where one goes), without rewriting it as
    long as they are few."""
    table: Keyed | None = getattr(state, "_keyed", None)
    if table is None:
        kept = state.join(changes.select(*ids), list(ids), "left_anti").select(*state.columns)
        return written(kept.unionByName(changes.where("_op <> '-'").select(*state.columns)), name)
    table = table.over(changes, name)
    out = table.near().select(*state.columns)
    out._keyed = table
    return out
