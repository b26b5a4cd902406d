"""Checks of the conditions that make an incremental run right and bounded.

Each gives the rows that break a rule; an empty table means that it holds.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph

from .spec import Spec


def infeasible(spec: Spec, state: DataFrame, final: DataFrame, initial: DataFrame) -> DataFrame:
    """Rows that are not between their final and their initial value (absent: nothing yet)."""
    far = 1 << 60
    a = state.select(*spec.keys, F.col("x").alias("now"))
    b = final.select(*spec.keys, F.col("x").alias("least"))
    c = initial.select(*spec.keys, F.col("x").alias("most"))
    full = a.join(b, spec.keys, "full").join(c, spec.keys, "full")
    now, least, most = (F.coalesce(F.col(k), F.lit(far)) for k in ("now", "least", "most"))
    return full.where((now < least) | (now > most))


def violators(spec: Spec, graph: PropertyGraph, state: DataFrame) -> DataFrame:
    """keys whose update function gives something further along than they have."""
    keys = state.select(*spec.keys).union(spec.readers(graph, state).select(*spec.keys)).distinct()
    new = spec.evaluate(graph, state, keys).withColumnRenamed("x", "new")
    return new.join(state.select(*spec.keys, "x"), spec.keys, "left").where(spec.better(F.col("new"), F.col("x"))).select(*spec.keys)


def outside_scope(spec: Spec, graph: PropertyGraph, state: DataFrame, scope: DataFrame) -> DataFrame:
    """Violators that a scope misses."""
    return violators(spec, graph, state).join(scope.select(*spec.keys), spec.keys, "left_anti")


def not_contracting(spec: Spec, trace: list[DataFrame], start: DataFrame) -> DataFrame:
    """Improvements of a trace that are none against the rounds before."""
    from pyspark.sql import Window

    rows = start.select(*spec.keys, "x", F.lit(0).alias("round"))
    for i, t in enumerate(trace, 1):
        rows = rows.unionByName(t.select(*spec.keys, "x", F.lit(i).alias("round")))
    before = F.lag("x").over(Window.partitionBy(*spec.keys).orderBy("round"))
    return rows.withColumn("before", before).where("before IS NOT NULL AND x >= before")


def differing(a: DataFrame, b: DataFrame, columns: list[str]) -> DataFrame:
    """Rows of either answer that the other has not."""
    x, y = a.select(*columns), b.select(*columns)
    return x.exceptAll(y).withColumn("only_in", F.lit("first")).unionByName(y.exceptAll(x).withColumn("only_in", F.lit("second")))


def unbounded(spec: Spec, scopes: list[DataFrame], affected: DataFrame) -> DataFrame:
    """keys of scopes that are not in the affected area."""
    out = None
    for s in scopes:
        rows = s.select(*spec.keys).join(affected.select(*spec.keys), spec.keys, "left_anti")
        out = rows if out is None else out.union(rows)
    return out.distinct()


def not_monotonic(contribution, pairs: DataFrame) -> DataFrame:
    """Rows (low, high, w) with low <= high whose contributions are the other way round."""
    return pairs.where("low <= high").where(contribution(F.col("low"), F.col("w")) > contribution(F.col("high"), F.col("w")))
