"""Shortest paths: batch, incremental, and what can be asked of the answer.

Weights are whole numbers >= 0. The state holds reached vertices only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, incrementalise, run_batch
from deltafix.fixpoint.spec import LeastOf
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.graph.store import held
from deltafix.plans.choose import broadcast_if_small
from deltafix.session import written


def spec(sources: DataFrame) -> LeastOf:
    """sources: (qid, src). One row of the state for each query and reached vertex."""
    starts = sources.select(F.col("qid").cast("int").alias("qid"), F.col("src").cast("long").alias("v"), F.lit(0).cast("long").alias("x"))
    return LeastOf(name="sssp", keys=["qid", "v"], adds_weight=True, starts=starts)


def sources_of(spark: SparkSession, ids: list[int]) -> DataFrame:
    return spark.createDataFrame([(i, s) for i, s in enumerate(ids)], "qid int, src long")


def batch(graph: PropertyGraph, sources: DataFrame, **options) -> FixpointResult:
    return run_batch(spec(sources), graph, **options)


def incremental(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, sources: DataFrame, repair: str = "ordered", **options) -> FixpointResult:
    return incrementalise(spec(sources), repair)(graph, old, batch, **options)


def distances(result: FixpointResult | DataFrame) -> DataFrame:
    """(qid, v, dist) of reached vertices."""
    state = result if isinstance(result, DataFrame) else result.state
    return state.select("qid", "v", F.col("x").alias("dist"))


def anchors(graph: PropertyGraph, state: DataFrame, sources: DataFrame) -> DataFrame:
    """(qid, v, by_v): the in-neighbours whose distance justifies that of v."""
    return spec(sources).contributors(graph, state)


def parents(graph: PropertyGraph, state: DataFrame, sources: DataFrame) -> DataFrame:
    """(qid, v, dist, parent): the least anchor; null at sources."""
    least = anchors(graph, state, sources).groupBy("qid", "v").agg(F.min("by_v").alias("parent"))
    return distances(state).join(least, ["qid", "v"], "left")


def paths(graph: PropertyGraph, state: DataFrame, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """(qid, v, dist, path): one shortest path for each target that is reached, of
    any number of hops; every hop is written, so the plan stays short."""
    tree = written(parents(graph, state, sources).select("qid", F.col("v").alias("at"), "parent"), "tree")
    now = distances(state).join(targets.select(F.col("v").cast("long").alias("v")).distinct(), "v").select("qid", "v", "dist", F.col("v").alias("at"), F.array("v").alias("path"))
    now, n = held(now, "paths")
    done = None
    while n:
        step = held(now.join(tree, ["qid", "at"], "left"), "paths")[0]
        ended = step.where("parent IS NULL").select("qid", "v", "dist", "path")
        done = ended if done is None else done.unionByName(ended)
        now, n = held(step.where("parent IS NOT NULL").select("qid", "v", "dist", F.col("parent").alias("at"), F.concat(F.array("parent"), "path").alias("path")), "paths")
    return now.select("qid", "v", "dist", "path") if done is None else done


def nearest_targets(state: DataFrame, targets: DataFrame, k: int) -> DataFrame:
    """The k nearest targets of each query, ties to the lower vertex."""
    w = Window.partitionBy("qid").orderBy("dist", "v")
    hit = distances(state)
    if targets is not None:
        hit = hit.join(broadcast_if_small(targets.select(F.col("v").cast("long").alias("v")).distinct()), "v")
    return hit.withColumn("n", F.row_number().over(w)).where(F.col("n") <= k).drop("n")
