"""Connected components (weak, if the graph is directed): the least vertex id of each."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics, incrementalise, run_batch
from deltafix.fixpoint.spec import LeastOf
from deltafix.graph.components import components
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.session import written


def spec(stamped: bool = True) -> LeastOf:
    return LeastOf(name="cc", keys=["v"], stamped=stamped)


def batch(graph: PropertyGraph, **options) -> FixpointResult:
    """Least id by rounds over neighbours, each change stamped with its round."""
    return run_batch(spec(), graph, **options)


def fast(graph: PropertyGraph, stamps: bool = True) -> FixpointResult:
    """Star contraction: few rounds on long chains. It gives no stamps, so those
    are made by a breadth-first search from each component's least vertex."""
    named = components(graph.edges, "src", "dst")
    whole = written(graph.vertices.select(F.col("id").alias("v")).join(named, F.col("v") == F.col("node"), "left").select("v", F.coalesce("component", "v").alias("x")), "cc-fast")
    if not stamps:
        return FixpointResult(whole, Metrics())
    starts = whole.where("v = x").select("v", F.lit(0).cast("long").alias("x"))
    hops = run_batch(LeastOf(name="cc-stamp", keys=["v"], adds_weight=True, starts=starts), PropertyGraph(graph.vertices, graph.edges.withColumn("w", F.lit(1).cast("long")), False))
    state = written(whole.join(hops.state.select("v", F.col("x").alias("ts")), "v"), "cc-state")
    top = state.agg(F.coalesce(F.max("ts"), F.lit(0))).first()[0]
    return FixpointResult(state, hops.metrics, clock=top)


def incremental(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, repair: str = "ordered", **options) -> FixpointResult:
    return incrementalise(spec(), repair)(graph, old, batch, **options)


def labels(result: FixpointResult | DataFrame) -> DataFrame:
    state = result if isinstance(result, DataFrame) else result.state
    return state.select("v", F.col("x").alias("cid"))


def sizes(result: FixpointResult | DataFrame) -> DataFrame:
    return labels(result).groupBy("cid").agg(F.count("*").alias("size"))
