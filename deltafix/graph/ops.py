"""Small graph operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import PropertyGraph


def degrees(graph: PropertyGraph) -> DataFrame:
    """(id, out_degree, in_degree, degree): arcs of a directed graph, else edges."""
    ends = graph.edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("id"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("x")).select("x.*")
    sums = ends.groupBy("id").agg(F.sum("o").alias("out_degree"), F.sum("i").alias("in_degree"))
    full = graph.vertices.select("id").join(sums, "id", "left").fillna(0, ["out_degree", "in_degree"])
    return full.withColumn("degree", F.col("out_degree") + F.col("in_degree"))


def reverse(graph: PropertyGraph) -> PropertyGraph:
    return graph.with_edges(graph.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "label"))


def symmetrise(graph: PropertyGraph) -> PropertyGraph:
    """The undirected graph of a directed one, least weights kept."""
    return PropertyGraph.of(graph.vertices, graph.edges, directed=False)


def without_loops(graph: PropertyGraph) -> PropertyGraph:
    return graph.with_edges(graph.edges.where("src <> dst"))


def induced(graph: PropertyGraph, ids: DataFrame) -> PropertyGraph:
    """The subgraph on the given ids."""
    keep = ids.select(F.col("id").cast("long").alias("id")).distinct()
    edges = graph.edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return PropertyGraph(graph.vertices.join(keep, "id", "left_semi"), edges.select("src", "dst", "w", "label"), graph.directed)


def within_hops(graph: PropertyGraph, start: DataFrame, hops: int) -> DataFrame:
    """(id, hops): vertices reached in at most so many steps, with the least number."""
    near = start.select(F.col("id").cast("long").alias("id")).distinct().withColumn("hops", F.lit(0))
    rim = near
    for h in range(1, hops + 1):
        step = rim.select(F.col("id").alias("src")).join(graph.arcs, "src").select(F.col("dst").alias("id")).distinct()
        rim = step.join(near, "id", "left_anti").withColumn("hops", F.lit(h))
        near = near.union(rim)
    return near


def snapshot(temporal: DataFrame, at: str, directed: bool = True) -> PropertyGraph:
    """Edges of (src, dst, w, valid_from, valid_to) that live at a time; null valid_to: for ever."""
    when = F.lit(at).cast("timestamp_ntz")
    live = temporal.where((F.col("valid_from") <= when) & (F.col("valid_to").isNull() | (F.col("valid_to") > when)))
    return PropertyGraph.of(None, live, directed)
