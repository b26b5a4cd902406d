"""Netting a batch of updates and applying it to a graph or an answer."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import PropertyGraph, UpdateBatch, last_of
from .store import held, local_rows


def oriented(updates: DataFrame, directed: bool) -> DataFrame:
    """Updates of undirected edges with src < dst, loops dropped."""
    if directed:
        return updates
    return updates.where("src <> dst").select("seq", "op", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "w", "label")


def net(graph: PropertyGraph, batch: UpdateBatch) -> DataFrame:
    """What the batch really changes: (op, src, dst, w, label, old_w), one row for each edge.

    Per edge the last operation wins. Deleting what is absent and inserting what
    is there with the same weight and label are no changes. An inserted edge that
    is there otherwise has op '~' and its old weight.
    """
    wanted = last_of(oriented(batch.edges, graph.directed), ["src", "dst"])
    if batch.vertices is not None:
        gone = last_of(batch.vertices, ["id"]).where("op = '-'").select("id")
        touched = graph.edges.join(gone.select(F.col("id").alias("src")), "src", "left_semi").union(graph.edges.join(gone.select(F.col("id").alias("dst")), "dst", "left_semi").select(*graph.edges.columns)).distinct()
        drop = touched.select(F.lit(0).cast("long").alias("seq"), F.lit("-").alias("op"), "src", "dst", "w", "label")
        wanted = drop.unionByName(wanted.join(gone.select(F.col("id").alias("src")), "src", "left_anti").join(gone.select(F.col("id").alias("dst")), "dst", "left_anti").join(drop.select("src", "dst"), ["src", "dst"], "left_anti").select(*drop.columns))
    n = local_rows(batch.edges)
    if n is not None and batch.vertices is None:
        wanted = held(wanted, "wanted", n)[0]
    e = graph.tables[1].near(wanted, "src") if graph.tables else graph.edges
    have = e.select("src", "dst", F.col("w").alias("old_w"), F.col("label").alias("old_label"), F.lit(True).alias("have"))
    if local_rows(wanted) is not None:
        have = F.broadcast(have.join(F.broadcast(wanted.select("src", "dst")), ["src", "dst"], "left_semi"))
    both = wanted.join(have, ["src", "dst"], "left")
    here = F.coalesce("have", F.lit(False))
    same = (F.col("w") == F.col("old_w")) & F.col("label").eqNullSafe(F.col("old_label"))
    op = F.when((F.col("op") == "-") & here, "-").when((F.col("op") == "+") & ~here, "+").when((F.col("op") == "+") & here & ~same, "~")
    return both.withColumn("op", op).where("op IS NOT NULL").select("op", "src", "dst", "w", "label", "old_w")


def apply_updates(graph: PropertyGraph, batch: UpdateBatch, change: DataFrame | None = None) -> PropertyGraph:
    """The graph after the batch; applying it twice is applying it once.

    End points of inserted edges become vertices; deleting a vertex deletes its
    edges, inserting one adds it alone. change: the netted batch, if known. A
    stored graph gets the changes as a log over its tables.
    """
    change = net(graph, batch) if change is None else change
    vertices = graph.vertices
    lone = F.lit(None).cast("string").alias("label")
    if graph.tables:
        nodes, out, into = graph.tables
        n = local_rows(change)
        ends = change.where("op = '+'").select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        if n is not None:
            ends = held(ends, "ends", 2 * n)[0]
        there = nodes.near(ends, "id").select("id")
        if n is not None:
            there = F.broadcast(there.join(F.broadcast(ends), "id", "left_semi"))
        new = ends.join(there, "id", "left_anti").select("id", lone, F.lit("+").alias("_op"))
        if batch.vertices is not None:
            named = last_of(batch.vertices, ["id"]).select(F.col("id").cast("long").alias("id"), F.col("label").cast("string").alias("label"), F.col("op").alias("_op"))
            new = named.unionByName(new.join(named.select("id"), "id", "left_anti"))
        log = change.select("src", "dst", "w", "label", F.when(F.col("op") == "-", "-").otherwise("+").alias("_op"))
        if not graph.directed:
            log = log.union(log.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "label", "_op"))
        out = out.over(log, "arcs-out")
        into = into.over(log, "arcs-in") if graph.directed else out
        new, n = held(new, "new-vertices", 0 if n is None else n)
        return PropertyGraph.of_tables(nodes.over(new, "vertices") if n else nodes, out, into, graph.directed)
    edges = graph.edges.join(change.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "w", "label").unionByName(change.where("op <> '-'").select("src", "dst", "w", "label"))
    if batch.vertices is not None:
        last = last_of(batch.vertices, ["id"])
        vertices = vertices.join(last.select("id"), "id", "left_anti").unionByName(last.where("op = '+'").select(F.col("id").cast("long").alias("id"), F.col("label").cast("string").alias("label")))
    ends = change.where("op = '+'").select(F.explode(F.array("src", "dst")).alias("id")).distinct().join(vertices, "id", "left_anti")
    return replace(graph, edges=edges, vertices=vertices.unionByName(ends.withColumn("label", lone)))


def apply_changes(state: DataFrame, changes: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """An old answer with changed rows merged in.

    changes: keys, and new_<value> for each value; all of them null: the row goes.
    """
    kept = state.join(changes.select(*keys), keys, "left_anti").select(*keys, *values)
    new = changes.select(*keys, *(F.col(f"new_{v}").alias(v) for v in values))
    return kept.unionByName(new.where(F.coalesce(*(F.col(v).cast("string") for v in values)).isNotNull()))


def difference(old: DataFrame, new: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """Rows that differ between two answers: keys, old_<value> and new_<value>."""
    a = old.select(*keys, *(F.col(v).alias(f"old_{v}") for v in values))
    b = new.select(*keys, *(F.col(v).alias(f"new_{v}") for v in values))
    unlike = None
    for v in values:
        d = ~F.col(f"old_{v}").eqNullSafe(F.col(f"new_{v}"))
        unlike = d if unlike is None else unlike | d
    return a.join(b, keys, "full").where(unlike)
