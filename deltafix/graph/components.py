"""Connected components of any edge table in few rounds, by star contraction.

Each round hangs the neighbours of a node on its least neighbour: first the
larger ones, then the smaller ones. Edges only ever shrink towards least nodes,
so nothing like a whole group is gathered anywhere: the least neighbour is a
grouped minimum (combined before the shuffle), the rewiring a join on the node.

Where the nodes fit a task, `merged` takes no rounds: each task keeps a spanning
forest of its edges, and forests are merged until one task holds the last.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from deltafix.session import discard, fresh_path, ship

#: Edges after which a task reduces what it holds to a forest.
HELD_EDGES = 1 << 21
#: Rows of forests that one task merges at last; more go by rounds.
FOREST_ROWS = 1 << 24


def _stars(both: DataFrame, least: DataFrame) -> DataFrame:
    return both.join(least, "u")


def _round(edges: DataFrame) -> DataFrame:
    """edges: u > v. The larger neighbours hang on the least one; then the others."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    large = _stars(both, least).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    down = large.groupBy("u").agg(F.min("v").alias("m"))
    joined = _stars(large, down)
    small = joined.where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(joined.select("u", F.col("m").alias("v")))
    return small.where("u > v").distinct()


def components(edges: DataFrame, a: str = "u", b: str = "v", max_rounds: int = 60) -> DataFrame:
    """(node, component): the least node that each node of `edges` reaches.

    Nodes are longs; edges have no direction. Nulls and loops are ignored; a node
    without edges is not in the result. It stops when a round changes no edge,
    which its count and a sum of hashes tell.
    """
    pair = edges.where(f"`{a}` IS NOT NULL AND `{b}` IS NOT NULL AND `{a}` <> `{b}`")
    now, before = _marked(pair.select(F.greatest(a, b).cast("long").alias("u"), F.least(a, b).cast("long").alias("v")).distinct())
    for _ in range(max_rounds):
        if not before[0]:
            break
        old, (now, mark) = now, _marked(_round(now))
        if mark == before:
            discard(old)
            break
        discard(old)
        before = mark
    else:
        raise RuntimeError(f"components: not stable after {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", "v")).distinct()


def _marked(edges: DataFrame) -> tuple[DataFrame, tuple[int, int]]:
    """Edges as a written table; their number and a sum of hashes, from the writing job."""
    seen, spark = Observation(), edges.sparkSession
    path = fresh_path(spark, "edges")
    h = F.sum(F.pmod(F.xxhash64("u", "v"), F.lit(1 << 31)))
    edges.observe(seen, F.count(F.lit(1)).alias("n"), F.coalesce(h, F.lit(0)).alias("h")).write.parquet(path)
    out = spark.read.schema("u long, v long").parquet(path)
    out._deltafix_path = path
    return out, (seen.get["n"], seen.get["h"])


def least_reached(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of some edges, and the least node that each reaches over them."""
    nodes, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    root = np.arange(len(nodes))
    while True:
        a, b = root[a], root[b]
        apart = a != b
        if not apart.any():
            return nodes, nodes[root]
        a, b = a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while True:
            up = root[root]
            if (up == root).all():
                break
            root = up


def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(u, v): the nodes of a task's edges that are not the least they reach, and that one."""
    held: list[np.ndarray] = []
    rows = kept = 0

    def reduced() -> None:
        nonlocal rows, kept
        u, v = np.concatenate([x[0] for x in held]), np.concatenate([x[1] for x in held])
        held.clear()
        nodes, least = least_reached(u, v)
        other = nodes != least
        held.append(np.stack([nodes[other], least[other]]))
        rows = kept = held[0].shape[1]

    for b in batches:
        held.append(np.stack([b.column(0).to_numpy(), b.column(1).to_numpy()]))
        rows += b.num_rows
        if rows >= kept + HELD_EDGES:
            reduced()
    if rows:
        reduced()
        for at in range(0, rows, HELD_EDGES):
            part = held[0][:, at : at + HELD_EDGES]
            yield pa.RecordBatch.from_arrays([pa.array(part[0]), pa.array(part[1])], ["u", "v"])


def merged(edges: DataFrame, a: str = "u", b: str = "v") -> DataFrame:
    """As `components`, by forests of tasks instead of rounds as long as those shrink to
    what a task holds; a forest joins what its edges join, so rounds may take over."""
    spark = edges.sparkSession
    ship(spark)
    pair = edges.where(f"`{a}` IS NOT NULL AND `{b}` IS NOT NULL AND `{a}` <> `{b}`").select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v"))
    now, (rows, _) = _marked(pair.mapInArrow(_forests, "u long, v long"))
    tasks = now.rdd.getNumPartitions() if rows else 1
    while tasks > 1:
        few = 1 if rows <= FOREST_ROWS else min(tasks - 1, max(2, rows // (2 * HELD_EDGES)))
        old, before, (now, (rows, _)) = now, rows, _marked(now.repartition(few).mapInArrow(_forests, "u long, v long"))
        discard(old)
        tasks = few
        if few > 1 and rows > before * 2 // 3:
            return components(now)
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", "v").distinct())
