"""Local clustering coefficients of an undirected graph.

State: (v, deg, tri). The coefficient is 2 tri / (deg (deg - 1)), and 0 for a
degree below 2.
"""

from __future__ import annotations

import math
import time

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics
from deltafix.graph.delta import apply_updates, difference, net
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.graph.store import as_local, at, held, keyed, laid_over, local_rows
from deltafix.session import ship, written


def coefficient(deg, tri):
    return F.when(deg < 2, F.lit(0.0)).otherwise(F.lit(2.0) * tri / (deg * (deg - 1)))


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(edges.select(F.col("dst").alias("a"), F.col("src").alias("b")))


def _degrees(edges: DataFrame) -> DataFrame:
    return _both(edges).groupBy("a").agg(F.count("*").alias("deg"))


#: About so many edges meet in one task that counts triangles.
TILE_EDGES = 3_000_000
_WEDGES = 1 << 20


def _upward(edges: DataFrame) -> DataFrame:
    """(lo, hi): edges from the lower degree to the higher, so no vertex has more
    of them than the root of twice the edges."""
    deg = _degrees(edges)
    rank = lambda p: F.struct(F.col(f"{p}_deg"), F.col(p))
    both = edges.select("src", "dst").join(deg.select(F.col("a").alias("src"), F.col("deg").alias("src_deg")), "src").join(deg.select(F.col("a").alias("dst"), F.col("deg").alias("dst_deg")), "dst")
    up = rank("src") < rank("dst")
    return both.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("lo"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("hi"))


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c): each triangle once, by closing the wedges of `_upward` edges."""
    one = _upward(edges)
    wedge = one.select(F.col("lo").alias("a"), F.col("hi").alias("b")).join(one.select(F.col("lo").alias("a"), F.col("hi").alias("c")), "a").where("b < c")
    return wedge.join(edges.select(F.col("src").alias("b"), F.col("dst").alias("c")), ["b", "c"], "left_semi").select("a", "b", "c")


def tile_counts(lo: np.ndarray, hi: np.ndarray, group, tile: tuple[int, int, int]) -> tuple[np.ndarray, np.ndarray]:
    """(vertex, triangles) among some edges lo -> hi (without cycles), of the triangles
    whose corners' groups are the tile's. group: the groups of an array of vertices."""
    ids, flat = np.unique(np.concatenate([lo, hi]), return_inverse=True)
    n, at = len(ids), np.asarray(group(ids), np.int64)
    a, b = flat[: len(lo)], flat[len(lo) :]
    keys = np.sort(a.astype(np.int64) * n + b)
    a, b = keys // n, keys % n
    first = np.searchsorted(a, np.arange(n + 1))
    wide = (first[1:] - first[:-1])[b]  # wedges a -> b -> c of each edge
    ends = np.cumsum(wide)
    found = np.zeros(n, np.int64)
    begin = 0
    while begin < len(a):
        done = ends[begin - 1] if begin else 0
        stop = max(begin + 1, int(np.searchsorted(ends, done + _WEDGES, "right")))
        w = wide[begin:stop]
        edge = np.repeat(np.arange(begin, stop), w)
        c = b[np.repeat(first[b[begin:stop]], w) + np.arange(len(edge)) - np.repeat(np.cumsum(w) - w, w)]
        # the tile's groups, before the closing edge is looked for
        x, y = a[edge], b[edge]
        right = (np.sort(np.stack([at[x], at[y], at[c]]), axis=0) == np.array(tile)[:, None]).all(axis=0)
        x, y, c = x[right], y[right], c[right]
        want = x * n + c
        place = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
        hit = keys[place] == want
        for v in (x, y, c):
            found += np.bincount(v[hit], minlength=n)
        begin = stop
    some = found > 0
    return ids[some], found[some]


def _group(v, groups: int):
    """The group of a vertex: a mixed remainder, alike in Spark and numpy."""
    return (v % 1_000_003 * 7919 + v % 65_537) % groups


def triangle_counts(edges: DataFrame, tile_edges: int = TILE_EDGES) -> DataFrame:
    """(v, tri). Vertices are dealt to p groups, and each three groups meet in one
    task with the edges between them, so an edge is sent p times; wedges are not."""
    p = max(1, math.ceil(math.sqrt(6 * edges.count() / tile_edges)))
    ship(edges.sparkSession)
    # the closed form for columns; ids may be negative
    col = lambda c: F.pmod(F.pmod(F.col(c), F.lit(1_000_003)) * 7919 + F.pmod(F.col(c), F.lit(65_537)), F.lit(p)).cast("int")
    third = F.transform(F.sequence(F.lit(0), F.lit(p - 1)), lambda k: F.array_sort(F.array(col("lo"), col("hi"), k)))
    dealt = _upward(edges).select("lo", "hi", F.explode(third).alias("t")).select("lo", "hi", ((F.col("t")[0].cast("long") * p + F.col("t")[1]) * p + F.col("t")[2]).alias("tile"))

    def run(part: pd.DataFrame) -> pd.DataFrame:
        t = int(part["tile"].iloc[0])
        v, n = tile_counts(part["lo"].to_numpy(), part["hi"].to_numpy(), lambda ids: _group(ids, p), (t // (p * p), t // p % p, t % p))
        return pd.DataFrame({"v": v, "tri": n})

    return dealt.groupBy("tile").applyInPandas(run, "v long, tri long").groupBy("v").agg(F.sum("tri").alias("tri"))


def _counts(tri: DataFrame) -> DataFrame:
    return tri.select(F.explode(F.array("a", "b", "c")).alias("v")).groupBy("v").agg(F.count("*").alias("tri"))


def _intersections(edges: DataFrame) -> DataFrame:
    """Triangles of each vertex from intersected neighbour arrays (bounded degrees)."""
    near = _both(edges).groupBy("a").agg(F.collect_set("b").alias("near"))
    left, right = near.select(F.col("a").alias("src"), F.col("near").alias("n1")), near.select(F.col("a").alias("dst"), F.col("near").alias("n2"))
    common = edges.select("src", "dst").join(left, "src").join(right, "dst").select("src", "dst", F.size(F.array_intersect("n1", "n2")).alias("n"))
    # each triangle is seen from two edges at a vertex
    return common.select(F.explode(F.array("src", "dst")).alias("v"), "n").groupBy("v").agg((F.sum("n") / 2).cast("long").alias("tri"))


def _assembled(graph: PropertyGraph, tri: DataFrame) -> DataFrame:
    deg = _degrees(graph.edges).withColumnRenamed("a", "v")
    full = graph.vertices.select(F.col("id").alias("v")).join(deg, "v", "left").join(tri, "v", "left")
    return full.select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"), F.coalesce("tri", F.lit(0)).cast("long").alias("tri"))


def batch(graph: PropertyGraph, method: str = "join") -> FixpointResult:
    """method 'join' orients edges and closes wedges, in tiles; 'array_intersect' intersects neighbour arrays."""
    if graph.directed:
        raise ValueError("clustering coefficients are of undirected graphs; symmetrise it")
    if method not in ("join", "array_intersect"):
        raise ValueError(f"unknown method {method}")
    began = time.perf_counter()
    tri = triangle_counts(graph.edges) if method == "join" else _intersections(graph.edges)
    m = Metrics(rounds=1)
    rows = _assembled(graph, tri)
    state = keyed(rows, "lcc-state", ("v",)) if graph.tables else written(rows, "lcc-state")
    m.step_s = time.perf_counter() - began
    return FixpointResult(state, m)


def coefficients(result: FixpointResult | DataFrame) -> DataFrame:
    state = result if isinstance(result, DataFrame) else result.state
    return state.select("v", "deg", "tri", coefficient(F.col("deg"), F.col("tri")).alias("coef"))


def summary(result: FixpointResult | DataFrame) -> DataFrame:
    """Vertices, triangles, mean coefficient and transitivity."""
    c = coefficients(result)
    wedges = F.sum(F.col("deg") * (F.col("deg") - 1) / 2)
    return c.agg(F.count("*").alias("vertices"), (F.sum("tri") / 3).cast("long").alias("triangles"), F.round(F.avg("coef"), 9).alias("mean_coef"), F.round(F.sum("tri") / wedges, 9).alias("transitivity"))


def _touched(change: DataFrame) -> DataFrame:
    return change.where("op <> '~'").select(F.explode(F.array("src", "dst")).alias("a")).distinct()


def _held_near(graphs: list[PropertyGraph], ends: DataFrame) -> DataFrame | None:
    """(v): ends and their neighbours in stored graphs; None if they are too many to hold."""
    out = ends
    for g in graphs:
        out = out.union(g.out_arcs(ends).join(F.broadcast(ends.withColumnRenamed("v", "src")), "src", "left_semi").select(F.col("dst").alias("v")))
    out = held(out.distinct(), "lcc-scope", 0)[0]
    return out if local_rows(out) is not None else None


def _few(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, m: Metrics, began: float) -> FixpointResult | None:
    """`incremental` where a stored graph is touched in so few places that the rows
    around them can be held: reads by key, and nothing is rewritten. None otherwise."""
    change, n = held(net(graph, UpdateBatch.of(held(batch.edges, "batch", 0)[0])), "net", 0)
    if local_rows(change) is None:
        return None
    after = apply_updates(graph, batch, change)
    ends = held(_touched(change).withColumnRenamed("a", "v"), "ends", 2 * n)[0]
    near = _held_near([graph, after], ends)
    if near is None:
        return None
    m.scope_size = m.inspected_keys = local_rows(near)
    m.repair_s = time.perf_counter() - began
    mine = held(after.out_arcs(near).join(F.broadcast(near.withColumnRenamed("v", "src")), "src", "left_semi").select("src", "dst"), "lcc-arcs", 0)[0]
    if local_rows(mine) is None:
        return None
    reach = held(mine.select(F.col("dst").alias("v")).distinct(), "lcc-reach", local_rows(mine))[0]
    ask = F.broadcast(reach.withColumnRenamed("v", "src")), F.broadcast(reach.withColumnRenamed("v", "dst"))
    part = held(after.out_arcs(reach).join(ask[0], "src", "left_semi").join(ask[1], "dst", "left_semi").select("src", "dst"), "lcc-part", 0)[0]
    if local_rows(part) is None:
        return None
    by: tuple[dict[int, set[int]], dict[int, set[int]]] = {}, {}
    for arcs, where in zip((mine, part), by, strict=True):
        rows = arcs.toArrow()
        for a, b in zip(rows.column("src").to_pylist(), rows.column("dst").to_pylist(), strict=True):
            where.setdefault(a, set()).add(b)
    rows = []
    for v in near.toArrow().column("v").to_pylist():
        own = by[0].get(v, set())
        # each triangle is seen from both of its other corners
        rows.append((v, len(own), sum(len(own & by[1].get(b, set())) for b in own) // 2))
    table = pa.table({"v": pa.array([r[0] for r in rows], pa.int64()), "deg": pa.array([r[1] for r in rows], pa.int64()), "tri": pa.array([r[2] for r in rows], pa.int64()), "_op": ["+"] * len(rows)})
    fresh = as_local(old.state.sparkSession, table, "v long, deg long, tri long, _op string")
    state = laid_over(old.state, fresh, ("v",), "lcc-state") if rows else old.state
    then = held(at(old.state, near), "touched-rows", len(rows))[0] if rows else old.state.limit(0)
    changes = held(difference(then, fresh.select("v", "deg", "tri"), ["v"], ["deg", "tri"]), "changes", len(rows))[0]
    m.step_s = time.perf_counter() - began - m.repair_s
    return FixpointResult(state, m, changes=changes, graph=after)


def incremental(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> FixpointResult:
    """Counts again exactly the vertices whose degree or triangles may differ:
    the ends of changed edges, and their neighbours in either graph."""
    began = time.perf_counter()
    m = Metrics(rounds=1)
    if graph.tables and batch.vertices is None and getattr(old.state, "_keyed", None) is not None:
        few = _few(graph, old, batch, m, began)
        if few is not None:
            return few
    change = written(net(graph, batch), "net")
    after = apply_updates(graph, batch, change)
    if not after.tables:
        after = after.settled()
    ends = _touched(change)
    both = _both(graph.edges).union(_both(after.edges))
    near = written(ends.select(F.col("a").alias("v")).union(both.join(ends, "a", "left_semi").select(F.col("b").alias("v"))).distinct(), "lcc-scope")
    m.scope_size = near.count()
    m.repair_s = time.perf_counter() - began
    # triangles that have a corner in scope, each once: wedges open at the corner of
    # least degree, as in a batch run, over the edges that meet the scope or its neighbours
    arcs = _both(after.edges)
    mine = arcs.join(near.withColumnRenamed("v", "a"), "a", "left_semi")
    reach = written(mine.select("b").union(near).distinct().withColumnRenamed("b", "v"), "lcc-reach")
    part = after.edges.select("src", "dst").join(reach.withColumnRenamed("v", "src"), "src", "left_semi").join(reach.withColumnRenamed("v", "dst"), "dst", "left_semi")
    tri = _counts(triangles(part)).join(near, "v", "left_semi").withColumnRenamed("v", "a")
    deg = mine.groupBy("a").agg(F.count("*").alias("deg"))
    m.inspected_keys = m.scope_size
    redone = near.join(after.vertices.select(F.col("id").alias("v")), "v", "left_semi").join(deg.withColumnRenamed("a", "v"), "v", "left").join(tri.withColumnRenamed("a", "v"), "v", "left").select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"), F.coalesce("tri", F.lit(0)).cast("long").alias("tri"))
    return _finished(old, after, old.state.join(near, "v", "left_anti").unionByName(redone), m, began)


def _finished(old: FixpointResult, after: PropertyGraph, state: DataFrame, m: Metrics, began: float) -> FixpointResult:
    alive = after.vertices.select(F.col("id").alias("v"))
    lone = alive.join(state, "v", "left_anti").select("v", F.lit(0).cast("long").alias("deg"), F.lit(0).cast("long").alias("tri"))
    state = state.join(alive, "v", "left_semi").select("v", "deg", "tri").unionByName(lone)
    state = keyed(state, "lcc-state", ("v",)) if after.tables else written(state, "lcc-state")
    m.step_s = time.perf_counter() - began - m.repair_s
    return FixpointResult(state, m, changes=difference(old.state, state, ["v"], ["deg", "tri"]), graph=after)


def delta(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> FixpointResult:
    """Adds and takes off just the triangles that hold a changed edge. One that
    holds several is found from each of them and counted once."""
    began = time.perf_counter()
    netted = written(net(graph, batch), "net")
    change = netted.where("op <> '~'")
    after = apply_updates(graph, batch, netted)
    if not after.tables:
        after = after.settled()
    moved = None
    for op, edges, sign in (("-", graph.edges, -1), ("+", after.edges, 1)):
        mine = change.where(F.col("op") == op).select("src", "dst")
        arcs = _both(edges)
        third = mine.join(arcs.select(F.col("a").alias("src"), F.col("b").alias("c")), "src").join(arcs.select(F.col("a").alias("dst"), F.col("b").alias("c")), ["dst", "c"], "left_semi")
        sides = F.array_sort(F.array("src", "dst", "c"))
        tri = third.select(sides.alias("t")).distinct().select(F.explode("t").alias("v"), F.lit(sign).alias("tri"), F.lit(0).alias("deg"))
        deg = mine.select(F.explode(F.array("src", "dst")).alias("v"), F.lit(0).alias("tri"), F.lit(sign).alias("deg"))
        both = tri.unionByName(deg)
        moved = both if moved is None else moved.unionByName(both)
    sums = moved.groupBy("v").agg(F.sum("deg").alias("d"), F.sum("tri").alias("t"))
    full = old.state.join(sums, "v", "full").select("v", (F.coalesce("deg", F.lit(0)) + F.coalesce("d", F.lit(0))).cast("long").alias("deg"), (F.coalesce("tri", F.lit(0)) + F.coalesce("t", F.lit(0))).cast("long").alias("tri"))
    return _finished(old, after, full, Metrics(rounds=1), began)
