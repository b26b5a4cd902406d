"""Dynamic algorithms made by hand for each problem, from textbook knowledge.

They give the same answers as the deduced ones and serve for comparison.
"""

from __future__ import annotations

import time
from collections import deque
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics, counted, run_fixpoint
from deltafix.functions.prefix import running_total
from deltafix.graph.components import components
from deltafix.graph.delta import apply_updates, net, oriented
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import dfs, lcc, sim, sssp
from deltafix.session import ship, written


def sssp_unit(graph: PropertyGraph, old: FixpointResult, unit: UpdateBatch, sources: DataFrame) -> FixpointResult:
    """One update, on the DAG of tight arcs. A deletion peels vertices that no
    tight arc enters any more, and settles them again from their rim; an
    insertion spreads decreases from its head."""
    spec, m = sssp.spec(sources), Metrics()
    change = written(net(graph, unit), "net")
    after = apply_updates(graph, unit)
    after = after.with_edges(written(after.edges, "edges"))
    tight = written(spec.contributors(after, old.state), "tight")  # support that is left
    settled = old.state.join(sources.select("qid", F.col("src").alias("v")), ["qid", "v"], "left_anti")
    heads = spec.seeds(after, old.state, change)
    rim, n = counted(settled.join(heads, ["qid", "v"], "left_semi").join(tight, ["qid", "v"], "left_anti").select("qid", "v"), "peeled")
    peeled = rim
    while n:
        m.passes += 1
        m.inspected_keys += n
        fed = tight.join(rim.select("qid", F.col("v").alias("by_v")), ["qid", "by_v"], "left_semi").select("qid", "v").distinct()
        alive = tight.join(peeled.select("qid", F.col("v").alias("by_v")), ["qid", "by_v"], "left_anti").select("qid", "v")
        rim, n = counted(fed.join(alive, ["qid", "v"], "left_anti").join(peeled, ["qid", "v"], "left_anti"), "peeled")
        if n:
            peeled = peeled.union(rim)
    base = written(old.state.join(peeled, ["qid", "v"], "left_anti"), "unpeeled")
    out = run_fixpoint(spec, after, base, peeled.union(heads).distinct(), metrics=m)
    out.state = written(out.state, "sssp-state")
    return out


def sssp_batch(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, sources: DataFrame) -> FixpointResult:
    """A batch, on one shortest-path tree: subtrees below broken tree arcs are cut
    at once and settled again from their rim, together with the insertions."""
    spec, m = sssp.spec(sources), Metrics()
    change = written(net(graph, batch), "net")
    after = apply_updates(graph, batch)
    after = after.with_edges(written(after.edges, "edges"))
    tree = written(sssp.parents(graph, old.state, sources).select("qid", "v", "parent"), "tree")
    worse = change.where("op = '-' OR (op = '~' AND w > old_w)")
    broken = [(F.col("src"), F.col("dst"))] + ([] if graph.directed else [(F.col("dst"), F.col("src"))])
    arcs = None
    for a, b in broken:
        one = worse.select(a.alias("parent"), b.alias("v"))
        arcs = one if arcs is None else arcs.union(one)
    # a vertex with no anchor of earlier order (all its anchors are ties) has no tree arc: cut with its heads
    loose = tree.where("parent IS NULL").join(sources.select("qid", F.col("src").alias("v")), ["qid", "v"], "left_anti").select("qid", "v")
    rim, n = counted(tree.join(arcs, ["parent", "v"], "left_semi").select("qid", "v").union(loose).distinct(), "cut")
    cut = rim
    while n:
        m.passes += 1
        m.inspected_keys += n
        rim, n = counted(tree.join(rim.select("qid", F.col("v").alias("parent")), ["qid", "parent"], "left_semi").select("qid", "v").join(cut, ["qid", "v"], "left_anti"), "cut")
        if n:
            cut = cut.union(rim)
    base = written(old.state.join(cut, ["qid", "v"], "left_anti"), "uncut")
    scope = cut.union(spec.seeds(after, old.state, change)).distinct()
    out = run_fixpoint(spec, after, base, scope, metrics=m)
    out.state = written(out.state, "sssp-state")
    return out


class LevelForest:
    """Fully dynamic connectivity: every edge has a level, and spanning forests of
    the edges at each level or above. Deleting a tree edge searches a replacement
    from the smaller side, whose edges it lifts one level as they fail.

    Every vertex knows its tree at level 0 by a name, so an insertion looks at two
    names; joined or cut trees give the smaller side a name. Both sides of a cut are
    searched in turn until the smaller is whole, so the larger one is never walked.
    """

    def __init__(self):
        self.level: dict[tuple[int, int], int] = {}
        self.tree: list[dict[int, set[int]]] = [{}]
        self.rest: list[dict[int, set[int]]] = [{}]
        self.name: dict[int, int] = {}
        self.size: dict[int, int] = {}
        self.names = 0

    @staticmethod
    def _key(a: int, b: int) -> tuple[int, int]:
        return (a, b) if a < b else (b, a)

    def _put(self, where: list[dict[int, set[int]]], k: int, a: int, b: int) -> None:
        while len(where) <= k:
            where.append({})
        where[k].setdefault(a, set()).add(b)
        where[k].setdefault(b, set()).add(a)

    @staticmethod
    def _drop(where: list[dict[int, set[int]]], k: int, a: int, b: int) -> None:
        where[k][a].discard(b)
        where[k][b].discard(a)

    def _walk(self, a: int, level: int):
        """The vertices of the tree of `a` at a level (over tree edges of that level
        or above), one by one; None for an edge that leads back."""
        seen, queue = {a}, deque([a])
        yield a
        while queue:
            v = queue.popleft()
            for k in range(level, len(self.tree)):
                for x in self.tree[k].get(v, ()):
                    if x in seen:
                        yield None
                    else:
                        seen.add(x)
                        queue.append(x)
                        yield x

    def side(self, a: int, level: int) -> set[int]:
        return {x for x in self._walk(a, level) if x is not None}

    def smaller(self, a: int, b: int, level: int) -> set[int]:
        """Of the trees of two vertices that aren't in one tree, the one walked through first."""
        walks = [(self._walk(a, level), set()), (self._walk(b, level), set())]
        done = object()
        while True:
            for walk, seen in walks:
                x = next(walk, done)
                if x is done:
                    return seen
                if x is not None:
                    seen.add(x)

    def _named(self, v: int) -> int:
        n = self.name.get(v)
        if n is None:
            n = self.name[v] = self._new(1)
        return n

    def _new(self, size: int) -> int:
        self.names += 1
        self.size[self.names] = size
        return self.names

    def insert(self, a: int, b: int) -> None:
        if a == b or self._key(a, b) in self.level:
            return
        self.level[self._key(a, b)] = 0
        x, y = self._named(a), self._named(b)
        if x == y:
            self._put(self.rest, 0, a, b)
            return
        if self.size[x] > self.size[y]:
            a, b, x, y = b, a, y, x
        for v in self.side(a, 0):
            self.name[v] = y
        self.size[y] += self.size.pop(x)
        self._put(self.tree, 0, a, b)

    def delete(self, a: int, b: int) -> None:
        k = self.level.pop(self._key(a, b), None)
        if k is None:
            return
        if k < len(self.rest) and b in self.rest[k].get(a, ()):
            self._drop(self.rest, k, a, b)
            return
        self._drop(self.tree, k, a, b)
        small: set[int] = set()
        for level in range(k, -1, -1):
            small = self.smaller(a, b, level)
            for v in small:  # tree edges of the smaller side go up
                for u in list(self.tree[level].get(v, ())) if level < len(self.tree) else ():
                    if u in small:
                        self._drop(self.tree, level, v, u)
                        self._put(self.tree, level + 1, v, u)
                        self.level[self._key(v, u)] = level + 1
            for v in small:
                for u in list(self.rest[level].get(v, ())) if level < len(self.rest) else ():
                    self._drop(self.rest, level, v, u)
                    if u in small:
                        self._put(self.rest, level + 1, v, u)
                        self.level[self._key(v, u)] = level + 1
                    else:
                        self._put(self.tree, level, v, u)
                        return
        self.size[self._named(a)] -= len(small)
        fresh = self._new(len(small))
        for v in small:
            self.name[v] = fresh


def cc(graph: PropertyGraph, batch: UpdateBatch) -> DataFrame:
    """(v, cid) after the batch, each update on its own. What the old edges and
    the updates connect is independent of the rest: one task holds such a group,
    with its forests, as the algorithm keeps them in memory."""
    ship(graph.edges.sparkSession)
    changes = batch.edges.where("src <> dst").select("seq", "op", F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    every = graph.edges.select(F.lit(-1).cast("long").alias("seq"), F.lit("+").alias("op"), "src", "dst").unionByName(changes)
    group = components(every.select("src", "dst").distinct(), "src", "dst")
    rows = every.join(group.select(F.col("node").alias("src"), "component"), "src")

    def run(part: pd.DataFrame) -> pd.DataFrame:
        f = LevelForest()
        part = part.sort_values(["seq", "src", "dst"])
        for op, a, b in zip(part["op"], part["src"].tolist(), part["dst"].tolist(), strict=True):
            (f.insert if op == "+" else f.delete)(a, b)
        out: dict[int, int] = {}
        for v in sorted({*part["src"].tolist(), *part["dst"].tolist()}):
            if v not in out:
                out.update(dict.fromkeys(f.side(v, 0), v))
        return pd.DataFrame({"v": list(out), "cid": list(out.values())})

    found = rows.groupBy("component").applyInPandas(run, "v long, cid long")
    ends = apply_updates(graph, batch).vertices.select(F.col("id").alias("v"))
    return ends.join(found, "v", "left").select("v", F.coalesce("cid", "v").alias("cid"))


def sim_matcher(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, pattern: sim.Pattern) -> FixpointResult:
    """Matches and candidates apart. Deletions run the counters from their tails;
    insertions take back all candidates (pairs of equal label that do not match)
    from which candidates lead to an inserted arc, and solve those as a whole."""
    spec, m = sim.SimSpec(pattern), Metrics()
    change = written(net(graph, batch), "net")
    after = apply_updates(graph, batch)
    after = after.with_edges(written(after.edges, "edges"))
    false = old.state.where("x = 0").select("v", "u")
    seeds = written(spec.seeds(after, old.state, change), "seeds")
    tails = change.where("op <> '-'").select(F.col("src").alias("v")).distinct()
    rim, n = counted(false.join(tails, "v", "left_semi"), "candidates")
    back = rim
    while n:
        m.passes += 1
        m.inspected_keys += n
        rim, n = counted(spec.readers(after, rim).join(false, ["v", "u"], "left_semi").join(back, ["v", "u"], "left_anti"), "candidates")
        if n:
            back = back.union(rim)
    back = written(back, "candidates-all")
    raised = back.select("v", "u", F.lit(1).cast("long").alias("x"), F.lit(0).cast("long").alias("ts"))
    fresh = spec.initial(after).join(old.state, ["v", "u"], "left_anti").withColumn("ts", F.lit(0).cast("long"))
    base = written(old.state.join(back, ["v", "u"], "left_anti").select("v", "u", "x", "ts").unionByName(raised).unionByName(fresh), "sim-base")
    out = run_fixpoint(spec, after, base, seeds.union(back).union(fresh.select("v", "u")).distinct(), clock=old.clock, metrics=m)
    out.state = written(out.state, "sim-state")
    return out


def _meeting_tick(state: DataFrame, change: DataFrame) -> DataFrame:
    """(cid, tick): where the lowest common ancestor of a changed arc's ends is entered."""
    ends = change.where("src <> dst")
    a = state.select("cid", F.col("v").alias("src"), F.col("first").alias("a1"), F.col("last").alias("a2"))
    b = state.select(F.col("v").alias("dst"), F.col("first").alias("b1"), F.col("last").alias("b2"))
    both = ends.join(a, "src").join(b, "dst").select("cid", "src", "dst", F.least("a1", "b1").alias("low"), F.greatest("a2", "b2").alias("high"))
    over = state.select("cid", "first", "last")
    met = both.join(over, "cid").where("first <= low AND last >= high").groupBy("cid", "src", "dst").agg(F.max("first").alias("tick"))
    # ends under different roots meet above them all
    none = both.join(met, ["cid", "src", "dst"], "left_anti").select("cid", F.lit(1).cast("long").alias("tick"))
    return met.select("cid", "tick").unionByName(none).groupBy("cid").agg(F.min("tick").alias("tick"))


def dfs_subtree(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> FixpointResult:
    """Searches again from where the changed arcs' ends meet in the forest."""
    return dfs.incremental(graph, old, batch, start=_meeting_tick)


def _placed(stream: DataFrame) -> DataFrame:
    """The stream with `at`: a place for each operation, in order of seq and ends."""
    seqs = stream.groupBy("seq").agg(F.count("*").alias("n"))
    within = F.row_number().over(Window.partitionBy("seq").orderBy("src", "dst", "op"))
    return stream.withColumn("_i", within).join(running_total(seqs, "seq", "n", "before"), "seq").select((F.col("before") + F.col("_i") - 1).cast("long").alias("at"), "op", "src", "dst")


def _lives(graph: PropertyGraph, stream: DataFrame) -> DataFrame:
    """(src, dst, born, dies): from which place of the stream to which an edge is
    there, as far as an end of a streamed edge touches it; born -1: from before the
    stream; dies null: to its end."""
    ends = stream.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    near = graph.edges.select("src", "dst")
    met = near.join(ends.withColumnRenamed("v", "src"), "src", "left_semi").unionByName(near.join(ends.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst")).distinct()
    rows = met.select(F.lit(-1).cast("long").alias("at"), F.lit("+").alias("op"), "src", "dst").unionByName(stream.select("at", "op", "src", "dst"))
    w = Window.partitionBy("src", "dst").orderBy("at")
    before = F.coalesce(F.lag("op").over(w), F.lit("-"))
    turns = rows.withColumn("_was", before).where("op <> _was").withColumn("dies", F.lead("at").over(w))
    return turns.where("op = '+'").select("src", "dst", F.col("at").alias("born"), "dies")


def lcc_stream(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, sketch: int | None = None) -> FixpointResult:
    """Each edge of the stream meets the graph as it is at that place of the stream:
    the neighbours that its ends share gain or lose a triangle, and so do the ends.
    That is told by how long edges live, so all places are looked at together. With
    `sketch` (a number of bits) the shared ones are found in bitmaps of hashed
    neighbours instead, which also takes in neighbours that collide; compare with an
    exact run for the error."""
    began = time.perf_counter()
    stream = written(oriented(batch.edges, False).select("seq", "op", "src", "dst"), "stream")
    # places in the stream; what an operation finds done already changes nothing
    placed = written(_placed(stream), "places")
    lives = written(_lives(graph, placed), "lives")
    ins = lives.where("born >= 0").select(F.col("born").alias("at"), F.lit(1).alias("sign"), "src", "dst")
    outs = lives.where("dies IS NOT NULL").select(F.col("dies").alias("at"), F.lit(-1).alias("sign"), "src", "dst")
    turns = written(ins.unionByName(outs), "turns")
    arcs = lives.select(F.col("src").alias("a"), F.col("dst").alias("b"), "born", "dies").union(lives.select(F.col("dst").alias("a"), F.col("src").alias("b"), "born", "dies"))

    def beside(end: str) -> DataFrame:
        """(at, sign, src, dst, b): neighbours that an end has just then, the edge itself apart."""
        there = turns.join(arcs.withColumnRenamed("a", end), end).where("born < at AND (dies IS NULL OR dies >= at)")
        return there.where("b <> src AND b <> dst").select("at", "sign", "src", "dst", "b")

    left, right = beside("src"), beside("dst")
    if sketch:
        slot = F.pmod(F.xxhash64("b"), F.lit(sketch))
        # the bitmap of the second end holds the first one while the edge is there
        own = turns.where("sign = -1").select("at", F.pmod(F.xxhash64("src"), F.lit(sketch)).alias("slot"))
        slots = right.select("at", slot.alias("slot")).unionByName(own).distinct()
        shared = left.withColumn("slot", slot).join(slots, ["at", "slot"], "left_semi").select("at", "sign", "src", "dst", "b")
    else:
        shared = left.join(right.select("at", "b"), ["at", "b"], "left_semi").select("at", "sign", "src", "dst", "b")
    gained = shared.select(F.explode(F.array("b", "src", "dst")).alias("v"), F.lit(0).alias("d"), F.col("sign").alias("t"))
    ends = turns.select(F.explode(F.array("src", "dst")).alias("v"), F.col("sign").alias("d"), F.lit(0).alias("t"))
    sums = gained.unionByName(ends).groupBy("v").agg(F.sum("d").alias("d"), F.sum("t").alias("t"))
    after = apply_updates(graph, batch)
    # ends of an edge that came and went again stay vertices
    met = ins.select(F.explode(F.array("src", "dst")).alias("id")).distinct().join(after.vertices, "id", "left_anti")
    after = replace(after, vertices=after.vertices.unionByName(met.withColumn("label", F.lit(None).cast("string")))).settled()
    full = old.state.join(sums, "v", "full").select("v", (F.coalesce("deg", F.lit(0)) + F.coalesce("d", F.lit(0))).cast("long").alias("deg"), (F.coalesce("tri", F.lit(0)) + F.coalesce("t", F.lit(0))).cast("long").alias("tri"))
    return lcc._finished(old, after, full, Metrics(rounds=1), began)
