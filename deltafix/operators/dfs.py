"""Depth-first search forests of directed graphs.

`canonical` visits roots and neighbours in ascending id (or by a given rank), so
the answer is unique. Weakly connected components are independent and run in
parallel, one task each; within one the order is sequential. A vertex has the
ticks at which it is entered and left, numbered from 1 in its component; the
global interval adds the ticks of the components before it.

State: (cid, v, first, last, parent), parent -1 at roots.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics
from deltafix.functions.prefix import running_total
from deltafix.graph.components import merged
from deltafix.graph.delta import apply_updates, difference, net
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.graph.store import as_local, held, local_rows
from deltafix.session import ship, written

ROOT = -1
#: Rows after which a task passes on what it has.
OUT_ROWS = 100_000
#: Rows of a component from which it is held in arrays and not in Python objects.
LARGE = 20_000
STATE = "cid long, v long, first long, last long, parent long"


def search(near: dict[int, list[int]], roots: list[int], kept: dict[int, tuple[int, int, int]] | None = None, tick: int = 1) -> dict[int, list[int]]:
    """Intervals and parents of all roots and what they reach.

    kept: (first, last, parent) of an earlier search; what it entered before
    `tick` stays, and the search resumes with those still open then.
    """
    out: dict[int, list[int]] = {}
    stack = []
    for v, (first, last, parent) in sorted((kept or {}).items(), key=lambda x: x[1]):
        if first < tick:
            out[v] = [first, last, parent]
            if last >= tick:
                stack.append((v, iter(near.get(v, ()))))
    now = tick - 1
    waiting = iter(roots)
    while True:
        if not stack:
            root = next((r for r in waiting if r not in out), None)
            if root is None:
                return out
            now += 1
            out[root] = [now, 0, ROOT]
            stack.append((root, iter(near.get(root, ()))))
        v, it = stack[-1]
        child = next((x for x in it if x not in out), None)
        now += 1
        if child is None:
            out[v][1] = now
            stack.pop()
        else:
            out[child] = [now, 0, v]
            stack.append((child, iter(near.get(child, ()))))


def weak(graph: PropertyGraph, few: bool = False) -> DataFrame:
    """(v, cid): the least vertex of each weakly connected component. few: there are
    probably few arcs; as long as they can be held, that takes no rounds."""
    arcs = graph.edges.select("src", "dst")
    held_arcs = held(arcs, "weak", 0)[0] if few else arcs
    if local_rows(held_arcs) is None:
        named = merged(held_arcs, "src", "dst")
    else:
        rows = held_arcs.toArrow()
        root: dict[int, int] = {}

        def find(x: int) -> int:
            while root.setdefault(x, x) != x:
                root[x] = x = root[root[x]]
            return x

        for a, b in zip(rows.column("src").to_pylist(), rows.column("dst").to_pylist(), strict=True):
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
        nodes = list(root)
        table = pa.table({"node": pa.array(nodes, pa.int64()), "component": pa.array([find(x) for x in nodes], pa.int64())})
        named = as_local(arcs.sparkSession, table, "node long, component long")
    return graph.vertices.select(F.col("id").alias("v")).join(named, F.col("v") == F.col("node"), "left").select("v", F.coalesce("component", "v").alias("cid"))


def _adjacent(graph: PropertyGraph, rank: DataFrame | None = None) -> DataFrame:
    """(v, near): out-neighbours in the order in which they are scanned."""
    e = graph.edges.select(F.col("src").alias("v"), "dst").where("v <> dst")
    if rank is None:
        return e.groupBy("v").agg(F.sort_array(F.collect_list("dst")).alias("near"))
    pairs = e.join(rank.select("v", "dst", "rank"), ["v", "dst"], "left")
    listed = F.sort_array(F.collect_list(F.struct(F.coalesce("rank", F.lit(1 << 40)).alias("rank"), "dst")))
    return pairs.groupBy("v").agg(F.transform(listed, lambda x: x["dst"]).alias("near"))


class Large:
    """A component in arrays: `v` its vertices in ascending order, whose places stand for
    them from there on, `rows` their other columns, and their neighbours by place."""

    def __init__(self, batches: list[pa.RecordBatch]):
        self.rows = pa.Table.from_batches(batches)
        self.v = self.rows.column("v").to_numpy()
        n = len(self.v)
        self.dst: list[np.ndarray] = []
        self.part, self.start, self.end = np.zeros(n, np.int32), np.zeros(n, np.int32), np.zeros(n, np.int32)

    def places(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of vertices, and which of them are here."""
        at = np.minimum(np.searchsorted(self.v, v), len(self.v) - 1)
        return at, self.v[at] == v

    def add(self, b: pa.RecordBatch) -> None:
        """Rows of v and its neighbours; some may not be here."""
        at = self.places(b.column("v").to_numpy())[0]
        near = b.column("near")
        off = near.offsets.to_numpy()
        dst, here = self.places(near.flatten().to_numpy())
        kept = np.concatenate([[0], np.cumsum(here)])[off - off[0]]
        self.part[at], self.start[at], self.end[at] = len(self.dst), kept[:-1], kept[1:]
        self.dst.append(dst[here].astype(np.int32))

    def near(self, i: int) -> np.ndarray | tuple:
        a, b = self.start[i], self.end[i]
        return self.dst[self.part[i]][a:b] if b > a else ()

    def floats(self, name: str) -> np.ndarray:
        """A column with nan for null."""
        return self.rows.column(name).cast(pa.float64()).to_numpy()

    def lists(self, name: str) -> Iterator[tuple[int, list[int]]]:
        """(place, list) of the rows where a column has one."""
        column = self.rows.column(name)
        some = np.flatnonzero(column.is_valid().to_numpy())
        return zip(some.tolist(), column.take(pa.array(some)).to_pylist(), strict=True)


def _by_component(rows: DataFrame, run: Callable[[dict[str, list]], dict[int, list]], large: Callable[[Large], tuple], schema: str) -> DataFrame:
    """`run` on the rows of each component (by cid), given as lists by column; it gives
    v -> [first, last, parent]. A task takes many components: most are tiny, and a
    Python group for each would cost more than its search. One of at least `LARGE` rows
    goes to `large` in arrays, which gives (first, last, parent) of its vertices; their
    neighbours come after its other rows, so they are numbered as they come."""
    ship(rows.sparkSession)
    names = rows.columns
    kind = pa.float64() if "double" in schema else pa.int64()
    kinds = [pa.int64(), pa.int64(), kind, kind, pa.int64()]
    fields = ["cid", "v", "first", "last", "parent"]

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cid: int | None = None
        parts: list[pa.RecordBatch] = []  # of the component that may go on
        size, whole = 0, None  # its vertices and arcs; itself, once it is large and arcs come
        done: list[tuple] = []

        def mere(b: pa.RecordBatch) -> int:
            """How many rows stand before those of neighbours."""
            return b.num_rows - int(np.count_nonzero(b.column("_near").to_numpy(zero_copy_only=False)))

        def listed(some: list[pa.RecordBatch]) -> dict[str, list]:
            out: dict[str, list] = {c: [] for c in names}
            heads: dict[int, list[int]] = {}
            for b in some:
                at = mere(b)
                for c in names:
                    if c != "near":
                        out[c] += b.column(c).slice(0, at).to_pylist()
                heads.update(zip(b.column("v").slice(at).to_pylist(), b.column("near").slice(at).to_pylist(), strict=True))
            out["near"] = [heads.get(v) for v in out["v"]]
            return out

        def finish(some: dict[str, list]) -> None:
            cid = some["cid"][0]
            done.extend((cid, v, *x) for v, x in run(some).items())

        def packed() -> pa.RecordBatch:
            out = [pa.array(c, k) for c, k in zip(zip(*done, strict=True), kinds, strict=True)]
            done.clear()
            return pa.RecordBatch.from_arrays(out, fields)

        def ended() -> Iterator[pa.RecordBatch]:
            nonlocal parts, size, whole
            if whole is None and size < LARGE:
                if parts:
                    finish(listed(parts))
            else:
                whole = Large(parts) if whole is None else whole
                first, last, parent = large(whole)
                for at in range(0, len(whole.v), OUT_ROWS):
                    cut = slice(at, at + OUT_ROWS)
                    n = len(whole.v[cut])
                    out = [np.full(n, cid), whole.v[cut], first[cut], last[cut], parent[cut]]
                    yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(out, kinds, strict=True)], fields)
            parts, size, whole = [], 0, None

        def take(b: pa.RecordBatch) -> None:
            nonlocal size, whole
            at = mere(b)
            size += at + len(b.column("near").slice(at).flatten())
            if size < LARGE or whole is None and at == b.num_rows:
                parts.append(b)
                return
            if whole is None:
                # its vertices are all here; what came of neighbours was below `LARGE`
                early = [(p, mere(p)) for p in parts]
                whole = Large([p.slice(0, n) for p, n in early] + [b.slice(0, at)])
                for p, n in early:
                    if n < p.num_rows:
                        whole.add(p.slice(n))
                parts.clear()
            if at < b.num_rows:
                whole.add(b.slice(at))

        for b in batches:
            cids = b.column("cid").to_numpy()
            cuts = np.flatnonzero(cids[1:] != cids[:-1]) + 1
            head = int(cuts[0]) if len(cuts) else b.num_rows
            if cid is not None and cids[0] != cid:
                yield from ended()
            cid = int(cids[0])
            take(b.slice(0, head))
            if len(cuts):
                yield from ended()
                tail = int(cuts[-1])
                if tail > head:
                    # whole components, mostly tiny: as lists all at once
                    part = {c: b.column(c).slice(head, tail - head).to_pylist() for c in [*names, "_near"]}
                    edge = [0, *(cuts[1:] - head).tolist()]
                    for x, y in zip(edge, edge[1:], strict=False):
                        z = x + 1
                        while z < y and not part["_near"][z]:
                            z += 1
                        some = {c: part[c][x:z] for c in names}
                        if y > z:
                            heads = dict(zip(part["v"][z:y], part["near"][z:y], strict=True))
                            some["near"] = [heads.get(v) for v in some["v"]]
                        finish(some)
                cid = int(cids[tail])
                take(b.slice(tail))
            if len(done) >= OUT_ROWS:
                yield packed()
        yield from ended()
        if done:
            yield packed()

    # a vertex's neighbours are a row of their own behind all the vertices of its component
    twice = rows.withColumn("_near", F.explode(F.array(F.lit(False), F.lit(True)))).where("NOT _near OR near IS NOT NULL")
    only = [F.when(F.col("_near") == F.lit(c == "near"), F.col(c)).alias(c) if c not in ("cid", "v") else F.col(c) for c in names]
    return twice.select(*only, "_near").repartition("cid").sortWithinPartitions("cid", "_near", "v").mapInArrow(each, schema)


def _open(x: np.ndarray | tuple, test: np.ndarray) -> list[int]:
    """Of some places those where a test holds."""
    return x[test[x]].tolist() if len(x) else []


def _searched(whole: Large) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """`search` of a large component."""
    n = len(whole.v)
    first, last, parent = np.zeros(n, np.int64), np.zeros(n, np.int64), np.full(n, ROOT, np.int64)
    free = np.ones(n, bool)
    now, stack = 0, []
    if "tick" in whole.rows.column_names and not whole.rows.column("tick").null_count and not whole.rows.column("first").null_count:
        tick = int(whole.rows.column("tick")[0].as_py())
        a, b, p = (whole.rows.column(c).to_numpy() for c in ("first", "last", "parent"))
        kept = a < tick
        first[kept], last[kept], parent[kept] = a[kept], b[kept], p[kept]
        free[kept] = False
        now = tick - 1
        going = np.flatnonzero(kept & (b >= tick))
        stack = [(int(v), iter(_open(whole.near(v), free))) for v in going[np.argsort(a[going])]]
    first_, last_, parent_, free_ = memoryview(first), memoryview(last), memoryview(parent), memoryview(free)
    ids = whole.v
    root = 0
    while True:
        if not stack:
            while root < n and not free_[root]:
                root += 1
            if root == n:
                return first, last, parent
            now += 1
            first_[root], free_[root] = now, False
            stack.append((root, iter(_open(whole.near(root), free))))
        v, it = stack[-1]
        for child in it:
            if free_[child]:
                break
        else:
            now += 1
            last_[v] = now
            stack.pop()
            continue
        now += 1
        first_[child], free_[child], parent_[child] = now, False, ids[v]
        stack.append((child, iter(_open(whole.near(child), free))))


def _forest(rows: DataFrame) -> DataFrame:
    """rows: (cid, v, near) and perhaps (first, last, parent, tick)."""

    def run(part: dict[str, list]) -> dict[int, list]:
        if len(part["v"]) == 1:
            return {part["v"][0]: [1, 2, ROOT]}
        near = {v: n for v, n in zip(part["v"], part["near"], strict=True) if n is not None}
        kept, tick = None, 1
        if "tick" in part and None not in part["tick"] and None not in part["first"]:
            tick = part["tick"][0]
            kept = {v: (a, b, p) for v, a, b, p in zip(part["v"], part["first"], part["last"], part["parent"], strict=True)}
        return search(near, sorted(part["v"]), kept, tick)

    return _by_component(rows, run, _searched, STATE)


def batch(graph: PropertyGraph, rank: DataFrame | None = None) -> FixpointResult:
    """rank: (v, dst, rank) for another order of neighbours than by id."""
    began = time.perf_counter()
    rows = weak(graph).join(_adjacent(graph, rank), "v", "left").select("cid", "v", "near")
    state = written(_forest(rows), "dfs-state")
    return FixpointResult(state, Metrics(rounds=1, step_s=time.perf_counter() - began))


def intervals(result: FixpointResult | DataFrame) -> DataFrame:
    """(v, first, last, parent) with ticks through all components, by ascending cid."""
    state = result if isinstance(result, DataFrame) else result.state
    sizes = state.groupBy("cid").agg((F.count("*") * 2).alias("ticks"))
    return state.join(running_total(sizes, "cid", "ticks", "before"), "cid").select("v", (F.col("first") + F.col("before")).alias("first"), (F.col("last") + F.col("before")).alias("last"), "parent")


def first_affected(state: DataFrame, change: DataFrame) -> DataFrame:
    """(cid, tick): when the old search first does something else.

    An inserted arc counts if its head is unvisited when the scan of its tail
    comes to it, a deleted one if it is an arc of the forest.
    """
    at = state.select("cid", "v", "first", "last", "parent")
    tail = at.select(F.col("cid").alias("cid"), F.col("v").alias("src"), F.col("first").alias("src_first"))
    head = at.select(F.col("v").alias("dst"), F.col("first").alias("dst_first"), F.col("parent").alias("dst_parent"))
    both = change.where("src <> dst").select("op", "src", "dst").join(tail, "src").join(head, "dst")
    gone = both.where("op = '-' AND dst_parent = src").select("cid", F.col("dst_first").alias("tick"))
    kids = at.select(F.col("parent").alias("src"), F.col("v").alias("kid"), F.col("last").alias("kid_last"))
    put = both.where("op = '+'").join(kids, "src", "left").groupBy("cid", "src", "dst", "dst_first", "src_first").agg(F.max(F.when(F.col("kid") < F.col("dst"), F.col("kid_last"))).alias("scanned"))
    reach = F.coalesce(F.greatest("scanned", "src_first"), F.col("src_first"))
    late = put.where(F.col("dst_first") > reach).select("cid", (reach + 1).alias("tick"))
    return gone.unionByName(late).groupBy("cid").agg(F.min("tick").alias("tick"))


def incremental(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, start=first_affected) -> FixpointResult:
    """Keeps what the old search entered before the first affected tick and
    searches on from there, in the components that the batch touches.

    Components whose vertices are others than before are searched anew, and those
    that no change touches are not read but for their rows.
    """
    began = time.perf_counter()
    netted = held(net(graph, batch), "net", 0)[0]
    change = held(netted.where("op <> '~'"), "net", local_rows(netted))[0]
    after = apply_updates(graph, batch, netted)
    if not after.tables:
        after = after.settled()
    ends = change.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    hit = old.state.join(ends, "v", "left_semi").select("cid").distinct()
    mine = old.state.join(hit, "cid", "left_semi")
    alive = after.vertices.select(F.col("id").alias("v"))
    new = alive.join(old.state, "v", "left_anti")
    scope = held(mine.select("v").union(new).distinct().join(alive, "v", "left_semi"), "dfs-scope", 0)[0]
    part = PropertyGraph(scope.select(F.col("v").alias("id")), after.edges.join(scope.withColumnRenamed("v", "src"), "src", "left_semi"), True)
    named = held(weak(part, few=True), "dfs-weak", local_rows(scope))[0]
    # a component of the same vertices resumes; others start at tick 1
    before = mine.select("v", F.col("cid").alias("old_cid"), "first", "last", "parent")
    size = mine.groupBy("cid").agg(F.count("*").alias("old_size")).withColumnRenamed("cid", "old_cid")
    seen = named.join(before, "v", "left").join(size, "old_cid", "left")
    same = seen.groupBy("cid").agg(F.count("*").alias("n"), F.count_distinct("old_cid").alias("kinds"), F.count("old_cid").alias("known"), F.max("old_size").alias("old_size")).where("kinds = 1 AND n = known AND n = old_size").select("cid", F.lit(True).alias("same"))
    ticks = start(old.state, change).withColumnRenamed("cid", "old_cid")
    last = seen.join(same, "cid", "left").join(ticks, "old_cid", "left")
    # nothing affected in a component of the same vertices: its rows stay as they are
    still = last.where("same AND tick IS NULL").select("cid", "v", "first", "last", "parent")
    redo = last.where("NOT (coalesce(same, false) AND tick IS NULL)").select("cid", "v", "first", "last", "parent", F.when(F.col("same"), F.col("tick")).alias("tick"))
    redo = held(redo, "dfs-redo", local_rows(scope))[0]
    m = Metrics(rounds=1)
    m.repair_s = time.perf_counter() - began
    again = _forest(redo.join(_adjacent(part), "v", "left").select("cid", "v", "near", "first", "last", "parent", "tick"))
    rest = old.state.join(hit, "cid", "left_anti").join(alive, "v", "left_semi")
    state = written(rest.select("cid", "v", "first", "last", "parent").unionByName(still).unionByName(again), "dfs-state")
    m.scope_size = redo.where("tick IS NULL OR last >= tick").count()
    m.step_s = time.perf_counter() - began - m.repair_s
    return FixpointResult(state, m, changes=difference(old.state, state, ["v"], ["first", "last", "parent"]), graph=after)


VALID = "cid long, v long, first double, last double, parent long"


def reattach(nodes: dict[int, list], near: dict[int, list[int]], lost: list[int], put: list[tuple[int, int]], closure: bool = False) -> dict[int, list]:
    """A valid forest of changed arcs from that before: nodes: v -> [first, last, parent].
    See `_reattached`."""
    ids = sorted(nodes)
    place = {v: i for i, v in enumerate(ids)}
    local = [np.array(sorted(place[x] for x in near.get(v, ())), np.int32) for v in ids]
    first, last = (np.array([nodes[v][k] for v in ids], np.float64) for k in (0, 1))
    parent = np.array([nodes[v][2] for v in ids], np.int64)
    _reattached(np.array(ids, np.int64), first, last, parent, local.__getitem__, [place[v] for v in lost], [(place[u], place[v]) for u, v in put], closure)
    nodes.update({v: [a, b, p] for v, a, b, p in zip(ids, first.tolist(), last.tolist(), parent.tolist(), strict=True)})
    return nodes


def _reattached(ids: np.ndarray, first: np.ndarray, last: np.ndarray, parent: np.ndarray, near: Callable[[int], np.ndarray], lost: Iterable[int], put: Iterable[tuple[int, int]], closure: bool) -> None:
    """first, last and parent (an id) of vertices by place, made valid for arcs changed
    since; neighbours in ascending order.

    Withdrawn is whoever lost its arc from the parent, or became the head of an arc
    from a vertex that is left before it is entered, with all below it (closure:
    with all it reaches). Then, as long as some are withdrawn, the one whose settled
    in-neighbour is left first goes below that one, after its other children; who
    has none is a root behind all. Who thereby stands after an out-neighbour's
    tail is withdrawn in turn. Others keep their intervals; new ones lie in gaps,
    and all are numbered anew if a gap is used up.

    Who is left first is found in one walk: a vertex just placed is left before all
    that were not walked yet, and whoever is withdrawn meanwhile is entered after it.
    So each vertex and arc is met a few times, and a gap is dealt out at once.
    """
    n = len(ids)
    settled, gone = np.ones(n, bool), np.zeros(n, bool)
    settled_, gone_, last_, parent_ = memoryview(settled), memoryview(gone), memoryview(last), memoryview(parent)
    # a subtree is a stretch of the vertices by first; `skip` leads over those withdrawn
    by_first = np.argsort(first, kind="stable")
    rank = np.empty(n, np.int64)
    rank[by_first] = np.arange(n)
    end = np.maximum(np.searchsorted(first[by_first], last), rank + 1)
    skip = list(range(n + 1))
    rank_, end_, by_first_ = memoryview(rank), memoryview(end), memoryview(by_first)

    def withdraw(v: int) -> None:
        todo = [v]
        while todo:
            x = todo.pop()
            i, stop = rank_[x], end_[x]
            while True:
                while skip[i] != i:
                    skip[i] = i = skip[skip[i]]
                if i >= stop:
                    break
                y = by_first_[i]
                skip[i] = i + 1
                settled_[y], gone_[y] = False, True
                if closure:
                    todo += _open(near(y), settled)

    for v in lost:
        if settled_[v]:
            withdraw(v)
    for u, v in put:
        if settled_[u] and settled_[v] and last_[u] < first[v]:
            withdraw(v)

    up = np.searchsorted(ids, parent)  # of those that stay
    low = first.copy()  # where the gap behind a vertex's children begins
    low_, up_ = memoryview(low), memoryview(up)
    tours: list[tuple[int, list[int]]] = []

    def toured(v: int, p: int, after: float) -> list[int]:
        """v and what it takes in, placed below p: places as entered, ~place as left."""
        out, stack, place = [], [], (v, p)
        while True:
            if place:
                v, p = place
                gone_[v] = False
                parent_[v] = p
                out.append(v)
                some = near(v)
                if after < np.inf and len(some):
                    late = some[settled[some]]
                    for y in late[first[late] > after].tolist():
                        if settled_[y]:
                            withdraw(y)
                stack.append((v, iter(_open(some, gone))))
            v, it = stack[-1]
            place = next(((x, ids[v]) for x in it if gone_[x]), None)
            if place is None:
                out.append(~v)
                stack.pop()
                if not stack:
                    return out

    for u in np.argsort(last, kind="stable").tolist():
        if not settled_[u]:
            continue
        tour: list[int] = []
        for v in _open(near(u), gone):
            if gone_[v]:
                tour += toured(v, ids[u], last_[u])
        if tour:
            tours.append((u, tour))
        if parent_[u] != ROOT:
            p = up_[u]
            low_[p] = max(low_[p], last_[u])
    roots: list[int] = []
    for v in range(n):
        if gone_[v]:
            roots += toured(v, ROOT, np.inf)

    tight = False
    keep = settled.copy()
    top = last[keep].max() if keep.any() else 0.0
    for u, tour in tours:
        tour = np.array(tour)
        step = (last[u] - low[u]) / (len(tour) + 1)
        tight |= bool(step <= abs(last[u]) * 1e-12)
        _numbered(first, last, tour, low[u] + step * np.arange(1, len(tour) + 1))
    if roots:
        _numbered(first, last, np.array(roots), top + np.arange(1, len(roots) + 1))
    if tight:
        # kept ends in order, each tour before the end of its vertex
        kept = np.flatnonzero(keep)
        ends = np.concatenate([kept, ~kept, *(t for _, t in tours)]).astype(np.int64)
        when = np.concatenate([first[kept], last[kept], *(np.full(len(t), last[u]) for u, t in tours)])
        behind = np.concatenate([np.full(2 * len(kept), n * 2 + 1), *(np.arange(len(t)) for _, t in tours)])
        ends = np.concatenate([ends[np.lexsort((behind, when))], np.array(roots, np.int64)])
        _numbered(first, last, ends, np.arange(1.0, len(ends) + 1))


def _numbered(first: np.ndarray, last: np.ndarray, tour: np.ndarray, at: np.ndarray) -> None:
    """Ticks of a tour: places as entered, ~place as left."""
    enter = tour >= 0
    first[tour[enter]] = at[enter]
    last[~tour[~enter]] = at[~enter]


def valid(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, closure: bool = False) -> FixpointResult:
    """Repairs intervals: only vertices that lost their place get a new one, so the
    forest is valid (see `check`) but need not be the canonical one. closure: all
    that the batch's heads reach give up theirs (always right, but not bounded).

    The state has fractions. A weakly connected component is one task; components
    that no change touches are not read but for their rows.
    """
    began = time.perf_counter()
    netted = written(net(graph, batch), "net")
    change = netted.where("op <> '~'")
    after = apply_updates(graph, batch, netted)
    if not after.tables:
        after = after.settled()
    was = old.state.select("cid", "v", F.col("first").cast("double").alias("first"), F.col("last").cast("double").alias("last"), "parent")
    alive = after.vertices.select(F.col("id").alias("v"))
    ends = change.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    hit = was.join(ends, "v", "left_semi").select("cid").distinct()
    new = alive.join(was, "v", "left_anti")
    scope = written(was.join(hit, "cid", "left_semi").select("v").union(new).distinct().join(alive, "v", "left_semi"), "dfs-scope")
    part = PropertyGraph(scope.select(F.col("v").alias("id")), after.edges.join(scope.withColumnRenamed("v", "src"), "src", "left_semi"), True)
    named = written(weak(part, few=True), "dfs-weak")
    gone = change.where("op = '-'").groupBy(F.col("dst").alias("v")).agg(F.collect_set("src").alias("cut"))
    put = change.where("op = '+'").groupBy(F.col("src").alias("v")).agg(F.collect_list("dst").alias("put"))
    rows = named.join(was.withColumnRenamed("cid", "old_cid"), "v", "left").join(_adjacent(part), "v", "left").join(gone, "v", "left").join(put, "v", "left")

    def run(one: dict[str, list]) -> dict[int, list]:
        nodes, near, lost, fresh, base = {}, {}, [], [], 0.0
        here, heads, trees = set(one["v"]), set(), {}
        for old_cid, *node in zip(one["old_cid"], one["v"], one["first"], one["last"], one["parent"], strict=True):
            if old_cid is not None:
                trees.setdefault(old_cid, []).append(node)
        # trees of several old components stand one after the other
        for old_cid in sorted(trees):
            for v, a, b, p in trees[old_cid]:
                nodes[v] = [a + base, b + base, p]
            base = max(nodes[v][1] for v, *_ in trees[old_cid]) + 1
        for v, n, cut, put in zip(one["v"], one["near"], one["cut"], one["put"], strict=True):
            if n is not None:
                near[v] = [x for x in n if x in here]
            if put is not None:
                some = [x for x in put if x in here]
                fresh += [(v, x) for x in some]
                heads.update(some)
            if cut is not None:
                heads.add(v)
            if v not in nodes:
                nodes[v] = [0.0, 0.0, ROOT]
                lost.append(v)
            elif cut is not None and nodes[v][2] in cut or nodes[v][2] != ROOT and nodes[v][2] not in here:
                lost.append(v)
        return reattach(nodes, near, lost + sorted(heads) if closure else lost, fresh, closure)

    def large(whole: Large) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        old_cid, first, last, parent = (whole.floats(c) if c in ("first", "last") else whole.rows.column(c).fill_null(ROOT).to_numpy() for c in ("old_cid", "first", "last", "parent"))
        new = np.isnan(first)
        kinds, tree = np.unique(old_cid[~new], return_inverse=True)
        first, last, parent = first.copy(), last.copy(), parent.copy()
        if len(kinds):
            # trees of several old components stand one after the other
            tops = np.zeros(len(kinds))
            np.maximum.at(tops, tree, last[~new])
            base = np.zeros(len(kinds))
            for i in range(1, len(kinds)):
                base[i] = tops[i - 1] + base[i - 1] + 1
            first[~new] += base[tree]
            last[~new] += base[tree]
        first[new] = last[new] = 0.0
        parent[new] = ROOT
        gone = np.zeros(len(whole.v), bool)
        gone[new] = True
        held_by = whole.places(parent)[1]
        gone |= (parent != ROOT) & ~held_by
        heads, fresh = set(), []
        for i, cut in whole.lists("cut"):
            heads.add(i)
            gone[i] |= bool(parent[i] in cut)
        for i, put in whole.lists("put"):
            at, here = whole.places(np.array(put, np.int64))
            fresh += [(i, x) for x in at[here].tolist()]
            heads.update(at[here].tolist())
        lost = np.flatnonzero(gone).tolist()
        _reattached(whole.v, first, last, parent, whole.near, lost + sorted(heads) if closure else lost, fresh, closure)
        return first, last, parent

    again = _by_component(rows.select("cid", "v", "old_cid", "first", "last", "parent", "near", "cut", "put"), run, large, VALID)
    rest = was.join(hit, "cid", "left_anti").join(alive, "v", "left_semi").join(named.select("v"), "v", "left_anti")
    state = written(rest.select("cid", "v", "first", "last", "parent").unionByName(again), "dfs-state")
    m = Metrics(rounds=1, step_s=time.perf_counter() - began)
    out = FixpointResult(state, m, changes=difference(was, state, ["v"], ["first", "last", "parent"]), graph=after)
    m.scope_size = out.changes.count()
    return out


def check(graph: PropertyGraph, result: FixpointResult | DataFrame) -> DataFrame:
    """(rule, violations) of what any depth-first forest must obey."""
    state = result if isinstance(result, DataFrame) else result.state
    s = state.select("cid", "v", "first", "last", "parent")
    p = s.select(F.col("v").alias("parent"), F.col("first").alias("p_first"), F.col("last").alias("p_last"), F.col("cid").alias("p_cid"))
    kid = s.where(F.col("parent") != ROOT)
    outside = kid.join(p, "parent", "left").where("p_first IS NULL OR p_cid <> cid OR first <= p_first OR last >= p_last")
    no_arc = kid.join(graph.edges.select(F.col("src").alias("parent"), F.col("dst").alias("v")), ["parent", "v"], "left_anti")
    missing = graph.vertices.select(F.col("id").alias("v")).join(s, "v", "left_anti")
    a = s.select(F.col("cid").alias("cid"), F.col("v").alias("src"), F.col("last").alias("src_last"))
    b = s.select(F.col("v").alias("dst"), F.col("first").alias("dst_first"))
    forbidden = graph.edges.join(a, "src").join(b, "dst").where("src_last < dst_first")
    parts = [("inside parent", outside), ("parent is an arc", no_arc), ("every vertex", missing), ("no arc to a later tree", forbidden)]
    out = None
    for name, df in parts:
        one = df.agg(F.count("*").alias("violations")).select(F.lit(name).alias("rule"), "violations")
        out = one if out is None else out.unionByName(one)
    return out


def arc_classes(graph: PropertyGraph, result: FixpointResult | DataFrame) -> DataFrame:
    """(src, dst, kind): tree, forward, back, loop or cross."""
    state = result if isinstance(result, DataFrame) else result.state
    a = state.select(F.col("v").alias("src"), F.col("first").alias("a1"), F.col("last").alias("a2"))
    b = state.select(F.col("v").alias("dst"), F.col("first").alias("b1"), F.col("last").alias("b2"), "parent")
    kind = F.when(F.col("src") == F.col("dst"), "loop").when(F.col("parent") == F.col("src"), "tree").when((F.col("a1") < F.col("b1")) & (F.col("b2") < F.col("a2")), "forward").when((F.col("b1") < F.col("a1")) & (F.col("a2") < F.col("b2")), "back").otherwise("cross")
    return graph.edges.select("src", "dst").join(a, "src").join(b, "dst").select("src", "dst", kind.alias("kind"))


def has_cycle(graph: PropertyGraph, result: FixpointResult | DataFrame) -> bool:
    return arc_classes(graph, result).where("kind IN ('back', 'loop')").limit(1).count() > 0


def topological(graph: PropertyGraph, result: FixpointResult | DataFrame) -> DataFrame:
    """(v, place) within each component: arcs go to higher places. Of acyclic graphs only."""
    if has_cycle(graph, result):
        raise ValueError("the graph has a cycle")
    state = result if isinstance(result, DataFrame) else result.state
    return state.select("cid", "v", (-F.col("last")).alias("place"))
