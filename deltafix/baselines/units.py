"""Single updates in the memory of tasks, for unit-wise runs of many updates.

What the old edges and the updates connect is independent of the rest, and so are
the updates in it: one task holds whole groups, with the old answer on them, and
takes their updates one by one. Groups that no update touches are not read but for
their rows.

Each class here advances an answer by one update, by the same repair and step as the
operator that it stands for, over dictionaries: variables are repaired in the order
in which they were settled, and the step goes in rounds.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics
from deltafix.graph.components import components
from deltafix.graph.delta import oriented
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import dfs
from deltafix.session import ship, written

#: Rows that a task should hold at least, if there are so many.
BUNDLE_ROWS = 100_000
#: Rows of a group that a task holds at most.
GROUP_ROWS = 4_000_000
#: What a row sent to a task is.
STATE, EDGE, UNIT = 0, 1, 2


class Units:
    """An answer and the edges that it is of; `state` has its rows by `keys`."""

    #: Columns of the state, the keys first.
    columns: tuple[str, ...] = ()
    keys = 1

    def __init__(self, directed: bool):
        self.directed = directed
        self.edges: dict[tuple[int, int], tuple] = {}
        self.out: dict[int, dict[int, int]] = {}
        self.into: dict[int, dict[int, int]] = {} if directed else self.out
        self.state: dict = {}

    def load(self, rows: list[tuple]) -> None:
        """Rows of the old answer, in the order of `columns`."""
        for r in rows:
            self.state[r[0] if self.keys == 1 else r[: self.keys]] = list(r[self.keys :])

    def rows(self) -> Iterator[tuple]:
        for k, r in self.state.items():
            yield ((k,) if self.keys == 1 else k) + tuple(r)

    def put(self, a: int, b: int, w: int, label) -> None:
        """An edge; `out` and `into` are one if it has no direction."""
        self.edges[a, b] = (w, label)
        self.out.setdefault(a, {})[b] = w
        self.into.setdefault(b, {})[a] = w

    def take(self, a: int, b: int) -> None:
        del self.edges[a, b]
        del self.out[a][b], self.into[b][a]

    def unit(self, op: str, a: int, b: int, w: int, label) -> None:
        """One update; what changes nothing is passed over."""
        have = self.edges.get((a, b))
        if have is None if op == "-" else have == (w, label):
            return
        self.before(op if have is None or op == "-" else "~", a, b)
        if op == "-":
            self.take(a, b)
        else:
            self.put(a, b, w, label)
        self.after(op if have is None or op == "-" else "~", a, b)

    def before(self, op: str, a: int, b: int) -> None:
        pass

    def after(self, op: str, a: int, b: int) -> None:
        raise NotImplementedError


class Least(Units):
    """`LeastOf`: shortest paths (keys qid, v) or least ids (key v, stamped)."""

    def __init__(self, directed: bool, starts: dict[tuple[int, int], int] | None = None):
        super().__init__(directed)
        self.starts = starts
        self.columns, self.keys = (("v", "x", "ts"), 1) if starts is None else (("qid", "v", "x"), 2)
        self.queries = sorted({q for q, _ in starts or ()})
        self.clock: int | None = None

    def _own(self, key) -> int | None:
        return key if self.starts is None else self.starts.get(key)

    def _arcs(self, near: dict, other: dict, key) -> Iterator[tuple]:
        """(key, weight) along arcs; ids of a directed graph spread both ways."""
        if self.starts is None:
            for n in (near, other) if self.directed else (near,):
                for v in n.get(key, ()):
                    yield v, 0
        else:
            q, v = key
            for x, w in near.get(v, {}).items():
                yield (q, x), w

    def _readers(self, key):
        return self._arcs(self.out, self.into, key)

    def _inputs(self, key):
        return self._arcs(self.into, self.out, key)

    def _best(self, key, at: int | None = None) -> int | None:
        """The update function; at: over inputs that were settled before, only."""
        best = self._own(key)
        for k, w in self._inputs(key):
            y = self.state.get(k)
            if y is not None and (at is None or y[-1] < at) and (best is None or y[0] + w < best):
                best = y[0] + w
        return best

    def _seeds(self, a: int, b: int) -> list:
        if self.starts is None:
            return [a, b]
        return [(q, v) for q in self.queries for v in ((b,) if self.directed else (a, b))]

    def after(self, op: str, a: int, b: int) -> None:
        if self.starts is None and op == "+":
            for v in (a, b):
                self.state.setdefault(v, [v, 0])
        seeds = self._seeds(a, b)
        self.step({*seeds, *self.repair(seeds)})

    def repair(self, seeds: list) -> list:
        """Raises, in settle order, what lost its support."""
        state, raised, done = self.state, [], set()
        # the order is the last column: the stamp, or the value itself
        queue = [(state[k][-1], k) for k in seeds if k in state]
        heapq.heapify(queue)
        while queue:
            at, key = heapq.heappop(queue)
            if key in done:
                continue
            done.add(key)
            row = state[key]
            g, x = self._best(key, at), row[0]
            if g is not None and x >= g:
                continue
            raised.append(key)
            if g is None:
                del state[key]
            else:
                row[0] = g
            for k, w in self._readers(key):
                z = state.get(k)
                if z is not None and k not in done and at <= z[-1] and x + w <= z[0]:
                    heapq.heappush(queue, (z[-1], k))
        return raised

    def step(self, scope: set) -> None:
        state = self.state
        if self.clock is None:
            self.clock = max((r[-1] for r in state.values()), default=0) if self.starts is None else 0
        found = {k: self._best(k) for k in scope}
        while found:
            self.clock += 1
            improved = []
            for k, x in found.items():
                have = state.get(k)
                if x is not None and (have is None or x < have[0]):
                    state[k] = [x, self.clock] if self.starts is None else [x]
                    improved.append((k, x))
            found = {}
            for k, x in improved:
                for r, w in self._readers(k):
                    if r not in found or x + w < found[r]:
                        found[r] = x + w


class Tight(Least):
    """`rivals.sssp_unit`: a deletion peels vertices that no tight arc enters any more."""

    def _fed(self, key, peeled: set) -> bool:
        x = self.state[key][0]
        for k, w in self._inputs(key):
            y = self.state.get(k)
            if y is not None and k not in peeled and y[0] + w == x and y[0] < x:
                return True
        return False

    def repair(self, seeds: list) -> list:
        state, peeled = self.state, set()
        stack = list(seeds)
        while stack:
            key = stack.pop()
            if key in peeled or key not in state or key in self.starts or self._fed(key, peeled):
                continue
            peeled.add(key)
            x = state[key][0]
            stack += [k for k, w in self._readers(key) if k in state and state[k][0] == x + w]
        for key in peeled:
            del state[key]
        return list(peeled)


class Simulation(Units):
    """`SimSpec`: false pairs that may match again are raised, then the step drops."""

    columns, keys = ("v", "u", "x", "ts"), 2

    def __init__(self, directed: bool, labels: dict[int, str], arcs: list[tuple[int, int]]):
        super().__init__(directed)
        self.nodes = sorted(labels)
        self.need: dict[int, list[int]] = {u: sorted({b for a, b in arcs if a == u}) for u in labels}
        self.back: dict[int, list[int]] = {u: sorted({a for a, b in arcs if b == u}) for u in labels}
        self.clock: int | None = None

    def _holds(self, key, counts: Callable[[list], bool]) -> bool:
        v, u = key
        near, state = self.out.get(v, ()), self.state
        for u2 in self.need[u]:
            if not any((r := state.get((x, u2))) is not None and counts(r) for x in near):
                return False
        return True

    def _readers(self, key) -> Iterator[tuple[int, int]]:
        v, u = key
        for x in self.into.get(v, ()):
            for u2 in self.back[u]:
                if (x, u2) in self.state:
                    yield x, u2

    def after(self, op: str, a: int, b: int) -> None:
        state = self.state
        if self.clock is None:
            self.clock = max((r[1] for r in state.values()), default=0)
        seeds = [(v, u) for v in ((a,) if self.directed else (a, b)) for u in self.nodes if (v, u) in state]
        scope, done = set(seeds), set()
        queue = [(state[k][1], k) for k in seeds]
        heapq.heapify(queue)
        while queue:
            at, key = heapq.heappop(queue)
            if key in done:
                continue
            done.add(key)
            # a pair counts as false only if it turned false earlier
            if state[key][0] == 1 or not self._holds(key, lambda r, at=at: r[0] == 1 or r[1] >= at):
                continue
            state[key][0] = 1
            scope.add(key)
            for k in self._readers(key):
                if k not in done and state[k][0] == 0 and state[k][1] >= at:
                    heapq.heappush(queue, (state[k][1], k))
        while scope:
            self.clock += 1
            lost = [k for k in scope if state[k][0] == 1 and not self._holds(k, lambda r: r[0] == 1)]
            scope = set()
            for k in lost:
                state[k] = [0, self.clock]
            for k in lost:
                scope.update(self._readers(k))


class Clustering(Units):
    """`lcc.incremental`: ends of an edge and the neighbours that they share."""

    columns = ("v", "deg", "tri")

    def after(self, op: str, a: int, b: int) -> None:
        if op == "~":
            return
        sign = 1 if op == "+" else -1
        shared = self.out.get(a, {}).keys() & self.out.get(b, {}).keys()
        for v, deg, tri in [(a, sign, sign * len(shared)), (b, sign, sign * len(shared)), *((v, 0, sign) for v in shared)]:
            row = self.state.setdefault(v, [0, 0])
            row[0] += deg
            row[1] += tri


class Forest(Units):
    """`dfs.incremental`: the search goes on from its first affected tick; components
    of other vertices than before are searched anew."""

    columns = ("v", "cid", "first", "last", "parent")

    def __init__(self, directed: bool):
        super().__init__(directed)
        self.members: dict[int, set[int]] = {}
        self.tick: int | None = None

    def load(self, rows: list[tuple]) -> None:
        super().load(rows)
        for v, r in self.state.items():
            self.members.setdefault(r[0], set()).add(v)

    def before(self, op: str, a: int, b: int) -> None:
        """The tick at which the old search first does something else; None: never."""
        self.tick = None
        s, t = self.state.get(a), self.state.get(b)
        if op == "~" or a == b or s is None or t is None:
            return
        if op == "-":
            self.tick = t[1] if t[3] == a else None
        else:
            reach = max([s[1], *(self.state[x][2] for x in self.out.get(a, ()) if x < b and self.state[x][3] == a)])
            self.tick = reach + 1 if t[1] > reach else None

    def _part(self, start: int) -> set[int]:
        seen, stack = {start}, [start]
        while stack:
            v = stack.pop()
            for near in (self.out, self.into):
                for x in near.get(v, ()):
                    if x not in seen:
                        seen.add(x)
                        stack.append(x)
        return seen

    def after(self, op: str, a: int, b: int) -> None:
        if op == "~":
            return
        old = {c: self.members[c] for c in {self.state[v][0] for v in (a, b) if v in self.state}}
        left = {a, b}.union(*old.values())
        whole = len(old) == 1
        while left:
            part = self._part(next(iter(left)))
            left -= part
            cid = min(part)
            kept, tick = None, 1
            if whole and part == old.get(cid):
                if self.tick is None:
                    continue
                kept, tick = {v: tuple(self.state[v][1:]) for v in part}, self.tick
            near = {v: sorted(x for x in self.out.get(v, ()) if x != v) for v in part}
            for v, (first, last, parent) in dfs.search(near, sorted(part), kept, tick).items():
                self.state[v] = [cid, first, last, parent]
            self.members[cid] = part


def advance(make: Callable[[], Units], graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> FixpointResult | None:
    """The answer after all updates of a batch, each on its own, in order of seq.

    None if some group is too large for a task (more than `GROUP_ROWS` rows).
    """
    spark = graph.edges.sparkSession
    ship(spark)
    columns = make().columns
    edges = graph.edges.select("src", "dst", "w", "label")
    changes = written(oriented(batch.edges, graph.directed).select("seq", "op", "src", "dst", "w", "label"), "units")
    named = components(edges.select("src", "dst").unionByName(changes.select("src", "dst")), "src", "dst")
    ends = changes.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    # an end of a loop alone may be in no edge
    group = ends.join(named.withColumnRenamed("node", "v"), "v", "left").select(F.coalesce("component", "v").alias("component")).distinct()
    mine = written(group.join(named, "component", "left").select(F.coalesce("node", "component").alias("v"), "component"), "groups")
    # zeros stand where a row has no such column: with nulls pandas makes fractions of longs
    zero, none = F.lit(0).cast("long"), F.lit(None).cast("string")
    edge, spare = ["src", "dst", "w", "label"], [zero.alias(f"s{i}") for i in range(5)]
    places = [F.col(c).cast("long").alias(f"s{i}") for i, c in enumerate(columns)] + spare[len(columns) :]
    at = mine.withColumnRenamed("v", "src")
    rows = edges.join(at, "src").select("component", F.lit(EDGE).alias("kind"), zero.alias("seq"), none.alias("op"), *edge, *spare)
    rows = rows.unionByName(changes.join(at, "src").select("component", F.lit(UNIT).alias("kind"), "seq", "op", *edge, *spare))
    blank = [zero.alias("src"), zero.alias("dst"), zero.alias("w"), none.alias("label")]
    rows = rows.unionByName(old.state.join(mine, "v").select("component", F.lit(STATE).alias("kind"), zero.alias("seq"), none.alias("op"), *blank, *places))
    rows = written(rows, "unit-rows")
    size = rows.groupBy("component").count().agg(F.max("count").alias("most"), F.sum("count").alias("all")).first()
    if (size.most or 0) > GROUP_ROWS:
        return None
    bundles = max(1, min(1 << 14, (size.all or 0) // BUNDLE_ROWS))

    def run(part: pd.DataFrame) -> pd.DataFrame:
        u = make()

        def of(kind: int, names: list[str]) -> list[tuple]:
            some = part[part["kind"] == kind]
            return list(zip(*(some[c].tolist() for c in names), strict=True))

        u.load(of(STATE, [f"s{i}" for i in range(len(columns))]))
        for a, b, w, label in of(EDGE, edge):
            u.put(a, b, w, label)
        for _, a, b, op, w, label in sorted(of(UNIT, ["seq", "src", "dst", "op", "w", "label"]), key=lambda r: r[:4]):
            u.unit(op, a, b, w, label)
        return pd.DataFrame(list(u.rows()), columns=list(columns), dtype="int64")

    kinds = dict(old.state.dtypes)
    again = rows.withColumn("bundle", F.pmod(F.xxhash64("component"), F.lit(bundles))).groupBy("bundle").applyInPandas(run, ", ".join(f"{c} long" for c in columns))
    again = again.select(*(F.col(c).cast(kinds[c]).alias(c) for c in columns))
    rest = old.state.join(mine, "v", "left_anti")
    state = written(rest.select(*columns).unionByName(again).select(*old.state.columns), "unit-state")
    return FixpointResult(state, Metrics(rounds=1), clock=old.clock)

