"""What the loop and the scope functions need to know about an algorithm."""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph
from deltafix.graph.store import as_local, at, beside, joined, local_rows, looked_up


class NotFixpoint(ValueError):
    """The method is no fixpoint of status variables (sketches, multilevel partitioners)."""


class Spec:
    """A contracting, monotonic fixpoint over rows of a state table.

    The state has `keys`, the value `x` (lower is later; a row that is absent is
    at its initial value if that is "nothing") and, if stamped, `ts`.
    """

    name = ""
    keys: list[str] = []
    stamped = False
    #: Whether `push` looks at the state and not only at what changed.
    reads_state = True

    @property
    def auxiliary(self) -> str:
        return "timestamp" if self.stamped else "none"

    def classify(self) -> str:
        """Whether the incremental form adds nothing to the state, or a stamp."""
        return "weakly deducible" if self.stamped else "deducible"

    def initial(self, graph: PropertyGraph) -> DataFrame:
        """keys and x of all rows whose initial value is something."""
        raise NotImplementedError

    def initial_at(self, graph: PropertyGraph, fresh: DataFrame) -> DataFrame:
        """`initial` of some vertices (id, label)."""
        rows = self.initial(graph)
        return rows.join(fresh.select(F.col("id").alias("v")), "v", "left_semi").select(*rows.columns)

    def evaluate(self, graph: PropertyGraph, state: DataFrame, scope: DataFrame) -> DataFrame:
        """keys and x: the update function for each key in scope, all of which exist."""
        raise NotImplementedError

    def push(self, graph: PropertyGraph, state: DataFrame, changed: DataFrame) -> DataFrame:
        """Candidates (keys, x) for the readers of rows that changed."""
        return self.evaluate(graph, state, self.readers(graph, changed))

    def readers(self, graph: PropertyGraph, changed: DataFrame) -> DataFrame:
        """keys of the variables that read the given ones."""
        raise NotImplementedError

    def start(self, graph: PropertyGraph) -> DataFrame:
        """keys of the batch run's first scope."""
        raise NotImplementedError

    def seeds(self, graph: PropertyGraph, state: DataFrame, change: DataFrame) -> DataFrame:
        """keys whose input set a netted batch changed; graph is the updated one. New
        vertices are for the caller to add."""
        raise NotImplementedError

    def worth(self, state: DataFrame, seeds: DataFrame, change: DataFrame) -> DataFrame:
        """The seeds that may change at once; all, where that is not known."""
        return seeds

    def feasible(self, graph: PropertyGraph, state: DataFrame, queued: DataFrame, raised: DataFrame) -> DataFrame:
        """keys and g: the update function over inputs settled before each key in
        the old run and not raised, all others at their initial values. Rows whose
        g is nothing have null there."""
        raise NotImplementedError

    def supported(self, graph: PropertyGraph, state: DataFrame, newly: DataFrame, raised: DataFrame) -> DataFrame:
        """keys of readers that a newly raised row may have held up at the value
        that they have now: that of the old run, or of the repair if raised."""
        raise NotImplementedError

    def better(self, new: Column, old: Column) -> Column:
        """new is further along than old (null old: nothing yet)."""
        return new.isNotNull() & (old.isNull() | (new < old))

    def contributors(self, graph: PropertyGraph, state: DataFrame) -> DataFrame:
        """Rows (keys, and by_<key>) of the anchors of each variable."""
        raise NotImplementedError


@dataclass
class LeastOf(Spec):
    """x(z) = least of its own initial value and contribution(x(y), w) over arcs y -> z.

    keys end in `v`; what stands before it (a query id) goes along unchanged.
    starts: (keys, x) of rows with an initial value; None: every vertex has its id.
    """

    reads_state = False
    name: str = "least"
    keys: list[str] = field(default_factory=lambda: ["v"])
    adds_weight: bool = False
    stamped: bool = False
    starts: DataFrame | None = None

    @property
    def _with(self) -> list[str]:
        return self.keys[:-1]

    def arcs(self, graph: PropertyGraph) -> DataFrame:
        """Undirected use of a directed graph reads both ways."""
        if self.starts is None and graph.directed:
            e = graph.edges.select("src", "dst", "w")
            return e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
        return graph.arcs

    def _value(self, x: Column, w: Column) -> Column:
        return x + w if self.adds_weight else x

    def initial(self, graph: PropertyGraph) -> DataFrame:
        if self.starts is not None:
            return self.starts.select(*self.keys, "x")
        return graph.vertices.select(F.col("id").alias("v"), F.col("id").alias("x"))

    def initial_at(self, graph: PropertyGraph, fresh: DataFrame) -> DataFrame:
        if self.starts is None:
            return fresh.select(F.col("id").alias("v"), F.col("id").alias("x"))
        return super().initial_at(graph, fresh)

    def start(self, graph: PropertyGraph) -> DataFrame:
        if self.starts is not None:
            return self.readers(graph, self.starts)
        return graph.vertices.select(F.col("id").alias("v"))

    def into(self, graph: PropertyGraph, frontier: DataFrame) -> DataFrame:
        """(src, v, w) of arcs that enter a frontier, or more."""
        if self.starts is None and graph.directed:
            back = graph.out_arcs(frontier).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
            return graph.in_arcs(frontier).select("src", "dst", "w").union(back).withColumnRenamed("dst", "v")
        return graph.in_arcs(frontier).withColumnRenamed("dst", "v")

    def out_of(self, graph: PropertyGraph, frontier: DataFrame, column: str = "v") -> DataFrame:
        """(src, dst, w) of arcs that leave a frontier, or more."""
        if self.starts is None and graph.directed:
            back = graph.in_arcs(frontier, column).select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")
            return graph.out_arcs(frontier, column).select("src", "dst", "w").union(back)
        return graph.out_arcs(frontier, column)

    def _own(self, keys: DataFrame) -> DataFrame:
        """(keys, own): initial values of some keys of the graph, null for none."""
        if self.starts is None:
            return keys.select(*self.keys, F.col("v").alias("own"))
        first = F.broadcast(self.starts.select(*self.keys, F.col("x").alias("own")))
        return keys.select(*self.keys).join(first, self.keys, "left")

    def evaluate(self, graph: PropertyGraph, state: DataFrame, scope: DataFrame) -> DataFrame:
        inputs = beside(scope.select(*self.keys).join(self.into(graph, scope), "v").select(*self.keys, "src", "w"), f"{self.name}-inputs", scope)
        known = at(state, inputs, "src", (*self._with, "src")).select(*self._with, F.col("v").alias("src"), F.col("x").alias("y"))
        got = inputs.join(known, [*self._with, "src"]).select(*self.keys, self._value(F.col("y"), F.col("w")).alias("x"))
        own = self._own(scope).withColumnRenamed("own", "x").where("x IS NOT NULL")
        return got.unionByName(own).groupBy(*self.keys).agg(F.min("x").alias("x"))

    def push(self, graph: PropertyGraph, state: DataFrame, changed: DataFrame) -> DataFrame:
        moved = changed.select(*self._with, F.col("v").alias("src"), "x").join(self.out_of(graph, changed), "src")
        return moved.select(*self._with, F.col("dst").alias("v"), self._value(F.col("x"), F.col("w")).alias("x")).groupBy(*self.keys).agg(F.min("x").alias("x"))

    def readers(self, graph: PropertyGraph, changed: DataFrame) -> DataFrame:
        return changed.select(*self._with, F.col("v").alias("src")).join(self.out_of(graph, changed), "src").select(*self._with, F.col("dst").alias("v")).distinct()

    def seeds(self, graph: PropertyGraph, state: DataFrame, change: DataFrame) -> DataFrame:
        both = self.starts is None or not graph.directed
        ends = change.select(F.explode(F.array("src", "dst") if both else F.array("dst")).alias("v")).distinct()
        if self._with:
            ends = ends.crossJoin(F.broadcast(self.starts.select(*self._with).distinct()))
        return ends.select(*self.keys).distinct()

    def worth(self, state: DataFrame, seeds: DataFrame, change: DataFrame) -> DataFrame:
        """Of the seeds those that have a value, or a changed arc from one that has."""
        if self.starts is None or local_rows(seeds) == 0:
            return seeds
        if local_rows(seeds) is None or local_rows(change) is None:
            have = state.select(*self.keys).unionByName(self.starts.select(*self.keys))
            ways = change.select("src", "dst").union(change.select("dst", "src")).withColumnRenamed("dst", "v")
            fed = state.select(*self._with, F.col("v").alias("src")).join(ways, "src").select(*self.keys)
            return seeds.join(have.unionByName(fed), self.keys, "left_semi")
        rows, arcs = seeds.toArrow().select(self.keys), change.toArrow()
        a, b = arcs.column("src"), arcs.column("dst")
        into = pa.table({"v": pa.chunked_array([*b.chunks, *a.chunks], pa.int64()), "src": pa.chunked_array([*a.chunks, *b.chunks], pa.int64())})
        tails = rows.join(into, ["v"], join_type="inner")
        source = [*self._with, "src"]
        known = looked_up(state, pa.concat_tables([rows, tails.select(source).rename_columns(self.keys)]), self.keys, list(self.keys))
        fed = joined(tails, known.rename_columns(source), source, "left semi").select(self.keys)
        first = self.starts.select(*self.keys).toArrow()
        keep = pa.concat_tables([joined(rows, known, self.keys, "left semi"), fed, joined(rows, first, self.keys, "left semi")])
        return as_local(state.sparkSession, keep.group_by(self.keys).aggregate([]), seeds.schema)

    @property
    def _order(self) -> str:
        return "ts" if self.stamped else "x"

    def _held_feasible(self, graph: PropertyGraph, state: DataFrame, queued: DataFrame, raised: DataFrame) -> DataFrame:
        """`feasible` of a held frontier: two reads, of its arcs and of the states that
        it asks for; the rest on the rows held."""
        source = [*self._with, "src"]
        into = beside(queued.select(*self.keys).join(self.into(graph, queued), "v").select(*self.keys, "src", "w"), f"{self.name}-inputs", queued)
        q, arcs = queued.toArrow().select(self.keys), into.toArrow()
        ends = arcs.select(source).rename_columns(self.keys)
        known = looked_up(state, pa.concat_tables([q, ends]), self.keys, list(dict.fromkeys([*self.keys, "x", self._order])))
        order = known.column(self._order)
        mine = known.select(self.keys).append_column("at", order)
        theirs = known.select(self.keys).rename_columns(source).append_column("y", known.column("x")).append_column("y_at", order)
        used = joined(joined(arcs, mine, self.keys), theirs, source)
        lost = raised.toArrow().select(self.keys).rename_columns(source)
        used = joined(used, lost.append_column("lost", pa.array([True] * lost.num_rows, pa.bool_())), source)
        if self.starts is None:
            used, own = used.append_column("own", used.column("src")), q.append_column("g", q.column("v"))
        else:
            first = self.starts.select(*self.keys, "x").toArrow()
            used = joined(used, first.rename_columns([*source, "own"]), source)
            own = joined(q, first.rename_columns([*self.keys, "g"]), self.keys)
        settled = pc.and_(pc.is_null(used.column("lost")), pc.fill_null(pc.less(used.column("y_at"), used.column("at")), False))
        g = pc.if_else(settled, used.column("y"), used.column("own"))
        got = used.select(self.keys).append_column("g", pc.add(g, used.column("w")) if self.adds_weight else g)
        best = pa.concat_tables([got, own.select([*self.keys, "g"])]).group_by(self.keys).aggregate([("g", "min")]).rename_columns([*self.keys, "g"])
        out = as_local(state.sparkSession, best, ", ".join(f"{k} {dict(state.dtypes)[k]}" for k in self.keys) + ", g long")
        out._known = known.select([*self.keys, "x"])  # of the queued, and others
        return out

    def feasible(self, graph: PropertyGraph, state: DataFrame, queued: DataFrame, raised: DataFrame) -> DataFrame:
        if local_rows(queued) is not None and local_rows(raised) is not None:
            return self._held_feasible(graph, state, queued, raised)
        mine = queued.select(*self.keys).join(at(state, queued, "v", tuple(self.keys)).select(*self.keys, F.col(self._order).alias("at")), self.keys, "left")
        inputs = beside(mine.join(self.into(graph, queued), "v").select(*self.keys, "at", "src", "w"), f"{self.name}-inputs", queued)
        lost = raised.select(*self._with, F.col("v").alias("src"), F.lit(True).alias("lost"))
        known = at(state, inputs, "src", (*self._with, "src")).select(*self._with, F.col("v").alias("src"), F.col("x").alias("y"), F.col(self._order).alias("y_at"))
        used = inputs.join(known, [*self._with, "src"], "left").join(lost, [*self._with, "src"], "left")
        if self.starts is None:
            used = used.withColumn("own", F.col("src"))
        else:
            used = used.join(F.broadcast(self.starts.select(*self._with, F.col("v").alias("src"), F.col("x").alias("own"))), [*self._with, "src"], "left")
        settled = F.col("lost").isNull() & F.col("at").isNotNull() & (F.col("y_at") < F.col("at"))
        got = used.select(*self.keys, self._value(F.when(settled, F.col("y")).otherwise(F.col("own")), F.col("w")).alias("g"))
        own = self._own(queued).withColumnRenamed("own", "g")
        return got.unionByName(own).groupBy(*self.keys).agg(F.min("g").alias("g"))

    def _held_supported(self, graph: PropertyGraph, state: DataFrame, newly: DataFrame, raised: DataFrame) -> DataFrame:
        """`supported` of held rows, as `_held_feasible`."""
        source = [*self._with, "src"]
        out = beside(newly.select(*self._with, F.col("v").alias("src")).join(self.out_of(graph, newly), "src").select(*source, F.col("dst").alias("v"), "w"), f"{self.name}-readers", newly)
        arcs, up = out.toArrow(), raised.toArrow().select([*self.keys, "g"])
        known = looked_up(state, pa.concat_tables([newly.toArrow().select(self.keys), arcs.select(self.keys)]), self.keys, list(dict.fromkeys([*self.keys, "x", self._order])))
        order = known.column(self._order)
        theirs = joined(known.select([*self.keys, "x"]).append_column("z_at", order), up.append_column("up", pa.array([True] * up.num_rows, pa.bool_())), self.keys)
        theirs = theirs.append_column("z", pc.if_else(pc.is_valid(theirs.column("up")), theirs.column("g"), theirs.column("x"))).select([*self.keys, "z", "z_at"])
        mine = known.select(self.keys).rename_columns(source).append_column("y", known.column("x")).append_column("y_at", order)
        both = joined(joined(arcs, mine, source, "inner"), theirs, self.keys, "inner")
        y = pc.add(both.column("y"), both.column("w")) if self.adds_weight else both.column("y")
        keep = pc.fill_null(pc.and_(pc.less_equal(both.column("y_at"), both.column("z_at")), pc.less_equal(y, both.column("z"))), False)
        rows = both.filter(keep).select(self.keys).group_by(self.keys).aggregate([])
        return as_local(state.sparkSession, rows, ", ".join(f"{k} {dict(state.dtypes)[k]}" for k in self.keys))

    def supported(self, graph: PropertyGraph, state: DataFrame, newly: DataFrame, raised: DataFrame) -> DataFrame:
        if local_rows(newly) is not None and local_rows(raised) is not None:
            return self._held_supported(graph, state, newly, raised)
        old = at(state, newly, "v", tuple(self.keys)).select(*self._with, F.col("v").alias("src"), F.col("x").alias("y"), F.col(self._order).alias("y_at"))
        gone = newly.select(*self._with, F.col("v").alias("src")).join(old, [*self._with, "src"])
        out = gone.join(self.out_of(graph, newly), "src").withColumnRenamed("dst", "v").select(*self.keys, "y", "y_at", "w")
        out = beside(out, f"{self.name}-readers", newly)
        theirs = at(state, out, "v", tuple(self.keys)).select(*self.keys, F.col("x"), F.col(self._order).alias("z_at")).join(raised.select(*self.keys, "g", F.lit(True).alias("up")), self.keys, "left").withColumn("z", F.when(F.col("up"), F.col("g")).otherwise(F.col("x")))
        held_up = (F.col("y_at") <= F.col("z_at")) & (self._value(F.col("y"), F.col("w")) <= F.col("z"))
        return out.join(theirs, self.keys).where(held_up).select(*self.keys).distinct()

    def contributors(self, graph: PropertyGraph, state: DataFrame) -> DataFrame:
        mine = state.select(*self.keys, "x", F.col(self._order).alias("at"))
        theirs = state.select(*self._with, F.col("v").alias("src"), F.col("x").alias("y"), F.col(self._order).alias("y_at"))
        pairs = mine.join(self.arcs(graph).withColumnRenamed("dst", "v"), "v").join(theirs, [*self._with, "src"])
        return pairs.where((self._value(F.col("y"), F.col("w")) == F.col("x")) & (F.col("y_at") < F.col("at"))).select(*self.keys, F.col("src").alias("by_v"))


def explain_scope(spec: Spec) -> str:
    """What an author has to settle for a scope function, in one line each."""
    rows = {
        "state": f"{', '.join(spec.keys)} -> x" + (", ts" if spec.stamped else ""),
        "order": "by ts" if spec.stamped else "by value",
        "class": spec.classify(),
        "auxiliary": spec.auxiliary,
        "first scope": (type(spec).start.__doc__ or Spec.start.__doc__ or "").strip(),
        "seeds": (type(spec).seeds.__doc__ or Spec.seeds.__doc__ or "").strip(),
    }
    return "\n".join(f"{k}: {' '.join(v.split())}" for k, v in rows.items())
