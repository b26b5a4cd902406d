"""Graph simulation: the greatest relation between a graph and a pattern in which
labels agree and every arc of the pattern from a matched pair is followed by one
of the graph to a matched pair.

State: (v, u, x, ts) for pairs of equal label; x = 1 while matched, 0 since the
time ts. Other pairs never match and are not stored. The pattern is two small
tables, held as Python lists and broadcast.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult, Metrics, counted, incrementalise, run_batch
from deltafix.fixpoint.spec import Spec
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.graph.store import at, beside
from deltafix.session import written


@dataclass(frozen=True)
class Pattern:
    """labels: of pattern node -> label; arcs between pattern nodes."""

    labels: dict[int, str]
    arcs: list[tuple[int, int]]

    def nodes_table(self, spark: SparkSession) -> DataFrame:
        return F.broadcast(spark.createDataFrame(sorted(self.labels.items()), "u int, label string"))

    def arcs_table(self, spark: SparkSession) -> DataFrame:
        return F.broadcast(spark.createDataFrame(sorted(set(self.arcs)), "u int, u2 int"))


@dataclass
class SimSpec(Spec):
    pattern: Pattern
    name: str = "sim"
    keys: list[str] = field(default_factory=lambda: ["v", "u"])
    stamped: bool = True

    def initial(self, graph: PropertyGraph) -> DataFrame:
        return self.initial_at(graph, graph.vertices)

    def initial_at(self, graph: PropertyGraph, fresh: DataFrame) -> DataFrame:
        nodes = self.pattern.nodes_table(graph.edges.sparkSession)
        return fresh.join(nodes, "label").select(F.col("id").alias("v"), "u", F.lit(1).cast("long").alias("x"))

    def start(self, graph: PropertyGraph) -> DataFrame:
        """Pairs whose pattern node has an arc; others match by label alone."""
        inner = sorted({u for u, _ in self.pattern.arcs})
        return self.initial(graph).where(F.col("u").isin(inner)).select("v", "u")

    def _reach(self, graph: PropertyGraph, keys: DataFrame, frontier: DataFrame) -> DataFrame:
        """keys with u2 and v2: for each pattern arc of a pair, the out-neighbours."""
        need = self.pattern.arcs_table(graph.edges.sparkSession)
        arcs = graph.out_arcs(frontier).select(F.col("src").alias("v"), F.col("dst").alias("v2"))
        return beside(keys.join(need, "u").join(arcs, "v"), "sim-reach", frontier)

    def _back(self, graph: PropertyGraph, changed: DataFrame) -> DataFrame:
        """Pairs (and what else `changed` has) that read the changed ones, by arcs alone."""
        need = self.pattern.arcs_table(graph.edges.sparkSession)
        rest = [c for c in changed.columns if c not in ("v", "u", "x", "ts", "g")]
        arcs = graph.in_arcs(changed).select("src", "dst")
        back = changed.select(F.col("v").alias("dst"), F.col("u").alias("u2"), *rest).join(need, "u2").join(arcs, "dst")
        return back.select(F.col("src").alias("v"), "u", *rest).distinct()

    def _full(self, keys: DataFrame, got: DataFrame) -> DataFrame:
        need = self.pattern.arcs_table(keys.sparkSession)
        out_arcs = F.broadcast(need.groupBy("u").agg(F.count("*").alias("need")))
        return keys.join(out_arcs, "u", "left").join(got.distinct().groupBy("v", "u").agg(F.count("*").alias("got")), ["v", "u"], "left").withColumn("all", F.coalesce("got", F.lit(0)) >= F.coalesce("need", F.lit(0)))

    def evaluate(self, graph: PropertyGraph, state: DataFrame, scope: DataFrame) -> DataFrame:
        mine = at(state, scope, "v", ("v", "u")).where("x = 1").select("v", "u")
        live = beside(scope.select("v", "u").join(mine, ["v", "u"], "left_semi"), "sim-live", scope)
        reach = self._reach(graph, live, live)
        # one row for each pair and pattern arc that has support
        matched = at(state, reach, "v2").where("x = 1").select(F.col("v").alias("v2"), F.col("u").alias("u2"))
        got = reach.join(matched, ["v2", "u2"], "left_semi").select("v", "u", "u2")
        return self._full(live, got).select("v", "u", F.when(F.col("all"), 1).otherwise(0).cast("long").alias("x"))

    def readers(self, graph: PropertyGraph, changed: DataFrame) -> DataFrame:
        back = beside(self._back(graph, changed), "sim-readers", changed)
        return back.select("v", "u").distinct().join(self.initial_at(graph, graph.vertices_at(back)), ["v", "u"], "left_semi")

    def seeds(self, graph: PropertyGraph, state: DataFrame, change: DataFrame) -> DataFrame:
        """Tails of changed arcs with each pattern node of their label."""
        tails = beside(change.select(F.col("src").alias("v")).distinct(), "sim-tails", change)
        return self.initial_at(graph, graph.vertices_at(tails)).select("v", "u").join(tails, "v", "left_semi")

    def feasible(self, graph: PropertyGraph, state: DataFrame, queued: DataFrame, raised: DataFrame) -> DataFrame:
        """False pairs are tested again: an out-neighbour pair counts as false only
        if it turned false earlier and is not raised. Higher means less far along,
        so g is 1 where the pair must go back to matched."""
        mine = at(state, queued, "v", ("v", "u")).where("x = 0").select("v", "u", "ts")
        false = beside(queued.select("v", "u").join(mine, ["v", "u"]), "sim-false", queued)
        reach = self._reach(graph, false, false)
        # pairs of equal label have a row in the state, others never match
        old = at(state, reach, "v2").select(F.col("v").alias("v2"), F.col("u").alias("u2"), F.col("x").alias("x2"), F.col("ts").alias("ts2"))
        up = raised.select(F.col("v").alias("v2"), F.col("u").alias("u2"), F.lit(True).alias("up"))
        judged = reach.join(old, ["v2", "u2"]).join(up, ["v2", "u2"], "left")
        earlier_false = (F.col("x2") == 0) & F.col("up").isNull() & (F.col("ts2") < F.col("ts"))
        got = judged.where(~F.coalesce(earlier_false, F.lit(False))).select("v", "u", "u2")
        return self._full(false, got).where("all").select("v", "u", F.lit(1).cast("long").alias("g"))

    def supported(self, graph: PropertyGraph, state: DataFrame, newly: DataFrame, raised: DataFrame) -> DataFrame:
        times = newly.select("v", "u").join(at(state, newly, "v", ("v", "u")).select("v", "u", F.col("ts").alias("y_at")), ["v", "u"])
        times = beside(times, "sim-times", newly)
        back = beside(self._back(graph, times), "sim-back", times)
        theirs = at(state, back, "v", ("v", "u")).where("x = 0").select("v", "u", F.col("ts").alias("z_at"))
        return back.join(theirs, ["v", "u"]).where("y_at <= z_at").select("v", "u").distinct()

    def contributors(self, graph: PropertyGraph, state: DataFrame) -> DataFrame:
        need = self.pattern.arcs_table(graph.edges.sparkSession)
        false = state.where("x = 0")
        reach = false.select("v", "u", "ts").join(need, "u").join(graph.edges.select(F.col("src").alias("v"), F.col("dst").alias("v2")), "v")
        old = false.select(F.col("v").alias("v2"), F.col("u").alias("u2"), F.col("ts").alias("ts2"))
        return reach.join(old, ["v2", "u2"]).where("ts2 < ts").select("v", "u", F.col("v2").alias("by_v"), F.col("u2").alias("by_u"))


def batch(graph: PropertyGraph, pattern: Pattern, counter: str = "recomputed", **options) -> FixpointResult:
    """counter 'recomputed' joins the frontier's pairs with the graph again;
    'stored' keeps for each vertex and pattern node the number of matched
    out-neighbours, and only takes the newly dropped off."""
    if counter == "recomputed":
        return run_batch(SimSpec(pattern), graph, **options)
    if counter != "stored":
        raise ValueError(f"unknown counter {counter}")
    spark = graph.edges.sparkSession
    spec, m = SimSpec(pattern), Metrics()
    pairs = written(spec.initial(graph).select("v", "u"), "sim-pairs")
    need = pattern.arcs_table(spark)
    arcs = graph.edges.select(F.col("src").alias("v"), F.col("dst").alias("v2"))
    start = written(arcs.join(pairs.select(F.col("v").alias("v2"), F.col("u").alias("u2")), "v2").groupBy("v", "u2").agg(F.count("*").alias("n")), "sim-counters")
    asked = pairs.join(need, "u")
    empty = asked.join(start, ["v", "u2"], "left_anti")
    log, drops, clock = None, None, 0
    zero = empty.select("v", "u").distinct()
    while True:
        clock += 1
        fresh = zero if log is None else zero.join(log, ["v", "u"], "left_anti")
        now, n = counted(fresh.withColumn("ts", F.lit(clock).cast("long")), "sim-dropped")
        if not n:
            break
        m.rounds += 1
        m.improved.append(n)
        log = now if log is None else log.unionByName(now)
        taken = arcs.join(now.select(F.col("v").alias("v2"), F.col("u").alias("u2")), "v2").groupBy("v", "u2").agg(F.count("*").alias("n"))
        taken = written(taken, "sim-taken")
        drops = taken if drops is None else drops.unionByName(taken)
        gone = drops.join(taken.select("v", "u2"), ["v", "u2"], "left_semi").groupBy("v", "u2").agg(F.sum("n").alias("gone"))
        zero = start.join(gone, ["v", "u2"]).where("n = gone").join(need, "u2").join(pairs, ["v", "u"], "left_semi").select("v", "u").distinct()
    done = pairs.withColumn("d", F.lit(1)) if log is None else pairs
    if log is None:
        state = done.select("v", "u", F.lit(1).cast("long").alias("x"), F.lit(0).cast("long").alias("ts"))
    else:
        state = pairs.join(log, ["v", "u"], "left").select("v", "u", F.when(F.col("ts").isNull(), 1).otherwise(0).cast("long").alias("x"), F.coalesce("ts", F.lit(0).cast("long")).alias("ts"))
    return FixpointResult(written(state, "sim-state"), m, clock=clock)


def incremental(graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch, pattern: Pattern, repair: str = "ordered", **options) -> FixpointResult:
    return incrementalise(SimSpec(pattern), repair)(graph, old, batch, **options)


def matches(result: FixpointResult | DataFrame, pattern: Pattern, require_all: bool = True) -> DataFrame:
    """(v, u) of matched pairs; empty if some pattern node has none, unless
    require_all is off. The rule is for the answer only, never for the state."""
    state = result if isinstance(result, DataFrame) else result.state
    out = state.where("x = 1").select("v", "u")
    if not require_all:
        return out
    found = out.agg(F.count_distinct("u").alias("n"))
    return out.join(F.broadcast(found.where(F.col("n") == len(pattern.labels))), F.lit(True), "left_semi")


def dual(graph: PropertyGraph, pattern: Pattern) -> FixpointResult:
    """Dual simulation: parents must be matched as well. Both directions in turn."""
    rev = PropertyGraph(graph.vertices, graph.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w", "label"), True)
    down, up = SimSpec(pattern), SimSpec(Pattern(pattern.labels, [(b, a) for a, b in pattern.arcs]))
    state = written(down.initial(graph).withColumn("ts", F.lit(0).cast("long")), "dual")
    m = Metrics()
    while True:
        total = 0
        for spec, g in ((down, graph), (up, rev)):
            from deltafix.fixpoint.engine import run_fixpoint

            got = run_fixpoint(spec, g, state, state.where("x = 1").select("v", "u"), metrics=m)
            total += sum(m.improved)
            m.improved.clear()
            state = written(got.state, "dual")
        if not total:
            return FixpointResult(state, m)
