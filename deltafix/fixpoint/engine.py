"""The loop that runs a specification to its fixpoint.

A round writes only the rows that improved. As values move one way, the current
value of a key is the least of what the base and the rounds so far have; so
neither the state nor the graph is rewritten, and a round costs a scan of them
with a join to the (small) frontier. Every few rounds the rounds' rows are
merged. The number of improved rows comes from the job that writes them.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.graph import store
from deltafix.graph.delta import difference
from deltafix.graph.model import PropertyGraph
from deltafix.graph.store import LOCAL_ROWS, as_local, at, beside, held, joined, keyed, laid_over, local_rows, looked_up, written

from .spec import Spec

MERGE_EVERY = 8


class RoundLimit(RuntimeError):
    pass


@dataclass
class Metrics:
    rounds: int = 0
    passes: int = 0
    step_s: float = 0.0
    repair_s: float = 0.0
    inspected_keys: int = 0
    inspected_edges: int = 0
    scope_size: int = 0
    raised: int = 0
    improved: list[int] = field(default_factory=list)

    @property
    def repair_share(self) -> float:
        whole = self.step_s + self.repair_s
        return self.repair_s / whole if whole else 0.0


@dataclass
class FixpointResult:
    state: DataFrame
    metrics: Metrics
    changes: DataFrame | None = None
    clock: int = 0
    scope: DataFrame | None = None
    trace: list[DataFrame] = field(default_factory=list)
    #: Rows that the rounds improved, a key perhaps several times.
    log: DataFrame | None = None
    #: The graph that the answer is of, if the run made it.
    graph: PropertyGraph | None = None


def counted(df: DataFrame, name: str, expect: int | None = None) -> tuple[DataFrame, int]:
    """`df` computed once, as a table or (if small) held, and its rows counted by the same job."""
    return held(df, name, expect)


def latest(spec: Spec, log: DataFrame) -> DataFrame:
    """Of the rows of some rounds the last one of each key."""
    keep = F.min_by(F.struct("x", *(["ts"] if spec.stamped else [])), "x")
    return log.groupBy(*spec.keys).agg(keep.alias("r")).select(*spec.keys, "r.*")


def current(spec: Spec, base: DataFrame, log: DataFrame | None) -> DataFrame:
    """The base with the rows of the rounds so far laid over it."""
    if log is None:
        return base
    last = log.groupBy(*spec.keys).agg(F.min_by(F.struct("x", *(["ts"] if spec.stamped else [])), "x").alias("now"))
    extra = [F.coalesce("now.ts", "ts").alias("ts")] if spec.stamped else []
    return base.join(last, spec.keys, "full").select(*spec.keys, F.coalesce("now.x", "x").alias("x"), *extra)


def improvements(spec: Spec, candidates: DataFrame, base: DataFrame, log: DataFrame | None, clock: int) -> DataFrame:
    """Candidates that are further along than what their key has."""
    if local_rows(candidates) is not None and (log is None or local_rows(log) is not None):
        return _held_improvements(spec, candidates, base, log, clock)
    have = candidates.join(at(base, candidates, "v", tuple(spec.keys)).select(*spec.keys, F.col("x").alias("_base")), spec.keys, "left")
    now = F.col("_base")
    if log is not None:
        have = have.join(log.groupBy(*spec.keys).agg(F.min("x").alias("_log")), spec.keys, "left")
        now = F.coalesce(F.least("_base", "_log"), "_base", "_log")
    out = have.where(spec.better(F.col("x"), now)).select(*spec.keys, "x")
    return out.withColumn("ts", F.lit(clock).cast("long")) if spec.stamped else out


def _held_improvements(spec: Spec, candidates: DataFrame, base: DataFrame, log: DataFrame | None, clock: int) -> DataFrame:
    """`improvements` of held candidates: one read, of the states that they ask for."""
    rows = candidates.toArrow().select([*spec.keys, "x"])
    known = looked_up(base, rows, spec.keys, [*spec.keys, "x"]).rename_columns([*spec.keys, "now"])
    if log is not None:
        seen = log.toArrow().select([*spec.keys, "x"]).rename_columns([*spec.keys, "now"])
        known = pa.concat_tables([known, seen]).group_by(spec.keys).aggregate([("now", "min")]).rename_columns([*spec.keys, "now"])
    have = joined(rows, known, spec.keys)
    better = pc.and_(pc.is_valid(have.column("x")), pc.fill_null(pc.less(have.column("x"), have.column("now")), True))
    out = have.filter(better).select([*spec.keys, "x"])
    kinds = dict(base.dtypes)
    schema = ", ".join(f"{k} {kinds[k]}" for k in spec.keys) + ", x long"
    if spec.stamped:
        out, schema = out.append_column("ts", pa.array([clock] * out.num_rows, pa.int64())), schema + ", ts long"
    return as_local(base.sparkSession, out, schema)


def run_fixpoint(spec: Spec, graph: PropertyGraph, state: DataFrame, scope: DataFrame, *, clock: int = 0, policy: str = "all", delta: int = 0, max_rounds: int = 10_000, keep_trace: bool = False, metrics: Metrics | None = None) -> FixpointResult:
    """Resume from a feasible state and a valid scope until nothing improves.

    policy 'all' takes the whole scope in a round, 'min_bucket' only candidates
    within `delta` of the least one (the rest wait), 'one' a single row (for
    tests). clock: the stamp before the first round.
    """
    if policy not in ("all", "min_bucket", "one"):
        raise ValueError(f"unknown policy {policy}")
    m = metrics or Metrics()
    began = time.perf_counter()
    log, trace = None, []
    # a frontier that was small is likely to stay so; then it is held, not written
    size, few = local_rows(scope), getattr(state, "_keyed", None) is not None
    candidates, waiting = beside(spec.evaluate(graph, state, scope), f"{spec.name}-candidates", scope), None
    for n in range(max_rounds + 1):
        clock += 1
        better = improvements(spec, candidates, state, log, clock)
        if policy == "all":
            improved, rows = counted(better, f"{spec.name}-round", size)
            size, few = rows, few and local_rows(improved) is not None
        else:
            improved, rows, waiting = _selected(spec, better, policy, delta)
        if not rows:
            break
        if n == max_rounds:
            raise RoundLimit(f"{spec.name}: not at its fixpoint after {max_rounds} rounds")
        m.rounds += 1
        m.inspected_keys += rows
        m.improved.append(rows)
        log = improved if log is None else _and(log, improved)
        if m.rounds % MERGE_EVERY == 0:
            log = held(latest(spec, log), f"{spec.name}-log", sum(m.improved))[0]
        if keep_trace:
            trace.append(improved)
        candidates = beside(spec.push(graph, _seen(spec, state, log, few), improved), f"{spec.name}-candidates", improved)
        if waiting is not None:
            candidates = candidates.unionByName(waiting).groupBy(*spec.keys).agg(F.min("x").alias("x"))
    out = current(spec, state, log)
    m.step_s += time.perf_counter() - began
    return FixpointResult(out, m, clock=clock, trace=trace, log=log)


def _and(log: DataFrame, improved: DataFrame) -> DataFrame:
    """Both, held as one as long as they are few."""
    a, b = local_rows(log), local_rows(improved)
    if a is None or b is None or a + b > LOCAL_ROWS:
        return log.unionByName(improved)
    return as_local(log.sparkSession, pa.concat_tables([log.toArrow(), improved.toArrow().select(log.columns)]), log.schema)


def _seen(spec: Spec, state: DataFrame, log: DataFrame, few: bool) -> DataFrame:
    """The state that a step looks at."""
    if not spec.reads_state:
        return state
    if not few:
        return current(spec, state, log)
    now = held(latest(spec, log).withColumn("_op", F.lit("+")), f"{spec.name}-now", 0)[0]
    return laid_over(state, now.select(*state.columns, "_op"), tuple(spec.keys), f"{spec.name}-state")


def _selected(spec: Spec, better: DataFrame, policy: str, delta: int) -> tuple[DataFrame, int, DataFrame]:
    """Improved rows that a policy takes now, their number, and the others."""
    all_rows, rows = counted(better, f"{spec.name}-queue")
    if not rows:
        return all_rows, 0, all_rows.select(*spec.keys, "x")
    if policy == "one":
        first = all_rows.orderBy("x", *spec.keys).limit(1)
    else:
        low = all_rows.agg(F.min("x")).first()[0]
        first = all_rows.where(F.col("x") <= low + delta)
    first, taken = counted(first, f"{spec.name}-bucket")
    rest = all_rows.join(first.select(*spec.keys), spec.keys, "left_anti").select(*spec.keys, "x")
    return first, taken, rest


def run_batch(spec: Spec, graph: PropertyGraph, **options) -> FixpointResult:
    """The batch algorithm: initial values, first scope, and the loop."""
    state = spec.initial(graph)
    if spec.stamped:
        state = state.withColumn("ts", F.lit(0).cast("long"))
    out = run_fixpoint(spec, graph, written(state, f"{spec.name}-initial"), spec.start(graph), **options)
    out.state = keyed(out.state, f"{spec.name}-state", tuple(spec.keys)) if graph.tables else written(out.state, f"{spec.name}-state")
    return out


def incrementalise(spec: Spec, repair: str = "ordered"):
    """The incremental algorithm that a scope function gives: (G, old, dG) -> result.

    `G` is the graph before the batch, `old` the result on it.
    """
    from . import scope as scopes

    if repair not in scopes.REPAIRS:
        raise ValueError(f"unknown repair kind {repair}; known are {', '.join(scopes.REPAIRS)}")

    def advance(graph: PropertyGraph, old: FixpointResult, batch, **options) -> FixpointResult:
        from deltafix.graph.delta import apply_updates, net

        m = Metrics()
        began = time.perf_counter()
        small = graph.tables is not None
        if small:
            batch = type(batch)(held(batch.edges, "batch", 0)[0], batch.vertices)
        change, n = held(net(graph, batch), "net", 0 if small else None)
        after = apply_updates(graph, batch, change)
        if not small:
            after = after.with_edges(written(after.edges, "edges"))
        base, gone = old.state, None
        if batch.vertices is not None:
            gone, some = held(graph.vertices.join(after.vertices, "id", "left_anti").select(F.col("id").alias("v")), "gone", 0 if small else None)
            if some:
                dead = base.join(gone, "v", "left_semi").withColumn("_op", F.lit("-"))
                base = laid_over(base, dead, tuple(spec.keys), f"{spec.name}-state")
        fresh = _fresh(spec, graph, after, change, batch, base)
        if fresh is not None:
            base = laid_over(base, fresh.withColumn("_op", F.lit("+")), tuple(spec.keys), f"{spec.name}-state")
        seeds = spec.seeds(after, base, change)
        if gone is not None:
            seeds = seeds.join(gone, "v", "left_anti")
        if fresh is not None:
            seeds = seeds.unionByName(fresh.select(*spec.keys)).distinct()
        if small and 4 * n > LOCAL_ROWS:
            # few of them may be worth it
            seeds = held(spec.worth(base, seeds, change), "seeds", 0)[0]
        else:
            seeds = spec.worth(base, held(seeds, "seeds", 4 * n if small else None)[0], change)
        met = store.met
        repaired, scope = scopes.REPAIRS[repair](spec, after, base, seeds, m)
        m.repair_s = time.perf_counter() - began
        out = run_fixpoint(spec, after, repaired, scope, clock=old.clock, metrics=m, **options)
        began = time.perf_counter()
        out.scope, out.graph = scope, after
        touched = getattr(repaired, "_touched", None)
        if small and touched is not False:
            _finish(spec, old.state, repaired, touched, fresh, out)
        else:
            out.state = keyed(out.state, f"{spec.name}-state", tuple(spec.keys)) if small else written(out.state, f"{spec.name}-state")
            out.changes = difference(old.state, out.state, spec.keys, ["x"])
        m.step_s += time.perf_counter() - began
        m.inspected_edges = store.met - met
        return out

    return advance


def _fresh(spec: Spec, graph: PropertyGraph, after: PropertyGraph, change: DataFrame, batch, base: DataFrame) -> DataFrame | None:
    """Initial rows that the batch's new vertices bring; None without any."""
    if graph.tables and after.tables[0] is graph.tables[0]:
        return None
    known = graph.vertices.select("id")
    if batch.vertices is None:
        ends = change.where("op = '+'").select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        new = after.vertices.join(ends, "id", "left_semi").join(known, "id", "left_anti")
    else:
        new = after.vertices.join(known, "id", "left_anti")
    new, n = held(new, "fresh", local_rows(change))
    if not n:
        return None
    rows = spec.initial_at(after, new).join(base.select(*spec.keys), spec.keys, "left_anti")
    rows = rows.withColumn("ts", F.lit(0).cast("long")) if spec.stamped else rows
    return held(rows.select(*base.columns), "fresh-state", n)[0]


def _finish(spec: Spec, old: DataFrame, repaired: DataFrame, touched: DataFrame | None, fresh: DataFrame | None, out: FixpointResult) -> None:
    """The answer and its changes from the keys that were raised, improved or new."""
    ids = tuple(spec.keys)
    size = sum(out.metrics.improved) + out.metrics.raised
    new = None if out.log is None else latest(spec, out.log)
    parts = [d.select(*ids) for d in (touched, fresh, new) if d is not None]
    if not parts:
        out.state, out.changes = repaired, difference(old.limit(0), old.limit(0), list(ids), ["x"])
        return
    keys = parts[0]
    for p in parts[1:]:
        keys = keys.unionByName(p)
    keys, n = held(keys.distinct(), "touched", size)
    if new is not None:
        out.state = laid_over(repaired, held(new.select(*repaired.columns, F.lit("+").alias("_op")), "improved", size)[0], ids, f"{spec.name}-state")
    else:
        out.state = repaired
    then, now = (held(at(d, keys, "v", ids).join(keys, list(ids), "left_semi"), "touched-rows", n)[0] for d in (old, out.state))
    out.changes = held(difference(then, now, list(ids), ["x"]), "changes", n)[0]
