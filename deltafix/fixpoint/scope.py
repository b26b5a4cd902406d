"""Scope functions: from the old fixpoint and the seeds of a batch (the variables
whose input set it changed, and new ones, at their initial values) to a feasible
state and a scope that holds every variable whose condition may fail.

All return (state, scope) and count what they did in the metrics. The state's
`_touched` has the keys that were raised; False: it is another table altogether.
"""

from __future__ import annotations

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph
from deltafix.graph.store import as_local, at, held, joined, laid_over, local_rows, looked_up
from deltafix.session import written

from .spec import Spec


def _stamped_start(spec: Spec, graph: PropertyGraph) -> DataFrame:
    first = spec.initial(graph)
    return first.withColumn("ts", F.lit(0).cast("long")) if spec.stamped else first


def restart(spec: Spec, graph: PropertyGraph, state: DataFrame, seeds: DataFrame, metrics) -> tuple[DataFrame, DataFrame]:
    """Everything back to its initial value."""
    out = written(_stamped_start(spec, graph), f"{spec.name}-initial")
    out._touched = False
    return out, spec.start(graph)


def reset_closure(spec: Spec, graph: PropertyGraph, seeds: DataFrame, metrics=None) -> DataFrame:
    """The seeds, and all that read them, directly or not."""
    rim, n = seeds, seeds.count()
    seen = rim
    while n:
        if metrics is not None:
            metrics.passes += 1
            metrics.inspected_keys += n
        rim, n = held(spec.readers(graph, rim).join(seen, spec.keys, "left_anti"), "reset", local_rows(rim))
        if n:
            seen = seen.union(rim)
    return seen


def reset(spec: Spec, graph: PropertyGraph, state: DataFrame, seeds: DataFrame, metrics) -> tuple[DataFrame, DataFrame]:
    """All that may be affected, by the graph alone, back to its initial value."""
    scope = written(reset_closure(spec, graph, seeds, metrics), "reset-scope")
    metrics.scope_size = scope.count()
    back = _stamped_start(spec, graph).join(scope, spec.keys, "left_semi")
    kept = state.join(scope, spec.keys, "left_anti")
    out = written(kept.select(*back.columns).unionByName(back), "repaired")
    out._touched = False
    return out, scope


def ordered(spec: Spec, graph: PropertyGraph, state: DataFrame, seeds: DataFrame, metrics) -> tuple[DataFrame, DataFrame]:
    """Raise only what lost its support, all queued variables in one pass.

    A pass recomputes the queued ones from inputs settled before them in the old
    run; inputs raised so far count as initial. Whoever is better than that is
    raised, and those that it may have held up at their present value (a raised
    one's is the repaired value, which may rest on an input raised only later)
    are queued. Raised rows keep their stamp: only the step writes stamps. As
    long as few are queued, they are held, and a pass reads the folders of their
    keys alone.
    """
    ids = tuple(spec.keys)
    queued, scope, n = seeds, seeds.select(*ids), None
    none = state.select(*ids, F.col("x").alias("g")).limit(0)
    none = as_local(state.sparkSession, none.toArrow(), none.schema)
    raised: DataFrame | None = None
    n = local_rows(seeds)
    n = seeds.count() if n is None else n
    while n:
        metrics.passes += 1
        metrics.inspected_keys += n
        had = none if raised is None else raised
        g = spec.feasible(graph, state, queued, had)
        old = at(state, queued, "v", ids).select(*ids, "x")
        if local_rows(g) is not None and local_rows(had) is not None:
            newly, n = _held_raised(state, g, had, ids)
            if not n:
                break
            metrics.raised += n
            rest = joined(had.toArrow().select([*ids, "g"]), newly.toArrow().select(list(ids)), list(ids), "left anti")
            raised = as_local(state.sparkSession, pa.concat_tables([rest, newly.toArrow()]), newly.schema)
            queued, n = held(spec.supported(graph, state, newly, raised), "queued", n)
            continue
        before = had.select(*ids, F.col("g").alias("g_before"), F.lit(True).alias("was"))
        judged = g.join(old, spec.keys).join(before, spec.keys, "left")
        too_good = F.col("g").isNull() | (F.col("x") < F.col("g"))
        moved = F.col("was").isNull() | ~F.col("g").eqNullSafe(F.col("g_before"))
        newly, n = held(judged.where(too_good & moved).select(*ids, "g"), "raised", local_rows(queued))
        if not n:
            break
        metrics.raised += n
        small = local_rows(newly)
        raised = newly if raised is None else held(raised.join(newly.select(*ids), spec.keys, "left_anti").unionByName(newly), "raised-all", small and local_rows(raised) and small + local_rows(raised))[0]
        queued, n = held(spec.supported(graph, state, newly, raised), "queued", small)
    repaired = state
    if raised is not None:
        low = at(state, raised, "v", ids).join(raised.withColumn("_g", F.col("g")).drop("g"), spec.keys)
        rows = low.withColumn("x", F.col("_g")).withColumn("_op", F.when(F.col("_g").isNull(), "-").otherwise("+")).select(*state.columns, "_op")
        repaired = laid_over(state, held(rows, "raised-rows", local_rows(raised))[0], ids, "repaired")
        scope = scope.unionByName(raised.select(*ids)).distinct()
        repaired._touched = raised
    scope, metrics.scope_size = held(scope, "scope", local_rows(seeds))
    return repaired, scope


def _held_raised(state: DataFrame, g: DataFrame, had: DataFrame, ids: tuple[str, ...]) -> tuple[DataFrame, int]:
    """What a pass raises of held rows, and their number."""
    keys, new = list(ids), g.toArrow().select([*ids, "g"])
    old = getattr(g, "_known", None)
    old = looked_up(state, new, keys, [*ids, "x"]) if old is None else old
    before = had.toArrow().select([*ids, "g"]).rename_columns([*ids, "g_before"])
    before = before.append_column("was", pa.array([True] * before.num_rows, pa.bool_()))
    both = joined(joined(new, old, keys, "inner"), before, keys)
    value = both.column("g")
    too_good = pc.or_(pc.is_null(value), pc.fill_null(pc.less(both.column("x"), value), False))
    same = pc.or_(pc.and_(pc.is_null(value), pc.is_null(both.column("g_before"))), pc.fill_null(pc.equal(value, both.column("g_before")), False))
    moved = pc.or_(pc.is_null(both.column("was")), pc.invert(same))
    rows = both.filter(pc.and_(too_good, moved)).select([*ids, "g"])
    return as_local(state.sparkSession, rows, g.schema), rows.num_rows


def ordered_serial(spec: Spec, graph: PropertyGraph, state: DataFrame, seeds: DataFrame, metrics) -> tuple[DataFrame, DataFrame]:
    """One variable at a time, in settle order; raised inputs count with their
    repaired value. For traces and tests on small graphs: every step is a job."""
    order = "ts" if spec.stamped else "x"
    queue = {tuple(r) for r in seeds.collect()}
    at = {tuple(r[k] for k in spec.keys): r[order] for r in state.select(*dict.fromkeys([*spec.keys, order])).collect()}
    done, scope, now = set(), set(queue), state
    while queue:
        key = min(queue, key=lambda k: (at.get(k) is None, at.get(k) or 0, k))
        queue.discard(key)
        done.add(key)
        metrics.passes += 1
        one = state.sparkSession.createDataFrame([key], ", ".join(f"{k} {dict(state.dtypes)[k]}" for k in spec.keys))
        mine = now.join(one, spec.keys).select("x").first()
        g = spec.feasible(graph, now, one, now.select(*spec.keys, F.col("x").alias("g")).limit(0)).select("g").first()
        value = g.g if g else None
        if mine is None or (value is not None and mine.x >= value):
            continue
        metrics.raised += 1
        scope.add(key)
        hit = F.lit(True)
        for k, v in zip(spec.keys, key, strict=True):
            hit = hit & (F.col(k) == v)
        woken = {tuple(r) for r in spec.supported(graph, state, one, now.select(*spec.keys, F.col("x").alias("g")).limit(0)).collect()}
        queue |= {k for k in woken if k not in done}
        now = written(now.withColumn("x", F.when(hit, F.lit(value).cast("long")).otherwise(F.col("x"))).where("x IS NOT NULL"), "serial")
    kind = ", ".join(f"{k} {dict(state.dtypes)[k]}" for k in spec.keys)
    metrics.scope_size = len(scope)
    now = now.select("*")
    now._touched = False
    return now, state.sparkSession.createDataFrame(sorted(scope), kind)


REPAIRS = {"restart": restart, "reset": reset, "ordered": ordered, "ordered_serial": ordered_serial}
