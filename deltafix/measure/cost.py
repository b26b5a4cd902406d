"""Cost measures: affected area, changed size, times and ratios."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.fixpoint.engine import FixpointResult
from deltafix.fixpoint.spec import Spec
from deltafix.graph.delta import difference, net
from deltafix.graph.model import PropertyGraph, UpdateBatch


def affected_area(spec: Spec, before: PropertyGraph, after: PropertyGraph, old: DataFrame, new: DataFrame, batch: UpdateBatch) -> DataFrame:
    """(keys, why): variables that a batch run on either graph treats otherwise.

    why is 'value' (the final value differs), 'input' (the input set differs) or
    'contributor' (what justifies the value differs); a key may have several.
    """
    keys = spec.keys
    value = difference(old, new, keys, ["x"]).select(*keys, F.lit("value").alias("why"))
    inputs = spec.seeds(after, old, net(before, batch)).select(*keys, F.lit("input").alias("why"))
    a, b = spec.contributors(before, old), spec.contributors(after, new)
    by = [c for c in a.columns if c.startswith("by_")]
    moved = a.join(b, [*keys, *by], "left_anti").union(b.join(a, [*keys, *by], "left_anti")).select(*keys, F.lit("contributor").alias("why"))
    return value.unionByName(inputs).unionByName(moved).distinct()


def affected_by_difference(old: DataFrame, new: DataFrame, touched: DataFrame, keys: list[str], values: list[str]) -> DataFrame:
    """The same for answers without contributors: values that differ, and inputs touched."""
    value = difference(old, new, keys, values).select(*keys, F.lit("value").alias("why"))
    return value.unionByName(touched.select(*keys, F.lit("input").alias("why"))).distinct()


def aff_ratio(area: DataFrame, state: DataFrame, keys: list[str]) -> float:
    """Affected variables in per cent of the state."""
    n = state.count()
    return 100.0 * area.select(*keys).distinct().count() / n if n else 0.0


def aff_outside_updates(area: DataFrame, change: DataFrame, key: str = "v") -> float:
    """Share of affected vertices that no update touches."""
    ends = change.select(F.explode(F.array("src", "dst")).alias(key)).distinct()
    all_keys = area.select(key).distinct()
    n = all_keys.count()
    return all_keys.join(ends, key, "left_anti").count() / n if n else 0.0


def changed_size(graph: PropertyGraph, batch: UpdateBatch, result: FixpointResult) -> DataFrame:
    """(updates, output, changed): the classical measure |dG| + |dO|."""
    g, o = net(graph, batch).agg(F.count("*").alias("updates")), result.changes.agg(F.count("*").alias("output"))
    return g.crossJoin(o).withColumn("changed", F.col("updates") + F.col("output"))


def time_run(fn: Callable[[], object], repeats: int = 5) -> float:
    """Mean seconds of some runs."""
    total = 0.0
    for _ in range(repeats):
        began = time.perf_counter()
        fn()
        total += time.perf_counter() - began
    return total / repeats


def unit_latency(step: Callable, graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> dict[str, float]:
    """Mean seconds of single insertions and deletions, each from the same state."""
    from deltafix.workload.updates import as_batch, units

    spent: dict[str, list[float]] = {"+": [], "-": []}
    for row in units(batch):
        one = as_batch(graph.edges.sparkSession, [row])
        spent[row["op"]].append(time_run(lambda one=one: step(graph, old, one), 1))
    return {k: sum(v) / len(v) for k, v in spent.items() if v}


def speedup(other: float, ours: float) -> float:
    return other / ours if ours else float("inf")


def state_bytes(state: DataFrame) -> int:
    """Bytes that the optimiser estimates for an answer."""
    return int(state._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().toString())


def report(name: str, result: FixpointResult) -> dict:
    """The counters of a run as one flat record."""
    m = result.metrics
    return {"name": name, "rounds": m.rounds, "passes": m.passes, "inspected_keys": m.inspected_keys, "scope": m.scope_size, "raised": m.raised, "repair_s": m.repair_s, "step_s": m.step_s, "repair_share": m.repair_share}
