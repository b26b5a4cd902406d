"""The same incremental algorithms fed one update at a time."""

from __future__ import annotations

from collections.abc import Callable

from deltafix.baselines import units as grouped
from deltafix.fixpoint.engine import FixpointResult
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.workload.updates import as_batch, units


def process_unitwise(step, graph: PropertyGraph, old: FixpointResult, batch: UpdateBatch) -> FixpointResult:
    """step: (graph, old, one-update batch) -> result; updates go in order of seq.

    This is the sequential baseline: a loop on the driver over single updates.
    """
    spark = graph.edges.sparkSession
    now, g = old, graph
    for row in units(batch):
        one = as_batch(spark, [row])
        now = step(g, now, one)
        if now.graph is not None:
            g = now.graph
        else:
            g = g.apply(one)
            g = g if g.tables else g.settled()
    return now


def by_groups(make: Callable[[], grouped.Units], first: Callable[[PropertyGraph], FixpointResult], step, graph: PropertyGraph, batch: UpdateBatch) -> FixpointResult:
    """The same for many updates: tasks hold the groups of vertices that the edges and
    the updates connect, and take their updates one by one in memory (see `units`).

    first: the run before the updates. Where a group is too large for a task, the
    driver's loop does it all, by `step` over tables by key.
    """
    out = grouped.advance(make, graph, first(graph), batch)
    if out is None:
        stored = graph.stored()
        out = process_unitwise(step, stored, first(stored), batch)
    return out
