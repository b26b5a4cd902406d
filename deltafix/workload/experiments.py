"""The experiments as sweeps that measure; each gives plain records.

Seconds depend on the machine; rounds, scope and affected share do not.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import SparkSession

from deltafix.baselines import rivals
from deltafix.baselines.unitwise import process_unitwise
from deltafix.fixpoint.engine import FixpointResult
from deltafix.graph.model import PropertyGraph
from deltafix.measure import cost
from deltafix.operators import cc, dfs, lcc, sim, sssp
from deltafix.session import written
from deltafix.workload import methods, temporal, updates
from deltafix.workload.synthetic import synthetic


def algorithms(graph: PropertyGraph) -> dict[str, dict[str, Callable]]:
    """batch, incremental and rival of each problem, with sources and pattern filled in."""
    src = updates.sources(graph, 2)
    p = methods.CYCLIC
    return {
        "sssp": {"batch": lambda g: sssp.batch(g, src), "incremental": lambda g, o, d, **k: sssp.incremental(g, o, d, src, **k), "rival": lambda g, o, d: rivals.sssp_batch(g, o, d, src)},
        "cc": {"batch": cc.batch, "incremental": cc.incremental, "rival": lambda g, o, d: FixpointResult(written(rivals.cc(g, d), "cc-rival"), o.metrics)},
        "sim": {"batch": lambda g: sim.batch(g, p), "incremental": lambda g, o, d, **k: sim.incremental(g, o, d, p, **k), "rival": lambda g, o, d: rivals.sim_matcher(g, o, d, p)},
        "lcc": {"batch": lcc.batch, "incremental": lcc.incremental, "rival": rivals.lcc_stream},
        "dfs": {"batch": dfs.batch, "incremental": dfs.incremental, "rival": rivals.dfs_subtree},
    }


def _timed(fn: Callable) -> tuple[float, object]:
    began = time.perf_counter()
    out = fn()
    return time.perf_counter() - began, out


def one(graph: PropertyGraph, problem: str, batch, kinds: tuple[str, ...] = ("batch", "incremental")) -> dict:
    """A problem on one batch: seconds of each kind, and the counters of the repair."""
    a = algorithms(graph)[problem]
    old = a["batch"](graph)
    after = graph.apply(batch)
    after = after.with_edges(written(after.edges, "after"))
    row: dict = {"problem": problem, "updates": batch.edges.count()}
    for k in kinds:
        if k == "batch":
            row["batch_s"], _ = _timed(lambda: a["batch"](after))
        elif k == "unitwise":
            row["unitwise_s"], _ = _timed(lambda: process_unitwise(a["incremental"], graph, old, batch))
        else:
            row[f"{k}_s"], out = _timed(lambda k=k: a[k](graph, old, batch))
            if k == "incremental":
                row |= cost.report(problem, out) | {"output": out.changes.count()}
    return row


def vary_updates(spark: SparkSession, sf_dir: str, problem: str, graph: str, percents: tuple[float, ...] = (2, 4, 8, 16, 32), mix: float = 0.5) -> list[dict]:
    g = methods.held(spark, sf_dir, graph)
    return [one(g, problem, updates.random_mix(g, p, mix)) | {"graph": graph, "percent": p} for p in percents]


def unit_updates(spark: SparkSession, sf_dir: str, problem: str, graph: str, op: str, n: int = 5) -> dict:
    """Mean seconds of single insertions or deletions."""
    g = methods.held(spark, sf_dir, graph)
    a = algorithms(g)[problem]
    return {"problem": problem, "graph": graph, "op": op} | cost.unit_latency(a["incremental"], g, a["batch"](g), updates.single(g, op, n))


def by_month(spark: SparkSession, sf_dir: str, problem: str, months: int = 5) -> list[dict]:
    name = "trade_arcs" if problem == "sim" else "trade"
    g = temporal.snapshots(spark, sf_dir, name, months)
    return [one(a, problem, temporal.monthly_delta(a, b)) | {"month": i} for i, (a, b) in enumerate(zip(g, g[1:], strict=False))]


def by_size(spark: SparkSession, problem: str, sizes: tuple[int, ...] = (10_000, 100_000, 1_000_000), percent: float = 1.0) -> list[dict]:
    out = []
    for n in sizes:
        g = synthetic(spark, n, 5, directed=problem in ("sssp", "sim", "dfs"))
        g = PropertyGraph(written(g.vertices, "synthetic-v"), written(g.edges, "synthetic-e"), g.directed)
        out.append(one(g, problem, updates.random_mix(g, percent)) | {"vertices": n})
    return out


def repair_kinds(spark: SparkSession, sf_dir: str, problem: str, graph: str, percent: float = 4) -> list[dict]:
    """The ablation of scope functions: restart, reset and ordered."""
    g = methods.held(spark, sf_dir, graph)
    a = algorithms(g)[problem]
    old, dg = a["batch"](g), updates.random_mix(g, percent)
    rows = []
    for kind in ("restart", "reset", "ordered"):
        seconds, out = _timed(lambda kind=kind: a["incremental"](g, old, dg, repair=kind))
        rows.append({"repair": kind, "seconds": seconds} | cost.report(problem, out))
    return rows
