"""Choosing between repair and restart, and looking at plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph, UpdateBatch

#: Share of the graph that may change before a batch run is the better choice (per cent).
LIMITS = {"sssp": 32.0, "cc": 32.0, "lcc": 32.0, "sim": 64.0, "dfs": 4.0}


def update_ratio(graph: PropertyGraph, batch: UpdateBatch) -> float:
    """Updates in per cent of vertices and edges."""
    n = graph.vertices.count() + graph.edges.count()
    return 100.0 * batch.edges.count() / n if n else 0.0


def choose(name: str, graph: PropertyGraph, batch: UpdateBatch, limits: dict[str, float] = LIMITS) -> str:
    """'ordered' or 'restart' for an algorithm, by the share of updates."""
    return "ordered" if update_ratio(graph, batch) <= limits[name] else "restart"


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def features(df: DataFrame) -> dict[str, int]:
    """How many exchanges, sorts, joins by kind and Python nodes a plan has."""
    text = physical(df)
    kinds = {"exchange": r"\bExchange\b", "broadcast": r"\bBroadcastExchange\b", "broadcast_join": "BroadcastHashJoin", "merge_join": "SortMergeJoin", "hash_join": "ShuffledHashJoin", "sort": r"\bSort\b", "window": r"\bWindow\b", "python": "Python|Pandas|Arrow", "nested_loop": "BroadcastNestedLoopJoin|CartesianProduct"}
    return {k: len(re.findall(p, text)) for k, p in kinds.items()}


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]\n]*)", physical(df))


def broadcast_if_small(df: DataFrame, rows: int = 200_000) -> DataFrame:
    """A broadcast hint if the table really has no more rows; else as it is."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df
