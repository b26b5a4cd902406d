"""Deterministic update batches by whole-number hashes that DuckDB computes too.

An edge is deleted if a hash of its ends is below a rate. Another hash picks
edges whose far end is moved to some other vertex id of the graph; where that
edge is not there yet it is inserted, so there are about as many insertions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph, UpdateBatch

_BASE = 10_000


def _rates(percent: float, mix: float) -> tuple[int, int]:
    """(deletion, insertion) thresholds of the hashes; mix: share of insertions."""
    whole = round(percent * _BASE / 100)
    ins = round(whole * mix)
    return whole - ins, ins


def random_mix(graph: PropertyGraph, percent: float, mix: float = 0.5, seed: int = 7) -> UpdateBatch:
    """About `percent` of the edges: so many deletions and insertions together."""
    gone, new = _rates(percent, mix)
    e = graph.edges
    h = F.pmod(F.col("src") * 7919 + F.col("dst") * 104729 + F.lit(seed), F.lit(_BASE))
    drop = e.where(h < gone).select(F.lit("-").alias("op"), "src", "dst", "w", "label")
    g = F.pmod(F.col("src") * 104723 + F.col("dst") * 7907 + F.lit(seed * 31), F.lit(_BASE))
    moved = e.where(g < new).select("src", F.col("dst").alias("old"), (F.col("dst") + F.pmod(F.col("src") + F.lit(seed), F.lit(97)) + 1).alias("dst"))
    real = moved.join(graph.vertices.select(F.col("id").alias("dst")), "dst", "left_semi").where("src <> dst")
    if not graph.directed:
        real = real.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    fresh = real.select("src", "dst").distinct().join(e.select("src", "dst"), ["src", "dst"], "left_anti")
    put = fresh.select(F.lit("+").alias("op"), "src", "dst", (F.pmod(F.col("src") * 31 + F.col("dst") * 17, F.lit(20)) + 1).alias("w"), F.lit(None).cast("string").alias("label"))
    both = drop.unionByName(put)
    return UpdateBatch.of(both.withColumn("seq", F.pmod(F.col("src") * 7919 + F.col("dst") * 104729, F.lit(1 << 40))))


def mix_sql(name: str, percent: float, directed: bool, mix: float = 0.5, seed: int = 7) -> str:
    """The same batch and the updated graph in SQL: `<name>_d`, `<name>_p`, `<name>_e2`."""
    gone, new = _rates(percent, mix)
    moved = f"dst + (src + {seed}) % 97 + 1"
    a, b = ("src", "dst") if directed else ("least(src, dst)", "greatest(src, dst)")
    return f"""{name}_d AS MATERIALIZED (SELECT src, dst FROM {name}_e WHERE (src * 7919 + dst * 104729 + {seed}) % {_BASE} < {gone}),
 {name}_m AS MATERIALIZED (SELECT src, {moved} AS dst FROM {name}_e WHERE (src * 104723 + dst * 7907 + {seed * 31}) % {_BASE} < {new}),
 {name}_p AS MATERIALIZED (SELECT x.src, x.dst FROM (SELECT DISTINCT {a} AS src, {b} AS dst FROM {name}_m m
   WHERE src <> dst AND m.dst IN (SELECT id FROM {name}_v)) x ANTI JOIN {name}_e e ON e.src = x.src AND e.dst = x.dst),
 {name}_e2 AS MATERIALIZED (SELECT e.src, e.dst, e.w FROM {name}_e e ANTI JOIN {name}_d d ON d.src = e.src AND d.dst = e.dst
   UNION ALL SELECT src, dst, (src * 31 + dst * 17) % 20 + 1 FROM {name}_p)"""


def units(batch: UpdateBatch, limit: int | None = None) -> list[dict]:
    """Single updates in order; for unit-wise processing, which is sequential."""
    rows = batch.edges.orderBy("seq", "src", "dst")
    return [r.asDict() for r in (rows.limit(limit) if limit else rows).collect()]


def as_batch(spark, rows: list[dict]) -> UpdateBatch:
    return UpdateBatch.of(spark.createDataFrame([(r["seq"], r["op"], r["src"], r["dst"], r["w"], r.get("label")) for r in rows], "seq long, op string, src long, dst long, w long, label string"))


def single(graph: PropertyGraph, op: str, n: int, seed: int = 7) -> UpdateBatch:
    """n insertions or deletions alone, those of the least hash."""
    both = random_mix(graph, 50, 1.0 if op == "+" else 0.0, seed).edges
    return UpdateBatch.of(both.where(F.col("op") == op).orderBy(F.xxhash64("src", "dst", F.lit(seed)), "src", "dst").limit(n))


def sources(graph: PropertyGraph, n: int = 20, seed: int = 7) -> DataFrame:
    """(qid, src): n vertices in order of a whole-number hash."""
    h = F.pmod(F.col("id") * 7919 + F.lit(seed), F.lit(10_007))
    rows = graph.vertices.orderBy(h, "id").limit(n).select("id").collect()
    return graph.vertices.sparkSession.createDataFrame([(i, r.id) for i, r in enumerate(rows)], "qid int, src long")
