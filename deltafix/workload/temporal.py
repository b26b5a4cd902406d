"""Real updates by month: what the customer - part graph gains and loses."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.graph.build import lives
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import cc, sim, sssp
from deltafix.session import written
from deltafix.workload import oracle, updates

PATTERN = sim.Pattern({0: "BUILDING", 1: "0", 2: "MACHINERY", 3: "1"}, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 3), (2, 1)])


def monthly_delta(before: PropertyGraph, after: PropertyGraph) -> UpdateBatch:
    """The batch that leads from one snapshot to the next."""
    (table, i), (other, j) = (getattr(g.edges, "_alive", (None, 0)) for g in (before, after))
    if table is not None and table is other:
        then, now = (F.getbit("alive", F.lit(x)) for x in (i, j))
        moved = table.where(then != now).select(now.cast("int").alias("seq"), F.when(now == 1, "+").otherwise("-").alias("op"), "src", "dst", "w")
        return UpdateBatch.of(written(moved, "month"))
    a, b = before.edges.select("src", "dst", "w"), after.edges.select("src", "dst", "w")
    gone = a.join(b, ["src", "dst"], "left_anti").select(F.lit(0).alias("seq"), F.lit("-").alias("op"), "src", "dst", "w")
    new = b.join(a, ["src", "dst"], "left_anti").select(F.lit(1).alias("seq"), F.lit("+").alias("op"), "src", "dst", "w")
    return UpdateBatch.of(written(gone.unionByName(new), "month"))


def snapshots(spark: SparkSession, sf_dir: str, name: str, months: int) -> list[PropertyGraph]:
    """The graph of each day, all of one table: an edge has a bit for each day on which
    it lives, so the tables are read and joined once, and a month's batch is a filter."""
    whole = lives(spark, sf_dir, name, months + 1)
    vertices, table = written(whole.vertices, "snapshot-v"), written(whole.edges, "snapshot-e")
    out = []
    for i in range(months + 1):
        edges = table.where(F.getbit("alive", F.lit(i)) == 1).select("src", "dst", "w", "label")
        edges._alive = table, i
        out.append(PropertyGraph(vertices, edges, whole.directed))
    return out


def advance(graphs: list[PropertyGraph], first, step):
    """An answer carried from the first snapshot to the last, month by month."""
    at = graphs[0].stored()
    now = first(at)
    for a, b in zip(graphs, graphs[1:], strict=False):
        now = step(at, now, monthly_delta(a, b))
        at = now.graph
    return now


def month_cc(spark: SparkSession, sf_dir: str, months: int = 5) -> DataFrame:
    return cc.labels(advance(snapshots(spark, sf_dir, "trade", months), cc.batch, cc.incremental))


def month_sssp(spark: SparkSession, sf_dir: str, months: int = 5) -> DataFrame:
    g = snapshots(spark, sf_dir, "trade", months)
    src = updates.sources(g[0], 2)
    return sssp.distances(advance(g, lambda x: sssp.batch(x, src), lambda x, o, d: sssp.incremental(x, o, d, src)))


def month_sim(spark: SparkSession, sf_dir: str, months: int = 5) -> DataFrame:
    g = snapshots(spark, sf_dir, "trade_arcs", months)
    return sim.matches(advance(g, lambda x: sim.batch(x, PATTERN), lambda x, o, d: sim.incremental(x, o, d, PATTERN)), PATTERN)


def month_mix(spark: SparkSession, sf_dir: str, months: int = 5) -> DataFrame:
    """(month, inserted, deleted) of each step."""
    g = snapshots(spark, sf_dir, "trade", months)
    out = None
    for i, (a, b) in enumerate(zip(g, g[1:], strict=False)):
        one = monthly_delta(a, b).edges.agg(F.count_if(F.col("op") == "+").alias("inserted"), F.count_if(F.col("op") == "-").alias("deleted")).select(F.lit(i).alias("month"), "inserted", "deleted")
        out = one if out is None else out.unionByName(one)
    return out


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"temporal_month_cc": month_cc, "temporal_month_sssp": month_sssp, "temporal_month_sim": month_sim, "temporal_mix": partial(month_mix, months=5)}


def oracle_sql() -> dict[str, str]:
    mix = []
    for i in range(5):
        a, b = f"trade_{i}", f"trade_{i + 1}"
        mix.append(f"SELECT {i} AS month, (WITH {oracle.graph(a)}, {oracle.graph(b)} SELECT count(*) FROM {b}_e y WHERE NOT EXISTS (SELECT 1 FROM {a}_e x WHERE x.src = y.src AND x.dst = y.dst)) AS inserted, (WITH {oracle.graph(a)}, {oracle.graph(b)} SELECT count(*) FROM {a}_e y WHERE NOT EXISTS (SELECT 1 FROM {b}_e x WHERE x.src = y.src AND x.dst = y.dst)) AS deleted")
    return {
        "temporal_month_cc": oracle.cc("trade_5"),
        "temporal_month_sssp": oracle.sssp("trade_5", 2),
        "temporal_month_sim": oracle.sim("trade_arcs_5", PATTERN),
        "temporal_mix": " UNION ALL ".join(mix),
    }
