"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from deltafix.operators import cc, lcc, sim, sssp
    from deltafix.sources.tables import drain
    from deltafix.workload import methods, updates

    out: dict[str, float] = {}
    extra: dict[str, dict] = {}

    def run(name: str, fn) -> None:
        began = time.perf_counter()
        fn()
        out[name] = round(time.perf_counter() - began, 3)

    # warm-up: compile code, open files
    drain(methods.queries()["graph_conv_chain"](spark, SF))

    def compare(name: str, graph_name: str, percent: float, batch, incremental) -> None:
        """Time of a repair and of a new run on the updated graph, from the same state."""
        # stored by key for both; what storing costs is in the times of neither
        g = methods.held(spark, SF, graph_name).stored()
        old = batch(g)
        dg = updates.random_mix(g, percent)
        dg = type(dg)(methods.written(dg.edges, "bench-updates"))
        after = methods.held_graph(g.apply(dg)).stored()
        run(f"{name}_batch", lambda: batch(after))
        kept = []
        run(f"{name}_incremental", lambda: kept.append(incremental(g, old, dg)))
        m = kept[0].metrics
        extra[name] = {"speedup": round(out[f"{name}_batch"] / out[f"{name}_incremental"], 3), "rounds": m.rounds, "passes": m.passes, "scope": m.scope_size, "raised": m.raised, "inspected": m.inspected_keys, "inspected_edges": m.inspected_edges, "repair_share": round(m.repair_share, 3), "state_rows": kept[0].state.count()}

    g0 = methods.held(spark, SF, "copurchase")
    src = updates.sources(g0, 1)
    compare("sssp_4pct", "copurchase", 4, lambda g: sssp.batch(g, src), lambda g, o, d: sssp.incremental(g, o, d, src))
    compare("cc_4pct", "month_slice", 4, cc.batch, cc.incremental)
    compare("sim_4pct", "month_arcs", 4, lambda g: sim.batch(g, methods.CYCLIC), lambda g, o, d: sim.incremental(g, o, d, methods.CYCLIC))
    compare("cc_1pct_trade", "trade_live", 1, cc.batch, cc.incremental)
    g1 = methods.held(spark, SF, "purchase_flow")
    src20 = updates.sources(g1, 20)
    compare("sssp_1pct_flow", "purchase_flow", 1, lambda g: sssp.batch(g, src20), lambda g, o, d: sssp.incremental(g, o, d, src20))
    compare("sim_4pct_kb", "entity_kb", 4, lambda g: sim.batch(g, methods.KB), lambda g, o, d: sim.incremental(g, o, d, methods.KB))
    compare("lcc_4pct", "copurchase", 4, lcc.batch, lcc.delta)
    for name in ("graph_copurchase", "graph_entity_kb", "apply_copurchase", "cc_fast"):
        run(name, lambda name=name: drain(methods.queries()[name](spark, SF)))
    print(json.dumps({"metric": "headline_total", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "sf": SF.rstrip("/").rsplit("sf", 1)[-1], "measures": extra}))
    spark.stop()


if __name__ == "__main__":
    main()
