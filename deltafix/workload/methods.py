"""Queries of the methods, variants, baselines and measures, with their oracles."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.baselines import rivals, units
from deltafix.baselines.unitwise import by_groups
from deltafix.fixpoint import checks
from deltafix.graph.build import build
from deltafix.graph.delta import net
from deltafix.graph.model import PropertyGraph
from deltafix.measure import cost
from deltafix.operators import cc, dfs, lcc, sim, sssp
from deltafix.session import written
from deltafix.workload import oracle, updates

#: Four nodes and six arcs, as in the experiments; it has cycles.
CYCLIC = sim.Pattern({0: "0", 1: "1", 2: "2", 3: "3"}, [(0, 1), (1, 2), (2, 3), (3, 0), (0, 2), (1, 3)])
#: Four nodes and four arcs without a cycle, over the knowledge base.
KB = sim.Pattern({0: "1-URGENT", 1: "BUILDING", 2: "nation", 3: "region"}, [(0, 1), (1, 2), (2, 3)])
#: Updates in per cent: batches, and the few of unit-wise runs.
BATCH, FEW = 4, 0.2

#: What `dfs.check` gives of a right forest: the rules are checked on the data.
RULES = "SELECT * FROM (VALUES ('inside parent', CAST(0 AS BIGINT)), ('parent is an arc', 0), ('every vertex', 0), ('no arc to a later tree', 0)) t(rule, violations)"

Query = Callable[[SparkSession, str], DataFrame]


def held(spark: SparkSession, sf_dir: str, name: str) -> PropertyGraph:
    """A graph, written once so that rounds read files and not the query that made it."""
    return held_graph(build(spark, sf_dir, name), name)


def held_graph(g: PropertyGraph, name: str = "graph") -> PropertyGraph:
    return PropertyGraph(written(g.vertices, f"{name}-v"), written(g.edges, f"{name}-e"), g.directed)


def _sssp(spark, sf_dir, name="copurchase", n=1, percent=None, repair="ordered", how="incremental", mix=0.5):
    g = held(spark, sf_dir, name)
    src = updates.sources(g, n)
    if how in ("unitwise", "unit_rival"):
        kind, step = (units.Least, sssp.incremental) if how == "unitwise" else (units.Tight, rivals.sssp_unit)
        starts = {(r.qid, r.src): 0 for r in src.collect()}
        out = by_groups(partial(kind, g.directed, starts), lambda x: sssp.batch(x, src), lambda a, b, c: step(a, b, c, src), g, updates.random_mix(g, percent, mix))
        return sssp.distances(out)
    g = g if percent is None else g.stored()
    old = sssp.batch(g, src)
    if percent is None:
        return sssp.distances(old)
    dg = updates.random_mix(g, percent, mix)
    if how == "incremental":
        out = sssp.incremental(g, old, dg, src, repair)
    else:
        out = rivals.sssp_batch(g, old, dg, src)
    return sssp.distances(out)


def _cc(spark, sf_dir, name="month_slice", percent=None, repair="ordered", how="incremental", mix=0.5):
    g = held(spark, sf_dir, name)
    if how == "fast":
        return cc.labels(cc.fast(g))
    if how == "rival":
        return rivals.cc(g, updates.random_mix(g, percent, mix))
    if how == "unitwise":
        return cc.labels(by_groups(partial(units.Least, g.directed), cc.batch, cc.incremental, g, updates.random_mix(g, percent, mix)))
    g = g if percent is None else g.stored()
    old = cc.batch(g)
    if percent is None:
        return cc.labels(old)
    dg = updates.random_mix(g, percent, mix)
    return cc.labels(cc.incremental(g, old, dg, repair))


def _sim(spark, sf_dir, name="month_arcs", pattern=CYCLIC, percent=None, repair="ordered", how="incremental", counter="recomputed", require_all=True, mix=0.5):
    g = held(spark, sf_dir, name)
    if how == "unitwise":
        out = by_groups(partial(units.Simulation, g.directed, pattern.labels, pattern.arcs), lambda x: sim.batch(x, pattern, counter), lambda a, b, c: sim.incremental(a, b, c, pattern), g, updates.random_mix(g, percent, mix))
        return sim.matches(out, pattern, require_all)
    g = g if percent is None else g.stored()
    old = sim.batch(g, pattern, counter)
    if percent is None:
        return sim.matches(old, pattern, require_all)
    dg = updates.random_mix(g, percent, mix)
    if how == "rival":
        out = rivals.sim_matcher(g, old, dg, pattern)
    else:
        out = sim.incremental(g, old, dg, pattern, repair)
    return sim.matches(out, pattern, require_all)


def _lcc(spark, sf_dir, name="month_slice", percent=None, how="incremental", method="join", mix=0.5):
    g = held(spark, sf_dir, name)
    if how == "unitwise":
        return lcc.coefficients(by_groups(partial(units.Clustering, g.directed), lambda x: lcc.batch(x, method), lcc.incremental, g, updates.random_mix(g, percent, mix)))
    old = lcc.batch(g, method)
    if percent is None:
        return lcc.coefficients(old)
    dg = updates.random_mix(g, percent, mix)
    steps = {"incremental": lcc.incremental, "delta": lcc.delta, "rival": rivals.lcc_stream}
    return lcc.coefficients(steps[how](g, old, dg))


def _dfs(spark, sf_dir, name="conv_chain", percent=None, how="incremental", mix=0.5):
    g = held(spark, sf_dir, name)
    if how == "unitwise":
        return dfs.intervals(by_groups(partial(units.Forest, g.directed), dfs.batch, dfs.incremental, g, updates.random_mix(g, percent, mix)))
    g = g if percent is None else g.stored()
    old = dfs.batch(g)
    if percent is None:
        return dfs.intervals(old)
    dg = updates.random_mix(g, percent, mix)
    return dfs.intervals((rivals.dfs_subtree if how == "rival" else dfs.incremental)(g, old, dg))


def sssp_anchors(spark, sf_dir):
    g = held(spark, sf_dir, "month_slice")
    src = updates.sources(g, 3)
    return sssp.anchors(g, sssp.batch(g, src).state, src)


def sssp_parents(spark, sf_dir):
    g = held(spark, sf_dir, "month_slice")
    src = updates.sources(g, 3)
    return sssp.parents(g, sssp.batch(g, src).state, src)


def cc_sizes(spark, sf_dir):
    return cc.sizes(cc.batch(held(spark, sf_dir, "month_slice")))


def lcc_summary(spark, sf_dir):
    return lcc.summary(lcc.batch(held(spark, sf_dir, "month_slice")))


def dfs_check(spark, sf_dir):
    g = held(spark, sf_dir, "month_arcs")
    dg = updates.random_mix(g, 1)
    return dfs.check(g.apply(dg), dfs.incremental(g, dfs.batch(g), dg))


def dfs_equation(spark, sf_dir):
    """Rows in which the incremental forest of a graph with cycles differs from a new search."""
    g = held(spark, sf_dir, "month_arcs")
    dg = updates.random_mix(g, 1)
    inc = dfs.intervals(dfs.incremental(g, dfs.batch(g), dg))
    new = dfs.intervals(dfs.batch(g.apply(dg)))
    return checks.differing(inc, new, ["v", "first", "last", "parent"]).agg(F.count("*").alias("differing"))


def dfs_valid(spark, sf_dir, name="month_arcs", percent=BATCH, closure=False, batches=2):
    """Rules that a forest breaks after its intervals were repaired for some batches."""
    g = held(spark, sf_dir, name)
    now = dfs.batch(g)
    for i in range(batches):
        dg = updates.random_mix(g, percent, seed=7 + i)
        now = dfs.valid(g, now, dg, closure)
        g = now.graph
    return dfs.check(g, now)


def dfs_unchanged(spark, sf_dir, name="month_arcs", percent=1):
    """(kept, moved): vertices whose intervals a repair left alone, and others, in all."""
    g = held(spark, sf_dir, name)
    old = dfs.batch(g)
    new = dfs.valid(g, old, updates.random_mix(g, percent))
    n = new.state.agg(F.count("*").alias("vertices"))
    return n.crossJoin(new.changes.agg(F.count("*").alias("moved"))).select("vertices", (F.col("moved") < F.col("vertices")).alias("some_kept"))


def dfs_arc_classes(spark, sf_dir):
    g = held(spark, sf_dir, "month_arcs")
    return dfs.arc_classes(g, dfs.batch(g)).groupBy("kind").agg(F.count("*").alias("arcs"))


def _both_states(spark, sf_dir, algorithm):
    if algorithm == "sssp":
        g = held(spark, sf_dir, "month_slice")
        src = updates.sources(g, 2)
        dg = updates.random_mix(g, BATCH)
        old, new = sssp.batch(g, src), sssp.batch(g.apply(dg), src)
        return sssp.spec(src), g, dg, old.state, new.state
    if algorithm == "cc":
        g = held(spark, sf_dir, "month_slice")
        dg = updates.random_mix(g, BATCH)
        return cc.spec(), g, dg, cc.batch(g).state, cc.batch(g.apply(dg)).state
    g = held(spark, sf_dir, "month_arcs")
    dg = updates.random_mix(g, BATCH)
    return sim.SimSpec(CYCLIC), g, dg, sim.batch(g, CYCLIC).state, sim.batch(g.apply(dg), CYCLIC).state


def aff(spark, sf_dir, algorithm):
    spec, g, dg, old, new = _both_states(spark, sf_dir, algorithm)
    area = cost.affected_area(spec, g, g.apply(dg), old, new, dg)
    return area.groupBy("why").agg(F.count("*").alias("variables"))


def aff_values(spark, sf_dir, algorithm):
    """The variables whose value differs: what an oracle can recompute."""
    spec, g, dg, old, new = _both_states(spark, sf_dir, algorithm)
    return cost.affected_area(spec, g, g.apply(dg), old, new, dg).where("why = 'value'").select(*spec.keys)


def aff_lcc(spark, sf_dir):
    g = held(spark, sf_dir, "month_slice")
    dg = updates.random_mix(g, BATCH)
    old, new = lcc.batch(g).state, lcc.batch(g.apply(dg)).state
    from deltafix.graph.delta import difference

    return difference(old, new, ["v"], ["deg", "tri"]).select("v")


def aff_dfs(spark, sf_dir):
    g = held(spark, sf_dir, "conv_chain")
    dg = updates.random_mix(g, BATCH)
    from deltafix.graph.delta import difference

    return difference(dfs.intervals(dfs.batch(g)), dfs.intervals(dfs.batch(g.apply(dg))), ["v"], ["parent"]).select("v")


def changed_size(spark, sf_dir):
    g = held(spark, sf_dir, "month_slice")
    dg = updates.random_mix(g, BATCH)
    return cost.changed_size(g, dg, cc.incremental(g, cc.batch(g), dg))


def bounded_scope(spark, sf_dir):
    """Scope variables outside the affected area, of shortest paths: none."""
    spec, g, dg, old, new = _both_states(spark, sf_dir, "sssp")
    from deltafix.fixpoint.engine import FixpointResult, Metrics

    got = sssp.incremental(g, FixpointResult(old, Metrics()), dg, spec.starts.select("qid", F.col("v").alias("src")))
    area = cost.affected_area(spec, g, g.apply(dg), old, new, dg)
    return checks.unbounded(spec, [got.scope], area).agg(F.count("*").alias("outside"))


def net_updates(spark, sf_dir):
    g = build(spark, sf_dir, "copurchase")
    return net(g, updates.random_mix(g, BATCH)).select("op", "src", "dst", "w")


def apply_query(spark, sf_dir, name):
    g = build(spark, sf_dir, name)
    return g.apply(updates.random_mix(g, BATCH)).edges.select("src", "dst", "w")


def edges_query(spark, sf_dir, name):
    return build(spark, sf_dir, name).edges.select("src", "dst", "w")


GRAPHS = ("copurchase", "cosupply", "month_slice", "month_arcs", "purchase_flow", "entity_kb", "event_chain", "event_key", "conv_chain", "trade_live")


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {f"graph_{n}": partial(edges_query, name=n) for n in GRAPHS}
    q |= {f"apply_{n}": partial(apply_query, name=n) for n in ("copurchase", "purchase_flow", "entity_kb")}
    q |= {
        "net_updates": net_updates,
        "sssp_batch": _sssp,
        "sssp_multi": partial(_sssp, name="month_slice", n=20),
        "sssp_directed": partial(_sssp, name="purchase_flow", n=3),
        "sssp_incremental": partial(_sssp, percent=BATCH),
        "sssp_incremental_insert": partial(_sssp, name="month_slice", n=20, percent=8, mix=1.0),
        "sssp_incremental_delete": partial(_sssp, name="month_slice", n=20, percent=8, mix=0.0),
        "sssp_incremental_directed": partial(_sssp, name="purchase_flow", n=3, percent=BATCH),
        "sssp_reset": partial(_sssp, name="month_slice", n=5, percent=BATCH, repair="reset"),
        "sssp_restart": partial(_sssp, name="month_slice", n=5, percent=BATCH, repair="restart"),
        "sssp_unitwise": partial(_sssp, name="month_slice", n=2, percent=FEW, how="unitwise"),
        "sssp_unit_rival": partial(_sssp, name="month_slice", n=2, percent=FEW, how="unit_rival"),
        "sssp_batch_rival": partial(_sssp, name="month_slice", n=5, percent=BATCH, how="batch_rival"),
        "sssp_anchors": sssp_anchors,
        "sssp_parents": sssp_parents,
        "cc_batch": _cc,
        "cc_fast": partial(_cc, how="fast"),
        "cc_trade": partial(_cc, name="trade_live"),
        "cc_incremental": partial(_cc, percent=BATCH),
        "cc_incremental_delete": partial(_cc, percent=16, mix=0.0),
        "cc_reset": partial(_cc, percent=BATCH, repair="reset"),
        "cc_unitwise": partial(_cc, percent=FEW, how="unitwise"),
        "cc_rival": partial(_cc, percent=BATCH, how="rival"),
        "cc_sizes": cc_sizes,
        "sim_batch": _sim,
        "sim_stored_counter": partial(_sim, counter="stored"),
        "sim_kb": partial(_sim, name="entity_kb", pattern=KB),
        "sim_raw": partial(_sim, require_all=False),
        "sim_incremental": partial(_sim, percent=BATCH),
        "sim_incremental_insert": partial(_sim, percent=16, mix=1.0),
        "sim_incremental_kb": partial(_sim, name="entity_kb", pattern=KB, percent=BATCH),
        "sim_reset": partial(_sim, percent=BATCH, repair="reset"),
        "sim_unitwise": partial(_sim, percent=0.1, how="unitwise"),
        "sim_rival": partial(_sim, percent=BATCH, how="rival"),
        "lcc_batch": _lcc,
        "lcc_copurchase": partial(_lcc, name="copurchase"),
        "lcc_array": partial(_lcc, method="array_intersect"),
        "lcc_incremental": partial(_lcc, percent=BATCH),
        "lcc_delta": partial(_lcc, name="copurchase", percent=BATCH, how="delta"),
        "lcc_unitwise": partial(_lcc, percent=FEW, how="unitwise"),
        "lcc_rival": partial(_lcc, percent=FEW, how="rival"),
        "lcc_summary": lcc_summary,
        "dfs_batch": _dfs,
        "dfs_incremental": partial(_dfs, percent=BATCH),
        "dfs_unitwise": partial(_dfs, percent=0.8, how="unitwise"),
        "dfs_rival": partial(_dfs, percent=BATCH, how="rival"),
        "dfs_month": partial(_dfs, name="month_arcs"),
        "dfs_incremental_month": partial(_dfs, name="month_arcs", percent=BATCH),
        "dfs_rival_month": partial(_dfs, name="month_arcs", percent=BATCH, how="rival"),
        "dfs_valid": dfs_valid,
        "dfs_valid_flow": partial(dfs_valid, name="purchase_flow", percent=1, batches=1),
        "dfs_reset": partial(dfs_valid, closure=True, batches=1),
        "dfs_unchanged": dfs_unchanged,
        "dfs_check": dfs_check,
        "dfs_equation": dfs_equation,
        "dfs_arc_classes": dfs_arc_classes,
        "aff_sssp": partial(aff_values, algorithm="sssp"),
        "aff_cc": partial(aff_values, algorithm="cc"),
        "aff_sim": partial(aff_values, algorithm="sim"),
        "aff_sssp_classes": partial(aff, algorithm="sssp"),
        "aff_cc_classes": partial(aff, algorithm="cc"),
        "aff_sim_classes": partial(aff, algorithm="sim"),
        "aff_lcc": aff_lcc,
        "aff_dfs": aff_dfs,
        "changed_size": changed_size,
        "bounded_scope": bounded_scope,
    }
    return q


def _two(before: str, after: str, keys: list[str], value: str) -> str:
    """keys whose value differs between two queries."""
    on = " AND ".join(f"a.{k} = b.{k}" for k in keys)
    out = ", ".join(f"coalesce(a.{k}, b.{k}) AS {k}" for k in keys)
    return f"SELECT {out} FROM ({before}) a FULL JOIN ({after}) b ON {on} WHERE a.{value} IS DISTINCT FROM b.{value}"


def oracle_sql() -> dict[str, str]:
    o = oracle
    anchors = "SELECT d.qid, d.v, a.src AS by_v FROM d JOIN arcs a ON a.dst = d.v JOIN d s ON s.qid = d.qid AND s.v = a.src WHERE s.dist + a.w = d.dist AND s.dist < d.dist"
    q = {f"graph_{n}": f"WITH {o.graph(n)} SELECT src, dst, w FROM {n}_e" for n in GRAPHS}
    q |= {f"apply_{n}": f"WITH {o.graph(n, BATCH)} SELECT src, dst, w FROM {n}_e2" for n in ("copurchase", "purchase_flow", "entity_kb")}
    lcc_one = o.lcc("month_slice")
    lcc_two = o.lcc("month_slice", BATCH)
    cc_diff = _two(o.cc("month_slice"), o.cc("month_slice", BATCH), ["v"], "cid")
    q |= {
        "net_updates": f"WITH {o.graph('copurchase', BATCH)} SELECT '-' AS op, d.src, d.dst, e.w FROM copurchase_d d JOIN copurchase_e e ON e.src = d.src AND e.dst = d.dst UNION ALL SELECT '+', src, dst, (src * 31 + dst * 17) % 20 + 1 FROM copurchase_p",
        "sssp_batch": o.sssp("copurchase"),
        "sssp_multi": o.sssp("month_slice", 20),
        "sssp_directed": o.sssp("purchase_flow", 3),
        "sssp_incremental": o.sssp("copurchase", 1, BATCH),
        "sssp_incremental_insert": o.sssp("month_slice", 20, 8, mix=1.0),
        "sssp_incremental_delete": o.sssp("month_slice", 20, 8, mix=0.0),
        "sssp_incremental_directed": o.sssp("purchase_flow", 3, BATCH),
        "sssp_reset": o.sssp("month_slice", 5, BATCH),
        "sssp_restart": o.sssp("month_slice", 5, BATCH),
        "sssp_unitwise": o.sssp("month_slice", 2, FEW),
        "sssp_unit_rival": o.sssp("month_slice", 2, FEW),
        "sssp_batch_rival": o.sssp("month_slice", 5, BATCH),
        "sssp_anchors": o.sssp("month_slice", 3, tail=anchors),
        "sssp_parents": o.sssp("month_slice", 3, tail=f"SELECT d.qid, d.v, d.dist, p.parent FROM d LEFT JOIN (SELECT qid, v, min(by_v) AS parent FROM ({anchors}) x GROUP BY qid, v) p ON p.qid = d.qid AND p.v = d.v"),
        "cc_batch": o.cc("month_slice"),
        "cc_fast": o.cc("month_slice"),
        "cc_trade": o.cc("trade_live"),
        "cc_incremental": o.cc("month_slice", BATCH),
        "cc_incremental_delete": o.cc("month_slice", 16, mix=0.0),
        "cc_reset": o.cc("month_slice", BATCH),
        "cc_unitwise": o.cc("month_slice", FEW),
        "cc_rival": o.cc("month_slice", BATCH),
        "cc_sizes": o.cc("month_slice", tail="SELECT cid, count(*) AS size FROM d GROUP BY cid"),
        "sim_batch": o.sim("month_arcs", CYCLIC),
        "sim_stored_counter": o.sim("month_arcs", CYCLIC),
        "sim_kb": o.sim("entity_kb", KB),
        "sim_raw": o.sim("month_arcs", CYCLIC, require_all=False),
        "sim_incremental": o.sim("month_arcs", CYCLIC, BATCH),
        "sim_incremental_insert": o.sim("month_arcs", CYCLIC, 16, mix=1.0),
        "sim_incremental_kb": o.sim("entity_kb", KB, BATCH),
        "sim_reset": o.sim("month_arcs", CYCLIC, BATCH),
        "sim_unitwise": o.sim("month_arcs", CYCLIC, 0.1),
        "sim_rival": o.sim("month_arcs", CYCLIC, BATCH),
        "lcc_batch": lcc_one,
        "lcc_copurchase": o.lcc("copurchase"),
        "lcc_array": lcc_one,
        "lcc_incremental": lcc_two,
        "lcc_delta": o.lcc("copurchase", BATCH),
        "lcc_unitwise": o.lcc("month_slice", FEW),
        "lcc_rival": o.lcc("month_slice", FEW),
        "lcc_summary": o.lcc("month_slice", tail="SELECT count(*) AS vertices, CAST(sum(tri) / 3 AS BIGINT) AS triangles, round(avg(coef), 9) AS mean_coef, round(CAST(sum(tri) AS DOUBLE) / sum(deg * (deg - 1) / 2.0::DOUBLE), 9) AS transitivity FROM lcc"),
        "dfs_batch": o.chain_dfs("conv_chain"),
        "dfs_incremental": o.chain_dfs("conv_chain", BATCH),
        "dfs_unitwise": o.chain_dfs("conv_chain", 0.8),
        "dfs_rival": o.chain_dfs("conv_chain", BATCH),
        "dfs_month": o.dfs("month_arcs"),
        "dfs_incremental_month": o.dfs("month_arcs", BATCH),
        "dfs_rival_month": o.dfs("month_arcs", BATCH),
        "dfs_valid": RULES,
        "dfs_valid_flow": RULES,
        "dfs_reset": RULES,
        "dfs_unchanged": f"WITH {o.graph('month_arcs')} SELECT count(*) AS vertices, true AS some_kept FROM month_arcs_v",
        "dfs_check": RULES,
        "dfs_equation": "SELECT CAST(0 AS BIGINT) AS differing",
        "dfs_arc_classes": o.dfs("month_arcs", tail="SELECT CASE WHEN b.parent = e.src THEN 'tree' WHEN a.first < b.first AND b.last < a.last THEN 'forward' WHEN b.first < a.first AND a.last < b.last THEN 'back' ELSE 'cross' END AS kind, count(*) AS arcs FROM month_arcs_e e JOIN forest a ON a.v = e.src JOIN forest b ON b.v = e.dst GROUP BY 1"),
        "aff_sssp": _two(o.sssp("month_slice", 2), o.sssp("month_slice", 2, BATCH), ["qid", "v"], "dist"),
        "aff_cc": cc_diff,
        "aff_sim": _two(o.sim("month_arcs", CYCLIC, require_all=False).replace("SELECT v, u FROM m WHERE alive", "SELECT v, u, alive FROM m"), o.sim("month_arcs", CYCLIC, BATCH, require_all=False).replace("SELECT v, u FROM m WHERE alive", "SELECT v, u, alive FROM m"), ["v", "u"], "alive"),
        "aff_lcc": f"SELECT coalesce(a.v, b.v) AS v FROM ({lcc_one}) a FULL JOIN ({lcc_two}) b ON a.v = b.v WHERE a.deg IS DISTINCT FROM b.deg OR a.tri IS DISTINCT FROM b.tri",
        "aff_dfs": _two(o.chain_dfs("conv_chain"), o.chain_dfs("conv_chain", BATCH), ["v"], "parent"),
        "changed_size": f"SELECT u.n AS updates, c.n AS output, u.n + c.n AS changed FROM (WITH {o.graph('month_slice', BATCH)} SELECT (SELECT count(*) FROM month_slice_d) + (SELECT count(*) FROM month_slice_p) AS n) u, (SELECT count(*) AS n FROM ({cc_diff}) x) c",
        "bounded_scope": "SELECT CAST(0 AS BIGINT) AS outside",
    }
    return q
