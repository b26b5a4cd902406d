"""Tables by key, repairs on stored graphs, maintenance after a restart, valid forests."""

import random

from pyspark.sql import functions as F

from deltafix.fixpoint import checks
from deltafix.graph import store
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import cc, dfs, sim, sssp
from deltafix.plans.choose import physical
from deltafix.streaming.maintain import Maintainer

from . import reference as ref
from .test_incremental import graph, rows, updates

PATTERN = sim.Pattern({0: "a", 1: "b", 2: "c"}, [(0, 1), (1, 2), (2, 0)])


def test_few_keys_read_few_folders(spark, monkeypatch):
    read = {}
    for n in (1_000, 20_000):
        monkeypatch.setattr(store, "BUCKET_ROWS", 100)
        table = store.Keyed.write(spark.range(n).select(F.col("id").alias("v"), F.col("id").alias("x")), "v", ("v",), "t")
        few = store.held(spark.createDataFrame([(3,), (17,)], "v long"), "few", 2)[0]
        assert "PartitionFilters: [_b" in physical(table.near(few))
        read[n] = table.near(few).select(F.input_file_name()).distinct().count()
        assert table.buckets == n // 100
        assert rows(table.near(few).where("v IN (3, 17)"), "v", "x") == {(3, 3), (17, 17)}
        later = table.over(spark.createDataFrame([(3, 9, "+"), (17, None, "-"), (n + 1, 1, "+")], "v long, x long, _op string"), "t")
        got = rows(later.near(), "v", "x")
        assert (3, 9) in got and (n + 1, 1) in got and len(got) == n and not any(v == 17 for v, _ in got)
    assert read[1_000] == read[20_000] == 2


def test_a_log_that_outgrows_its_bound_is_merged(spark, monkeypatch):
    monkeypatch.setattr(store, "LOCAL_ROWS", 3)
    table = store.Keyed.write(spark.range(10).select(F.col("id").alias("v"), F.col("id").alias("x")), "v", ("v",), "t")
    later = table.over(spark.range(5).select(F.col("id").alias("v"), (-F.col("id")).alias("x"), F.lit("+").alias("_op")), "t")
    assert later.log is None
    assert rows(later.near(), "v", "x") == {(v, -v if v < 5 else v) for v in range(10)}


def test_histories_on_stored_graphs(spark):
    for seed, kind in ((0, "sssp"), (1, "cc"), (2, "sim")):
        rng, n, directed = random.Random(seed), 14, kind != "cc"
        edges = ref.random_graph(rng, n, 26, directed, 0)
        labels = {i: "abc"[i % 3] for i in range(n)}
        g, src = graph(spark, n, edges, directed, labels).stored(), sssp.sources_of(spark, [0, 3])
        batch = {"sssp": lambda x: sssp.batch(x, src), "cc": cc.batch, "sim": lambda x: sim.batch(x, PATTERN)}[kind]  # noqa: B023
        step = {"sssp": lambda x, o, d: sssp.incremental(x, o, d, src), "cc": cc.incremental, "sim": lambda x, o, d: sim.incremental(x, o, d, PATTERN)}[kind]  # noqa: B023
        got = batch(g)
        for _ in range(2):
            b = ref.random_batch(rng, n, edges, 4, directed, 0)
            old = got
            got = step(g, old, updates(spark, b))
            g, edges = got.graph, ref.net(edges, b)
            want = {"sssp": lambda: {(q, v, d) for q, s in ((0, 0), (1, 3)) for v, d in ref.sssp(edges, s).items()}, "cc": lambda: set(ref.cc(n, edges).items()), "sim": lambda: set(ref.sim(labels, edges, PATTERN.labels, PATTERN.arcs))}[kind]()  # noqa: B023
            mine = {"sssp": lambda: rows(sssp.distances(got), "qid", "v", "dist"), "cc": lambda: rows(cc.labels(got), "v", "cid"), "sim": lambda: rows(sim.matches(got, PATTERN, False), "v", "u")}[kind]()  # noqa: B023
            assert mine == want
            keys = ["v"] if kind == "cc" else ["qid", "v"] if kind == "sssp" else ["v", "u"]
            differ = rows(checks.differing(old.state, got.state, [*keys, "x"]), *keys)
            assert rows(got.changes, *keys) == differ


def test_vertices_come_and_go_on_a_stored_graph(spark):
    g = PropertyGraph.of(spark.range(5), spark.createDataFrame([(0, 1), (1, 2), (3, 4)], "src long, dst long"), False).stored()
    old = cc.batch(g)
    moves = spark.createDataFrame([(1, "-", 1, None), (2, "+", 9, None)], "seq long, op string, id long, label string")
    new = cc.incremental(g, old, UpdateBatch.of(spark.createDataFrame([(0, "+", 4, 7, 1)], "seq long, op string, src long, dst long, w long"), moves))
    assert rows(cc.labels(new), "v", "cid") == {(0, 0), (2, 2), (3, 3), (4, 3), (7, 3), (9, 9)}
    assert rows(new.graph.edges, "src", "dst") == {(3, 4), (4, 7)}


def test_a_maintainer_goes_on_after_a_restart(spark, tmp_path):
    g = PropertyGraph.of(spark.range(5), spark.createDataFrame([(0, 1)], "src long, dst long"), False)
    one = Maintainer(spark, g, {"cc": {}}, str(tmp_path))
    one.advance(updates(spark, [("+", 1, 2, 1)]), 0)
    two = Maintainer(spark, g, {"cc": {}}, str(tmp_path))
    assert two.version == 0
    two.advance(updates(spark, [("+", 2, 3, 1)]), 0)  # a replay
    assert rows(cc.labels(two.results["cc"]), "v", "cid") == {(0, 0), (1, 0), (2, 0), (3, 3), (4, 4)}
    two.advance(updates(spark, [("+", 2, 3, 1)]), 1)
    assert rows(cc.labels(two.results["cc"]), "v", "cid") == {(0, 0), (1, 0), (2, 0), (3, 0), (4, 4)}
    three = Maintainer(spark, g, {"cc": {}}, str(tmp_path))
    three.advance(updates(spark, [("-", 0, 1, 1)]), 2)
    assert rows(cc.labels(three.results["cc"]), "v", "cid") == {(0, 0), (1, 1), (2, 1), (3, 1), (4, 4)}


def test_paths_have_any_number_of_hops(spark):
    n = 104
    g = PropertyGraph.of(None, spark.range(n).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")), True)
    src = sssp.sources_of(spark, [0])
    state = spark.range(n + 1).select(F.lit(0).alias("qid"), F.col("id").alias("v"), F.col("id").alias("x"))
    got = sssp.paths(g, state, src, spark.createDataFrame([(n,), (2,)], "v long")).collect()
    assert {r.v: list(r.path) for r in got} == {n: list(range(n + 1)), 2: [0, 1, 2]}


def _rules(nodes, near):
    for v, (a, b, p) in nodes.items():
        assert a < b and (p == dfs.ROOT or v in near[p] and nodes[p][0] < a and b < nodes[p][1])
    for x, some in near.items():
        assert all(x == y or nodes[x][1] >= nodes[y][0] for y in some)


def test_valid_forests_of_random_histories():
    for seed in range(400):
        rng = random.Random(seed)
        n = rng.randint(3, 14)
        arcs = {(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(3 * n)) if a != b}
        near = {v: sorted(y for x, y in arcs if x == v) for v in range(n)}
        nodes = {v: [float(a), float(b), p] for v, (a, b, p) in dfs.search(near, list(range(n))).items()}
        for _ in range(4):
            gone = {e for e in arcs if rng.random() < 0.2}
            put = {(a, b) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(3)) if a != b} - arcs
            arcs = arcs - gone | put
            near = {v: sorted(y for x, y in arcs if x == v) for v in range(n)}
            lost = [y for x, y in gone if nodes[y][2] == x]
            whole = bool(seed % 2)
            nodes = dfs.reattach(nodes, near, lost + sorted({y for _, y in gone | put}) if whole else lost, sorted(put), whole)
            assert set(nodes) == set(range(n))
            _rules(nodes, near)


def test_the_worked_forest():
    near = {0: [1, 2], 2: [1, 5, 7], 1: [5, 4], 4: [3, 6, 5], 5: [3], 6: [7], 3: [1]}
    old = {0: [1, 16, -1], 1: [2, 13, 0], 5: [3, 8, 1], 6: [4, 7, 5], 7: [5, 6, 6], 4: [9, 12, 1], 3: [10, 11, 4], 2: [14, 15, 0]}
    kept = {v: list(old[v]) for v in (0, 1, 2, 4, 5)}
    got = dfs.reattach(old, near, [6], [(5, 3)])
    assert {v: got[v][2] for v in (3, 6, 7)} == {3: 5, 6: 4, 7: 6}
    assert {v: got[v] for v in kept} == kept
    assert 9 < got[6][0] < got[7][0] < got[7][1] < got[6][1] < 12


def test_a_table_of_few_bytes_and_many_rows_is_not_broadcast_unmeasured(spark, tmp_path):
    from deltafix.session import measured

    name = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(name)
    spark.range(1_000_000).select(F.col("id").alias("v"), F.lit(1).alias("x")).write.parquet(f"{tmp_path}/state")
    state = spark.read.parquet(f"{tmp_path}/state")
    plan = lambda: spark.range(5_000_000).withColumnRenamed("id", "v").join(state, "v", "left")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan()
    with measured(spark):
        assert "BroadcastHashJoin" not in plan()
    assert spark.conf.get(name) == before and "BroadcastHashJoin" in plan()
    seen = []
    held_rows = store.held(spark.range(10).select(F.col("id").alias("v")), "some", 0)[1]
    real, store._written = store._written, lambda df, n: seen.append(int(spark.conf.get(name))) or df
    try:
        store.written(state, "state")
    finally:
        store._written = real
    assert held_rows == 10 and seen == [1 << 20]
