"""Unit-wise runs in tasks: each update against a new run, and no Spark job for each."""

import random

import pytest

from deltafix.baselines import units
from deltafix.baselines.unitwise import by_groups
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import cc, dfs, lcc, sim, sssp
from tests import reference as ref

LABELS = dict(enumerate("abcabcabcab"))
PATTERN = sim.Pattern({0: "a", 1: "b", 2: "c", 3: "a"}, [(0, 1), (1, 2), (2, 0), (3, 1)])


def _history(seed, directed, n=11, steps=400):
    """(edges, update) of a random history; weights may be zero."""
    rng, edges = random.Random(seed), {}
    for _ in range(steps):
        a, b = rng.sample(range(n), 2)
        a, b = (a, b) if directed else (min(a, b), max(a, b))
        op = "-" if rng.random() < len(edges) / 30 else "+"
        if op == "-" and edges and rng.random() < 0.8:
            a, b = rng.choice(sorted(edges))
        w = rng.randrange(4)
        edges = ref.net(edges, [(op, a, b, w)])
        yield edges, (op, a, b, w, None)


@pytest.mark.parametrize("directed", [True, False])
@pytest.mark.parametrize("kind", [units.Least, units.Tight])
def test_shortest_paths_of_units(kind, directed):
    u = kind(directed, {(0, 2): 0, (1, 5): 0})
    u.load([(0, 2, 0), (1, 5, 0)])
    for edges, one in _history(1, directed):
        u.unit(*one)
        arcs = edges if directed else edges | {(b, a): w for (a, b), w in edges.items()}
        assert set(u.rows()) == {(q, v, x) for q, s in ((0, 2), (1, 5)) for v, x in ref.sssp(arcs, s).items()}


@pytest.mark.parametrize("directed", [True, False])
def test_components_of_units(directed):
    u = units.Least(directed)
    u.load([(v, v, 0) for v in range(11)])
    for edges, one in _history(2, directed):
        u.unit(*one)
        assert {v: x for v, x, _ in u.rows()} == ref.cc(11, edges)


def test_simulation_of_units():
    u = units.Simulation(True, PATTERN.labels, PATTERN.arcs)
    # without edges every pair is false: all pattern nodes have an arc
    u.load([(v, p, 0, 1) for v, x in LABELS.items() for p, y in PATTERN.labels.items() if x == y])
    seen = set()
    for edges, one in _history(3, True):
        u.unit(*one)
        want = ref.sim(LABELS, edges, PATTERN.labels, PATTERN.arcs)
        assert {(v, p) for v, p, x, _ in u.rows() if x} == want
        seen.add(len(want))
    assert len(seen) > 3


def test_clustering_of_units():
    u = units.Clustering(False)
    u.load([(v, 0, 0) for v in range(11)])
    for edges, one in _history(4, False):
        u.unit(*one)
        assert set(u.rows()) == {(v, *x) for v, x in ref.lcc(11, edges).items()}


def test_forests_of_units():
    u = units.Forest(True)
    u.load([(v, v, 1, 2, -1) for v in range(11)])
    for edges, one in _history(5, True):
        u.unit(*one)
        comp, want = ref.cc(11, edges), set()
        for c in set(comp.values()):
            nodes = [v for v in comp if comp[v] == c]
            want |= {(v, c, *x) for v, x in ref.dfs(nodes, {k: w for k, w in edges.items() if k[0] in nodes}).items()}
        assert set(u.rows()) == want


def _never(*args):
    raise AssertionError("an update went through the driver")


@pytest.fixture(scope="module")
def inputs(spark):
    """Two groups and lone vertices; the updates join and split them. Ids need all 53 bits and more."""
    n, far = 11, 10**17 + 1
    rng = random.Random(6)
    edges = {(min(a, b) + s, max(a, b) + s): rng.randrange(1, 9) for s in (0, far) for a, b in (rng.sample(range(n), 2) for _ in range(16))}
    ids = [*range(n), *range(far, far + n), 50, 51]
    batch, now = [], set(edges)
    for i in range(60):
        a, b = sorted(rng.sample(ids, 2)) if i % 2 else rng.choice(sorted(now))
        op = "+" if i % 2 else "-"
        (now.add if i % 2 else now.discard)((a, b))
        batch.append((i // 2, op, a, b, rng.randrange(1, 9)))
    g = PropertyGraph.of(spark.createDataFrame([(v, LABELS[v % 11]) for v in ids], "id long, label string"), spark.createDataFrame([(*k, w) for k, w in edges.items()], "src long, dst long, w long"), False)
    dg = UpdateBatch.of(spark.createDataFrame(batch, "seq long, op string, src long, dst long, w long"))
    last = {}
    for _, op, a, b, w in sorted(batch, key=lambda r: (r[0], r[2], r[3], r[1])):
        last[a, b] = (op, w)
    after = {k: (*k, w) for k, w in edges.items()} | {k: (*k, w) for k, (op, w) in last.items() if op == "+"}
    after = [r for k, r in after.items() if last.get(k, ("+",))[0] == "+"]
    return g, dg, PropertyGraph.of(g.vertices, spark.createDataFrame(after, "src long, dst long, w long"), False)


def _rows(df, *columns):
    return {tuple(r) for r in df.select(*columns).collect()}


def test_updates_take_no_job_each(spark, inputs):
    g, dg, after = inputs
    src = sssp.sources_of(spark, [3, 10**17 + 4])
    starts = {(r.qid, r.src): 0 for r in src.collect()}
    sc = spark.sparkContext
    old = sssp.batch(g, src)
    sc.setJobGroup("units", "")
    got = by_groups(lambda: units.Least(False, starts), lambda _: old, _never, g, dg)
    jobs = len(sc.statusTracker().getJobIdsForGroup("units"))
    sc.setLocalProperty("spark.jobGroup.id", None)
    assert jobs < 2 * dg.edges.count()  # the driver's loop runs a dozen for each
    assert _rows(got.state, "qid", "v", "x") == _rows(sssp.batch(after, src).state, "qid", "v", "x")


def test_other_answers_of_groups(spark, inputs):
    g, dg, after = inputs
    assert _rows(by_groups(lambda: units.Least(False), cc.batch, _never, g, dg).state, "v", "x") == _rows(cc.batch(after).state, "v", "x")
    assert _rows(by_groups(lambda: units.Clustering(False), lcc.batch, _never, g, dg).state, "v", "deg", "tri") == _rows(lcc.batch(after).state, "v", "deg", "tri")
    d, e = (PropertyGraph(x.vertices, x.edges, True) for x in (g, after))
    assert _rows(by_groups(lambda: units.Forest(True), dfs.batch, _never, d, dg).state, "v", "first", "last", "parent") == _rows(dfs.batch(e).state, "v", "first", "last", "parent")
    make = lambda: units.Simulation(True, PATTERN.labels, PATTERN.arcs)
    assert _rows(by_groups(make, lambda x: sim.batch(x, PATTERN), _never, d, dg).state.where("x = 1"), "v", "u") == _rows(sim.batch(e, PATTERN).state.where("x = 1"), "v", "u")


def test_groups_too_large_for_a_task_go_by_the_driver(inputs, monkeypatch):
    g, dg, after = inputs
    few = UpdateBatch.of(dg.edges.where("seq < 1"))
    want = _rows(by_groups(lambda: units.Least(False), cc.batch, _never, g, few).state, "v", "x")
    monkeypatch.setattr(units, "GROUP_ROWS", 10)
    assert _rows(by_groups(lambda: units.Least(False), cc.batch, cc.incremental, g, few).state, "v", "x") == want


def test_forests_of_many_components_take_no_group_each(spark):
    n = 40
    edges = [(3 * i + a, 3 * i + b) for i in range(n) for a, b in ((0, 1), (1, 2), (2, 0))] + [(1000 + i, 1001 + i) for i in range(30)]
    ids = [*range(3 * n), *range(1000, 1031), *range(5000, 5000 + n)]
    g = PropertyGraph.of(spark.createDataFrame([(v,) for v in ids], "id long"), spark.createDataFrame(edges, "src long, dst long"))
    plan = dfs._forest(dfs.weak(g).join(dfs._adjacent(g), "v", "left").select("cid", "v", "near"))._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "FlatMapGroups" not in plan
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 2)  # components go through several batches
    try:
        got = dfs.batch(g)
        new = dfs.valid(g, got, UpdateBatch.of(spark.createDataFrame([("-", 0, 1), ("+", 2, 4), ("+", 1010, 5001)], "op string, src long, dst long")))
        state, bad = _rows(got.state, "cid", "v", "first", "last", "parent"), dfs.check(new.graph, new).where("violations > 0").collect()
        assert new.state.count() == len(ids)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    chain = {(1000, 1000 + i, i + 1, 62 - i, 999 + i if i else -1) for i in range(31)}
    rings = {r for i in range(n) for r in ((3 * i, 3 * i, 1, 6, -1), (3 * i, 3 * i + 1, 2, 5, 3 * i), (3 * i, 3 * i + 2, 3, 4, 3 * i + 1))}
    assert state == chain | rings | {(v, v, 1, 2, -1) for v in ids if v >= 5000}
    assert not bad
