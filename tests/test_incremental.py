"""The correctness equation on random histories: incremental equals recomputed."""

import random

import pytest

from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import cc, lcc, sim, sssp

from . import reference as ref


def graph(spark, n, edges, directed, labels=None):
    v = spark.createDataFrame([(i, (labels or {}).get(i)) for i in range(n)], "id long, label string")
    e = spark.createDataFrame([(a, b, w) for (a, b), w in edges.items()], "src long, dst long, w long")
    return PropertyGraph.of(v, e, directed)


def updates(spark, batch):
    return UpdateBatch.of(spark.createDataFrame([(i, *x) for i, x in enumerate(batch)], "seq long, op string, src long, dst long, w long"))


def rows(df, *cols):
    return {tuple(r) for r in df.select(*cols).collect()}


@pytest.mark.parametrize("seed,repair,low", [(1, "ordered", 1), (2, "ordered", 0), (3, "reset", 1), (4, "restart", 1), (5, "ordered_serial", 1)])
def test_sssp_histories(spark, seed, repair, low):
    rng = random.Random(seed)
    n = 10
    edges = ref.random_graph(rng, n, 22, True, low)
    src = sssp.sources_of(spark, [0, 3])
    g = graph(spark, n, edges, True)
    got = sssp.batch(g, src)
    for _ in range(1 if repair == "ordered_serial" else 3):
        batch = ref.random_batch(rng, n, edges, 4, True, low)
        dg = updates(spark, batch)
        got = sssp.incremental(g, got, dg, src, repair)
        edges = ref.net(edges, batch)
        g = graph(spark, n, edges, True)
        want = {(q, v, d) for q, s in ((0, 0), (1, 3)) for v, d in ref.sssp(edges, s).items()}
        assert rows(sssp.distances(got), "qid", "v", "dist") == want


@pytest.mark.parametrize("seed,repair", [(1, "ordered"), (2, "ordered"), (3, "reset"), (4, "ordered_serial")])
def test_cc_histories(spark, seed, repair):
    rng = random.Random(seed)
    n = 12
    edges = ref.random_graph(rng, n, 11, False)
    g = graph(spark, n, edges, False)
    got = cc.batch(g)
    for _ in range(1 if repair == "ordered_serial" else 4):
        batch = ref.random_batch(rng, n, edges, 3, False)
        got = cc.incremental(g, got, updates(spark, batch), repair)
        edges = ref.net(edges, batch)
        g = graph(spark, n, edges, False)
        assert rows(cc.labels(got), "v", "cid") == set(ref.cc(n, edges).items())


def test_stamps_are_never_written_by_the_repair(spark):
    """Seven vertices where a fresh stamp on a raised vertex goes wrong a batch later."""
    edges = dict.fromkeys([(0, 4), (4, 6), (1, 2), (2, 3), (3, 5)], 1)
    g = graph(spark, 7, edges, False)
    got = cc.batch(g)
    for batch in ([("-", 4, 6, 0), ("-", 3, 5, 0), ("+", 2, 6, 1), ("+", 5, 6, 1)], [("-", 2, 6, 0)]):
        got = cc.incremental(g, got, updates(spark, batch))
        edges = ref.net(edges, batch)
        g = graph(spark, 7, edges, False)
        assert rows(cc.labels(got), "v", "cid") == set(ref.cc(7, edges).items())
    assert rows(cc.labels(got), "v", "cid") == {(0, 0), (4, 0), (1, 1), (2, 1), (3, 1), (5, 5), (6, 5)}


@pytest.mark.parametrize("seed,repair", [(1, "ordered"), (2, "ordered"), (3, "reset")])
def test_sim_histories(spark, seed, repair):
    rng = random.Random(seed)
    n = 10
    labels = {i: rng.choice("abc") for i in range(n)}
    pattern = sim.Pattern({0: "a", 1: "b", 2: "c"}, [(0, 1), (1, 2), (2, 0)])
    edges = ref.random_graph(rng, n, 24, True)
    g = graph(spark, n, edges, True, labels)
    got = sim.batch(g, pattern)
    stored = sim.batch(g, pattern, counter="stored")
    assert rows(got.state, "v", "u", "x") == rows(stored.state, "v", "u", "x")
    for _ in range(3):
        batch = ref.random_batch(rng, n, edges, 4, True)
        got = sim.incremental(g, got, updates(spark, batch), pattern, repair)
        edges = ref.net(edges, batch)
        g = graph(spark, n, edges, True, labels)
        assert rows(sim.matches(got, pattern, require_all=False), "v", "u") == ref.sim(labels, edges, pattern.labels, pattern.arcs)


@pytest.mark.parametrize("seed", [1, 2])
def test_lcc_histories(spark, seed):
    rng = random.Random(seed)
    n = 9
    edges = ref.random_graph(rng, n, 18, False)
    g = graph(spark, n, edges, False)
    got = lcc.batch(g)
    assert rows(got.state, "v", "deg", "tri") == rows(lcc.batch(g, "array_intersect").state, "v", "deg", "tri")
    for i in range(3):
        batch = ref.random_batch(rng, n, edges, 4, False)
        got = (lcc.incremental if i % 2 else lcc.delta)(g, got, updates(spark, batch))
        edges = ref.net(edges, batch)
        g = graph(spark, n, edges, False)
        assert rows(got.state, "v", "deg", "tri") == {(v, *x) for v, x in ref.lcc(n, edges).items()}


def test_empty_and_cancelling_batches(spark):
    edges = {(0, 1): 2, (1, 2): 2}
    g, src = graph(spark, 4, edges, True), sssp.sources_of(spark, [0])
    old = sssp.batch(g, src)
    for batch in ([("-", 3, 2, 0)], [("+", 0, 3, 1), ("-", 0, 3, 0)], [("+", 0, 1, 2)]):
        got = sssp.incremental(g, old, updates(spark, batch), src)
        assert rows(got.state, "v", "x") == {(0, 0), (1, 2), (2, 4)}
        assert got.changes.count() == 0 and got.metrics.rounds == 0


def test_policies_and_feasible_starts_agree(spark):
    rng = random.Random(9)
    edges = ref.random_graph(rng, 8, 16, True)
    g, src = graph(spark, 8, edges, True), sssp.sources_of(spark, [0])
    want = {(v, d) for v, d in ref.sssp(edges, 0).items()}
    for options in ({"policy": "all"}, {"policy": "min_bucket", "delta": 2}, {"policy": "one"}):
        assert rows(sssp.batch(g, src, **options).state, "v", "x") == want
