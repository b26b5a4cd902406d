"""The eight-node example: the values that the batch runs and the repair must give."""

import pytest

from deltafix.fixpoint import checks
from deltafix.fixpoint.engine import Metrics
from deltafix.fixpoint.scope import ordered
from deltafix.graph.delta import net
from deltafix.graph.model import PropertyGraph
from deltafix.measure import cost
from deltafix.operators import dfs, lcc, sim, sssp

from .test_incremental import graph, rows, updates

ARCS = {(0, 2): 1, (2, 1): 4, (1, 4): 1, (4, 3): 1, (2, 5): 1, (5, 6): 1, (6, 7): 1, (3, 1): 1, (4, 6): 4, (2, 7): 4, (0, 1): 6, (1, 5): 1, (4, 5): 1}
LABELS = dict(enumerate("aaccbbca"))
BATCH = [("-", 5, 6, 0), ("+", 5, 3, 1)]
PATTERN = sim.Pattern({0: "a", 1: "b", 2: "c"}, [(0, 1), (1, 2), (2, 0)])


@pytest.fixture(scope="module")
def g(spark):
    return graph(spark, 8, ARCS, True, LABELS)


@pytest.fixture(scope="module")
def dg(spark):
    return updates(spark, BATCH)


def test_shortest_paths(spark, g, dg):
    src = sssp.sources_of(spark, [0])
    old = sssp.batch(g, src)
    assert [x for _, x in sorted(rows(old.state, "v", "x"))] == [0, 5, 1, 7, 6, 2, 3, 4]
    new = sssp.incremental(g, old, dg, src)
    assert [x for _, x in sorted(rows(new.state, "v", "x"))] == [0, 4, 1, 3, 5, 2, 9, 5]
    assert rows(new.scope, "v") == {(3,), (6,), (7,)}
    m = Metrics()
    spec, after = sssp.spec(src), g.apply(dg)
    repaired, scope = ordered(spec, after, old.state, spec.seeds(after, old.state, net(g, dg)), m)
    assert dict(rows(repaired, "v", "x")) == {0: 0, 1: 5, 2: 1, 3: 7, 4: 6, 5: 2, 7: 5}
    final = sssp.batch(after, src).state
    assert checks.infeasible(spec, repaired, final, spec.initial(after)).count() == 0
    assert checks.outside_scope(spec, after, repaired, scope).count() == 0
    assert checks.violators(spec, after, new.state).count() == 0
    area = cost.affected_area(spec, g, after, old.state, final, dg)
    assert checks.unbounded(spec, [scope], area).count() == 0
    traced = sssp.batch(g, src, keep_trace=True)
    assert checks.not_contracting(spec, traced.trace, spec.initial(g)).count() == 0
    assert rows(sssp.anchors(g, old.state, src), "v", "by_v") == {(1, 2), (2, 0), (3, 4), (4, 1), (5, 2), (6, 5), (7, 6)}
    assert rows(sssp.paths(g, old.state, src, spark.createDataFrame([(7,)], "v long")), "v", "dist") == {(7, 4)}


def test_simulation(spark, g, dg):
    old = sim.batch(g, PATTERN)
    stamps = {r.v: (r.ts if r.x == 0 else None) for r in old.state.collect()}
    assert stamps == {0: 1, 1: None, 2: None, 3: None, 4: None, 5: 3, 6: 2, 7: 1}
    new = sim.incremental(g, old, dg, PATTERN)
    assert rows(new.scope, "v", "u") == {(5, 1)}
    assert {r.v for r in new.state.where("x = 1").collect()} == {1, 2, 3, 4, 5}
    assert rows(sim.dual(g, PATTERN).state.where("x = 1"), "v", "u") <= rows(sim.matches(old, PATTERN), "v", "u")
    with_sink = sim.Pattern({0: "a", 1: "z"}, [(0, 1)])
    assert sim.matches(sim.batch(g, with_sink), with_sink).count() == 0


def test_clustering(spark, g, dg):
    und = PropertyGraph.of(g.vertices, g.edges, directed=False)
    old = lcc.batch(und)
    assert [x[1:] for x in sorted(rows(old.state, "v", "deg", "tri"))] == [(2, 1), (5, 4), (4, 2), (2, 1), (4, 3), (4, 3), (3, 1), (2, 0)]
    for step in (lcc.incremental, lcc.delta):
        assert [x[1:] for x in sorted(rows(step(und, old, dg).state, "v", "deg", "tri"))] == [(2, 1), (5, 5), (4, 2), (3, 3), (4, 3), (4, 4), (2, 0), (2, 0)]


def test_depth_first(spark, g, dg):
    rank = spark.createDataFrame([(0, 1, 0), (0, 2, 1), (1, 5, 0), (1, 4, 1)], "v long, dst long, rank long")
    parents = lambda r: [p for _, p in sorted(rows(r.state, "v", "parent"))]
    old = dfs.batch(g, rank)
    assert parents(old) == [-1, 0, 0, 4, 1, 1, 5, 6]
    assert [x[1:] for x in sorted(rows(old.state, "v", "first", "last"))] == [(1, 16), (2, 13), (14, 15), (10, 11), (9, 12), (3, 8), (4, 7), (5, 6)]
    assert parents(dfs.batch(g.apply(dg), rank)) == [-1, 0, 0, 5, 1, 1, 4, 6]
