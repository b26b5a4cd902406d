"""What findings of round 3 were about: forests and their components at size."""

import random

import pytest
from pyspark.sql import functions as F

from deltafix.graph import build as builders
from deltafix.graph import components as comp
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import dfs


def _rows(df, *columns):
    return {tuple(r) for r in df.select(*columns).collect()}


def test_a_deep_tree_in_a_gap_moves_nobody_else():
    near = {0: [1, 100], 100: [1], **{v: [v + 1] for v in range(1, 60)}}
    old = {0: [1.0, 124.0, -1], 100: [122.0, 123.0, 0], **{v: [1.0 + v, 122.0 - v, v - 1] for v in range(1, 61)}}
    got = dfs.reattach({v: list(x) for v, x in old.items()}, {**near, 0: [100]}, [1], [(100, 1)])
    assert got[0] == old[0] and got[100] == old[100] and got[1][2] == 100
    ends = [got[v][0] for v in range(1, 61)] + [got[v][1] for v in range(60, 0, -1)]
    assert [122.0, *ends, 123.0] == sorted({122.0, *ends, 123.0})


def test_a_gap_that_is_used_up_numbers_all_anew():
    n = 50_000
    near = {0: [n + 1], n + 1: [1], **{v: [v + 1] for v in range(1, n)}}
    old = {0: [1.0, 9e9, -1], n + 1: [8.9e9, 8.9e9 + 1e-5, 0], **{v: [1.0 + v, 8e9 - v, v - 1] for v in range(1, n + 1)}}
    got = dfs.reattach(old, near, [1], [(n + 1, 1)])
    assert [got[v][:2] for v in (0, n + 1, 1, n)] == [[1, 2 * n + 4], [2, 2 * n + 3], [3, 2 * n + 2], [n + 2, n + 3]]


@pytest.mark.parametrize("few", [0, 1 << 24])
def test_forests_of_tasks_join_what_their_edges_join(spark, monkeypatch, few):
    monkeypatch.setattr(comp, "FOREST_ROWS", few)
    rng = random.Random(5)
    edges = [(rng.randrange(900), rng.randrange(900)) for _ in range(700)] + [(5000 + i, 5001 + i) for i in range(60)] + [(7, 7), (None, 3)]
    root = {x: x for e in edges for x in e if None not in e and e[0] != e[1]}
    for _ in range(70):
        for a, b in edges:
            if a in root and b in root and a != b:
                root[a] = root[b] = min(root[a], root[b])
    got = comp.merged(spark.createDataFrame(edges, "a long, b long").repartition(7), "a", "b").collect()
    assert len(got) == len(root) and {tuple(r) for r in got} == set(root.items())
    assert not comp.merged(spark.createDataFrame([], "a long, b long"), "a", "b").collect()


def test_components_in_arrays_and_in_lists_give_the_same(spark, monkeypatch):
    rng = random.Random(3)
    arcs = {(50 * c + rng.randrange(40), 50 * c + rng.randrange(40)) for c in range(6) for _ in range(70)}
    g = PropertyGraph.of(spark.range(300), spark.createDataFrame(sorted(arcs), "src long, dst long"))
    moves = [("-", a, b) for a, b in sorted(arcs)[::9]] + [("+", 3 + 50 * c, 60 + 40 * c) for c in range(5)]
    dg = UpdateBatch.of(spark.createDataFrame(moves, "op string, src long, dst long"))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 16)  # large ones go through several batches
    try:
        seen = []
        for large in (1 << 30, 30, 2):
            monkeypatch.setattr(dfs, "LARGE", large)
            old = dfs.batch(g)
            parts = [_rows(old.state, *old.state.columns)]
            for whole in (False, True):
                new = dfs.valid(g, old, dg, whole)
                assert not dfs.check(new.graph, new).where("violations > 0").collect()
                parts.append(_rows(new.state, "cid", "v", "first", "last", "parent"))
            inc = dfs.incremental(g, old, dg)
            parts.append(_rows(inc.state, "cid", "v", "first", "last", "parent"))
            seen.append(parts)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert seen[0] == seen[1] == seen[2]


@pytest.mark.parametrize("name", ["month_arcs", "month_slice"])
def test_lines_of_other_months_go_through_no_shuffle(spark, sf_dir, monkeypatch, name):
    g = builders.build(spark, sf_dir, name)
    got = _rows(g.edges, "src", "dst", "w")
    assert "LeftSemi, BuildRight" in g.edges._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(builders, "FEW_ORDERS", -1)
    assert got and _rows(builders.build(spark, sf_dir, name).edges, "src", "dst", "w") == got
    assert g.edges.where(F.col("src").isNull()).count() == 0


def test_seeds_that_are_not_held_are_narrowed_alike(spark):
    from deltafix.graph import store
    from deltafix.operators import sssp

    spec = sssp.spec(sssp.sources_of(spark, [0, 9]))
    state = spark.createDataFrame([(0, 0, 0), (0, 1, 4), (1, 9, 0)], "qid int, v long, x long")
    change = spark.createDataFrame([("+", 1, 2, 3), ("-", 5, 6, 1), ("+", 7, 9, 1), ("-", 3, 0, 2)], "op string, src long, dst long, w long")
    seeds = spec.seeds(PropertyGraph.of(None, change, False), state, change)
    few = spec.worth(state, store.held(seeds, "seeds", 0)[0], store.held(change, "change", 0)[0])
    many = spec.worth(state, seeds, change)
    assert _rows(few, "qid", "v") == _rows(many, "qid", "v") == {(0, 1), (0, 2), (0, 0), (0, 3), (1, 9), (1, 7)}


@pytest.mark.parametrize("name", ["trade", "trade_arcs"])
def test_snapshots_of_one_pass_are_those_of_the_sql(spark, sf_dir, name):
    from deltafix.workload import temporal

    graphs = temporal.snapshots(spark, sf_dir, name, 2)
    alone = [builders.build(spark, sf_dir, f"{name}_{i}") for i in range(3)]
    for g, want in zip(graphs, alone, strict=True):
        assert _rows(g.edges, "src", "dst", "w", "label") == _rows(want.edges, "src", "dst", "w", "label")
        assert _rows(g.vertices, "id", "label") == _rows(want.vertices, "id", "label")
    assert len({str(g.edges.inputFiles()) for g in graphs}) == 1
    got, want = (temporal.monthly_delta(*x[1:]).edges for x in (graphs, alone))
    assert want.count() == got.count() and _rows(got, *want.columns) == _rows(want, *want.columns)
