"""Updates, depth-first search, baselines, state store, streams and registered queries."""

import random

import duckdb
import pytest

from deltafix.baselines import rivals
from deltafix.baselines.unitwise import process_unitwise
from deltafix.fixpoint.spec import explain_scope
from deltafix.functions.prefix import running_total
from deltafix.graph.components import components
from deltafix.graph.delta import apply_changes, difference, net
from deltafix.graph.model import GraphError, PropertyGraph, UpdateBatch
from deltafix.operators import cc, dfs, lcc, relational, sim, sssp
from deltafix.plans.choose import choose, features, pushed_filters
from deltafix.sources.tables import TABLES, StateStore, table
from deltafix.streaming.maintain import Maintainer
from deltafix.workload import methods

from . import reference as ref
from .test_incremental import graph, rows, updates


def test_net_and_apply(spark):
    g = graph(spark, 4, {(0, 1): 2, (1, 2): 3}, True)
    dg = updates(spark, [("-", 0, 1, 0), ("+", 0, 1, 2), ("-", 3, 0, 0), ("+", 1, 2, 5), ("+", 2, 9, 1)])
    assert rows(net(g, dg), "op", "src", "dst", "w") == {("~", 1, 2, 5), ("+", 2, 9, 1)}
    once = g.apply(dg)
    assert rows(once.edges, "src", "dst", "w") == rows(once.apply(dg).edges, "src", "dst", "w") == {(0, 1, 2), (1, 2, 5), (2, 9, 1)}
    assert rows(once.vertices, "id") == {(0,), (1,), (2,), (3,), (9,)}
    vs = spark.createDataFrame([(0, "-", 1, None), (1, "+", 7, "x")], "seq long, op string, id long, label string")
    gone = g.apply(UpdateBatch(dg.edges.where("false"), vs))
    assert gone.edges.count() == 0 and rows(gone.vertices, "id") == {(0,), (2,), (3,), (7,)}


def test_changes_and_errors(spark):
    a = spark.createDataFrame([(1, 5), (2, 6)], "v long, x long")
    b = spark.createDataFrame([(1, 4), (3, 1)], "v long, x long")
    assert rows(apply_changes(a, difference(a, b, ["v"], ["x"]), ["v"], ["x"]), "v", "x") == rows(b, "v", "x")
    with pytest.raises(GraphError):
        PropertyGraph.of(None, a)
    with pytest.raises(GraphError):
        graph(spark, 2, {(0, 1): -1}, True).validate()
    with pytest.raises(GraphError):
        PropertyGraph(spark.range(1).selectExpr("id", "'x' AS label"), spark.createDataFrame([(0, 5, 1, "e")], "src long, dst long, w long, label string")).validate()
    assert "weakly deducible" in explain_scope(cc.spec())


def test_vertex_deletion_keeps_answers_right(spark):
    edges = {(0, 1): 1, (1, 2): 1, (2, 3): 1, (0, 4): 1}
    g = graph(spark, 5, edges, False)
    old = cc.batch(g)
    vs = spark.createDataFrame([(0, "-", 1, None)], "seq long, op string, id long, label string")
    none = spark.createDataFrame([], "seq long, op string, src long, dst long, w long, label string")
    got = cc.incremental(g, old, UpdateBatch(none, vs))
    assert rows(cc.labels(got), "v", "cid") == {(0, 0), (4, 0), (2, 2), (3, 2)}


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_depth_first_histories(spark, seed):
    rng = random.Random(seed)
    n = 11
    edges = ref.random_graph(rng, n, 16, True)
    g = graph(spark, n, edges, True)
    got = dfs.batch(g)
    for i in range(2):
        batch = ref.random_batch(rng, n, edges, 2, True)
        step = rivals.dfs_subtree if i else dfs.incremental
        got = step(g, got, updates(spark, batch))
        edges = ref.net(edges, batch)
        g = graph(spark, n, edges, True)
        comp = ref.cc(n, edges)
        want = set()
        for c in set(comp.values()):
            nodes = [v for v in comp if comp[v] == c]
            want |= {(v, *x) for v, x in ref.dfs(nodes, {k: w for k, w in edges.items() if k[0] in nodes}).items()}
        assert rows(got.state, "v", "first", "last", "parent") == want
        assert dfs.check(g, got).where("violations > 0").count() == 0


def test_rivals_agree(spark):
    rng = random.Random(4)
    n = 10
    edges = ref.random_graph(rng, n, 20, True)
    batch = ref.random_batch(rng, n, edges, 4, True)
    after = ref.net(edges, batch)
    g, dg, src = graph(spark, n, edges, True, dict(enumerate("abcabcabca"))), updates(spark, batch), sssp.sources_of(spark, [0])
    want = set(ref.sssp(after, 0).items())
    old = sssp.batch(g, src)
    assert rows(rivals.sssp_batch(g, old, dg, src).state, "v", "x") == want
    assert rows(process_unitwise(lambda a, b, c: rivals.sssp_unit(a, b, c, src), g, old, dg).state, "v", "x") == want
    und = PropertyGraph.of(g.vertices, g.edges, False)
    flat = {(min(k), max(k)): w for k, w in edges.items()}
    flat_batch = [(o, min(a, b), max(a, b), w) for o, a, b, w in batch]
    flat_after = ref.net(flat, flat_batch)
    fdg = updates(spark, flat_batch)
    assert rows(rivals.cc(und, fdg), "v", "cid") == set(ref.cc(n, flat_after).items())
    assert rows(rivals.lcc_stream(und, lcc.batch(und), fdg).state, "v", "deg", "tri") == {(v, *x) for v, x in ref.lcc(n, flat_after).items()}
    p = sim.Pattern({0: "a", 1: "b", 2: "c"}, [(0, 1), (1, 2), (2, 0)])
    labels = dict(enumerate("abcabcabca"))
    assert rows(sim.matches(rivals.sim_matcher(g, sim.batch(g, p), dg, p), p, False), "v", "u") == ref.sim(labels, after, p.labels, p.arcs)


def test_level_forest_against_search():
    rng = random.Random(11)
    f, edges = rivals.LevelForest(), set()
    for _ in range(600):
        a, b = rng.randrange(14), rng.randrange(14)
        if a == b:
            continue
        e = (min(a, b), max(a, b))
        if rng.random() < 0.5:
            edges.add(e)
            f.insert(*e)
        else:
            edges.discard(e)
            f.delete(*e)
        comp = ref.cc(14, dict.fromkeys(edges, 1))
        assert all((b in f.side(0, 0)) == (comp[b] == comp[0]) for b in range(14))


def test_components_and_prefix_sums(spark):
    chain = spark.range(150).selectExpr("id AS u", "id + 1 AS v")
    assert rows(components(chain), "component") == {(0,)}
    rows_ = running_total(spark.range(50).selectExpr("id", "id * 2 AS n"), "id", "n", "before").orderBy("id").collect()
    assert [r.before for r in rows_] == [i * (i - 1) for i in range(50)]
    g = PropertyGraph.of(None, chain.selectExpr("u AS src", "v AS dst"), False)
    assert cc.sizes(cc.fast(g)).first().size == 151


def test_store_is_idempotent_and_streams_advance(spark, tmp_path):
    store = StateStore(spark, str(tmp_path / "s"))
    df = spark.range(3)
    assert store.commit("x", 0, df, {"clock": 4}) and not store.commit("x", 0, df)
    assert store.versions("x") == [0] and store.meta("x", 0) == {"clock": 4} and store.read("x").count() == 3
    with pytest.raises(LookupError):
        store.read("x", 7)
    g = graph(spark, 5, {(0, 1): 1, (2, 3): 1}, False)
    m = Maintainer(spark, g, {"cc": {}, "lcc": {}}, str(tmp_path / "m"))
    feed = str(tmp_path / "feed")
    updates(spark, [("+", 1, 2, 1), ("+", 3, 4, 1)]).edges.write.parquet(feed)
    stream = spark.readStream.schema(updates(spark, [("+", 1, 2, 1)]).edges.schema).parquet(feed)
    m.as_stream(stream).awaitTermination()
    assert m.version == 0 and rows(cc.labels(m.results["cc"]), "cid") == {(0,)}
    again = m.advance(updates(spark, [("-", 1, 2, 0)]), version=0)
    assert rows(cc.labels(again["cc"]), "cid") == {(0,)}
    assert choose("sssp", g, updates(spark, [("+", 1, 4, 1)])) == "ordered"


def test_plans_push_and_do_not_cross(spark, sf_dir):
    q = relational.queries()["scan_parquet"](spark, sf_dir)
    assert any("l_quantity" in f or "l_shipdate" in f for f in pushed_filters(q))
    f = features(relational.queries()["join_asof"](spark, sf_dir))
    assert f["nested_loop"] == 0 and f["python"] == 0 and f["window"] == 1


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


CHEAP = [k for k in relational.queries() if k in relational.oracle_sql()] + [k for k in methods.queries() if k.startswith(("graph_", "apply_"))] + ["sssp_batch", "cc_batch", "sim_batch", "lcc_batch", "dfs_batch", "sssp_incremental_delete", "net_updates"]


def _plain(v):
    return round(v, 6) if isinstance(v, float) else v if v is None or isinstance(v, int | bool) else str(v)


@pytest.mark.parametrize("name", CHEAP)
def test_query_equals_sql(spark, sf_dir, duck, name):
    q = methods.queries() | relational.queries()
    sql = methods.oracle_sql() | relational.oracle_sql()
    df = q[name](spark, sf_dir)
    want = duck.execute(sql[name])
    columns = [d[0] for d in want.description]
    assert sorted(columns) == sorted(df.columns)
    got = sorted(repr([_plain(v) for v in r]) for r in df.select(*columns).collect())
    assert got == sorted(repr([_plain(v) for v in r]) for r in want.fetchall())


def test_every_query_has_columns_and_sql_keys_match():
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert table and len(entry.queries()) > 90
