"""Work and memory of methods that must not grow faster than their input."""

import random

from deltafix.baselines import rivals
from deltafix.baselines.unitwise import process_unitwise
from deltafix.graph.model import PropertyGraph, UpdateBatch
from deltafix.operators import lcc
from tests import reference as ref


class Counting(dict):
    asked = 0

    def get(self, *args):
        Counting.asked += 1
        return super().get(*args)


def test_component_forest_does_not_walk_the_large_side():
    rng, n, f = random.Random(3), 2000, rivals.LevelForest()
    f.tree[0] = Counting()
    Counting.asked = 0
    for v in range(1, n):
        f.insert(rng.randrange(v), v)
    for _ in range(3 * n):
        f.insert(rng.randrange(n), rng.randrange(n))
    for v in range(n, n + 200):  # leaves come and go
        f.insert(rng.randrange(n), v)
    for a, b in sorted(f.level)[-200:]:
        f.delete(a, b)
    # walks of whole trees at each insertion would ask 8,000 times 2,000
    assert Counting.asked < 60 * n
    assert {len(f.side(v, 0)) for v in (0, 1)} == {max(f.size.values())}


def test_component_forest_names_its_trees():
    rng, n, f, edges = random.Random(5), 30, rivals.LevelForest(), set()
    for _ in range(3000):
        a, b = rng.randrange(n), rng.randrange(n)
        if a == b:
            continue
        e = (min(a, b), max(a, b))
        if rng.random() < 0.5:
            f.insert(*e)
            edges.add(e)
        else:
            f.delete(*e)
            edges.discard(e)
        v = rng.randrange(n)
        own = f.side(v, 0)
        seen, todo = {v}, [v]
        while todo:
            x = todo.pop()
            for y in [q if p == x else p for p, q in edges if x in (p, q)]:
                if y not in seen:
                    seen.add(y)
                    todo.append(y)
        assert own == seen
        assert all(f.name.get(x) == f.name.get(v) for x in own) and (v not in f.name or f.size[f.name[v]] == len(own))


def _random(spark, seed, n=9):
    rng = random.Random(seed)
    pairs = [(a, b) for a in range(n) for b in range(a + 1, n)]
    edges = rng.sample(pairs, 16)
    ops = [(i, rng.choice("+-"), *rng.choice(pairs), 1) for i in range(10)] + [(10, "+", 0, n + 3, 1), (11, "-", 0, n + 3, 1)]
    g = PropertyGraph.of(spark.createDataFrame([(i,) for i in range(n)], "id long"), spark.createDataFrame(edges, "src long, dst long"), False)
    after = set(edges)
    for _, op, a, b, _ in ops:
        (after.add if op == "+" else after.discard)((a, b))
    return g, UpdateBatch.of(spark.createDataFrame(ops, "seq long, op string, src long, dst long, w long")), ref.lcc(n, dict.fromkeys(after, 1)) | {n + 3: (0, 0)}


def test_clustering_unit_by_unit_and_as_a_stream(spark):
    g, batch, want = _random(spark, 4)
    want = {(v, *x) for v, x in want.items()}
    got = lambda r: {tuple(x) for x in r.state.select("v", "deg", "tri").collect()}
    stored = g.stored()
    units = process_unitwise(lcc.incremental, stored, lcc.batch(stored), batch)
    assert units.graph.tables is not None and got(units) == want
    assert got(rivals.lcc_stream(g, lcc.batch(g), batch)) == want
    # the plan of a graph does not double with each update
    plain = process_unitwise(lcc.incremental, g, lcc.batch(g), UpdateBatch.of(batch.edges.where("seq >= 9")))
    assert plain.graph.vertices._jdf.queryExecution().analyzed().toString().count("\n") < 20


def test_triangles_by_tiles(spark):
    rng = random.Random(8)
    pairs = [(a - 20, b - 20) for a in range(40) for b in range(a + 1, 40)]
    edges = rng.sample(pairs, 300)
    df = spark.createDataFrame(edges, "src long, dst long")
    want = {(v - 20, t) for v, (_, t) in ref.lcc(40, dict.fromkeys([(a + 20, b + 20) for a, b in edges], 1)).items() if t}
    for tile_edges in (10_000, 450, 100):  # one, two and five groups
        assert {tuple(r) for r in lcc.triangle_counts(df, tile_edges).collect()} == want
