"""Plain Python answers for small graphs."""

from __future__ import annotations

import random


def net(edges: dict, batch: list) -> dict:
    """edges: (src, dst) -> w; batch: (op, src, dst, w), the last of an edge wins."""
    out = dict(edges)
    last = {}
    for op, s, d, w in batch:
        last[s, d] = (op, w)
    for k, (op, w) in last.items():
        if op == "-":
            out.pop(k, None)
        else:
            out[k] = w
    return out


def sssp(edges: dict, source: int) -> dict:
    dist = {source: 0}
    while True:
        moved = False
        for (a, b), w in edges.items():
            if a in dist and dist[a] + w < dist.get(b, 1 << 60):
                dist[b] = dist[a] + w
                moved = True
        if not moved:
            return dist


def cc(n: int, edges: dict) -> dict:
    c = {v: v for v in range(n)}
    while True:
        moved = False
        for a, b in edges:
            m = min(c[a], c[b])
            if c[a] != m or c[b] != m:
                c[a] = c[b] = m
                moved = True
        if not moved:
            return c


def sim(labels: dict, edges: dict, pattern_labels: dict, pattern_arcs: list) -> set:
    rel = {(v, u) for v, x in labels.items() for u, y in pattern_labels.items() if x == y}
    while True:
        bad = {(v, u) for v, u in rel for a, u2 in pattern_arcs if a == u and not any(s == v and (d, u2) in rel for s, d in edges)}
        if not bad:
            return rel
        rel -= bad


def lcc(n: int, edges: dict) -> dict:
    near = {v: set() for v in range(n)}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    return {v: (len(x), sum(b in near[a] for a in x for b in x if a < b)) for v, x in near.items()}


def dfs(nodes: list, edges: dict) -> dict:
    """node -> (first, last, parent), roots and neighbours in ascending order."""
    near = {v: sorted(d for s, d in edges if s == v) for v in nodes}
    out, t = {}, 0
    for root in sorted(nodes):
        if root in out:
            continue
        t += 1
        out[root] = [t, None, -1]
        stack = [(root, iter(near[root]))]
        while stack:
            v, it = stack[-1]
            for x in it:
                if x not in out:
                    t += 1
                    out[x] = [t, None, v]
                    stack.append((x, iter(near[x])))
                    break
            else:
                t += 1
                out[v][1] = t
                stack.pop()
    return {v: tuple(x) for v, x in out.items()}


def random_graph(rng: random.Random, n: int, m: int, directed: bool, low: int = 1) -> dict:
    out = {}
    for _ in range(m):
        a, b = rng.randrange(n), rng.randrange(n)
        if a == b:
            continue
        if not directed:
            a, b = min(a, b), max(a, b)
        out[a, b] = rng.randint(low, 6)
    return out


def random_batch(rng: random.Random, n: int, edges: dict, k: int, directed: bool, low: int = 1) -> list:
    out = []
    for _ in range(k):
        if edges and rng.random() < 0.5:
            a, b = rng.choice(sorted(edges))
            out.append(("-", a, b, 0))
        else:
            a, b = rng.randrange(n), rng.randrange(n)
            if a != b:
                if not directed:
                    a, b = min(a, b), max(a, b)
                out.append(("+", a, b, rng.randint(low, 6)))
    return out
