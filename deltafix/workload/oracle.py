"""The methods' answers in DuckDB's SQL, from the graphs of `graph.build`.

`e` names the edges to use: <name>_e before a batch, <name>_e2 after it. An
incremental run must give what the same SQL gives on the updated graph.
"""

from __future__ import annotations

from deltafix.graph.build import DEFINITIONS, ctes
from deltafix.workload.updates import mix_sql


def graph(name: str, percent: float | None = None, mix: float = 0.5, seed: int = 7) -> str:
    out = ctes(name)
    if percent is not None:
        out += ",\n" + mix_sql(name, percent, DEFINITIONS[name].directed, mix, seed)
    return out


def _e(name: str, percent: float | None) -> str:
    return f"{name}_e2" if percent is not None else f"{name}_e"


def arcs(name: str, percent: float | None, both: bool | None = None) -> str:
    e = _e(name, percent)
    both = not DEFINITIONS[name].directed if both is None else both
    return f"SELECT src, dst, w FROM {e}" + (f" UNION ALL SELECT dst, src, w FROM {e}" if both else "")


def sources(name: str, n: int) -> str:
    return f"SELECT CAST(row_number() OVER (ORDER BY (id * 7919 + 7) % 10007, id) - 1 AS INTEGER) AS qid, id AS src FROM {name}_v ORDER BY (id * 7919 + 7) % 10007, id LIMIT {n}"


def sssp(name: str, n: int = 1, percent: float | None = None, tail: str = "SELECT qid, v, dist FROM d", **mix) -> str:
    return f"""WITH RECURSIVE {graph(name, percent, **mix)},
arcs AS ({arcs(name, percent)}),
srcs AS ({sources(name, n)}),
d(qid, v, dist) USING KEY (qid, v) AS (
  SELECT qid, src, CAST(0 AS BIGINT) FROM srcs
  UNION ALL (
    SELECT c.qid, c.v, min(c.nd) FROM (SELECT d.qid, a.dst AS v, CAST(d.dist + a.w AS BIGINT) AS nd FROM d JOIN arcs a ON a.src = d.v) c
    LEFT JOIN recurring.d r ON r.qid = c.qid AND r.v = c.v
    WHERE r.dist IS NULL OR c.nd < r.dist GROUP BY c.qid, c.v))
{tail}"""


def cc(name: str, percent: float | None = None, tail: str = "SELECT v, cid FROM d", **mix) -> str:
    return f"""WITH RECURSIVE {graph(name, percent, **mix)},
arcs AS ({arcs(name, percent, True)}),
d(v, cid) USING KEY (v) AS (
  SELECT id, id FROM {name}_v
  UNION ALL (
    SELECT c.v, min(c.n) FROM (SELECT a.dst AS v, d.cid AS n FROM d JOIN arcs a ON a.src = d.v) c
    JOIN recurring.d r ON r.v = c.v WHERE c.n < r.cid GROUP BY c.v))
{tail}"""


def sim(name: str, pattern, percent: float | None = None, require_all: bool = True, **mix) -> str:
    nodes = ", ".join(f"({u}, '{x}')" for u, x in sorted(pattern.labels.items()))
    links = ", ".join(f"({a}, {b})" for a, b in sorted(set(pattern.arcs)))
    every = f"WHERE alive AND (SELECT count(DISTINCT u) FROM m WHERE alive) = {len(pattern.labels)}" if require_all else "WHERE alive"
    return f"""WITH RECURSIVE {graph(name, percent, **mix)},
arcs AS ({arcs(name, percent)}),
pn(u, label) AS (SELECT CAST(u AS INTEGER), label FROM (VALUES {nodes}) t(u, label)),
pe(u, u2) AS (SELECT CAST(u AS INTEGER), CAST(u2 AS INTEGER) FROM (VALUES {links}) t(u, u2)),
m(v, u, alive) USING KEY (v, u) AS (
  SELECT g.id, pn.u, true FROM {name}_v g JOIN pn ON pn.label = g.label
  UNION ALL (
    SELECT r.v, r.u, false FROM recurring.m r JOIN pe p ON p.u = r.u
    WHERE r.alive AND (SELECT count(*) FROM m) > 0
      AND NOT EXISTS (SELECT 1 FROM arcs a JOIN recurring.m r2 ON r2.v = a.dst WHERE a.src = r.v AND r2.u = p.u2 AND r2.alive)
    GROUP BY r.v, r.u))
SELECT v, u FROM m {every}"""


_LCC = """near AS (SELECT src AS a, dst AS b FROM {e} UNION ALL SELECT dst, src FROM {e}),
deg AS (SELECT a AS v, count(*) AS deg FROM near GROUP BY a),
tri AS (SELECT x.a AS v, count(*) AS tri FROM near x JOIN near y ON x.a = y.a AND x.b < y.b JOIN {e} z ON z.src = x.b AND z.dst = y.b GROUP BY x.a),
lcc AS (SELECT g.id AS v, CAST(coalesce(deg, 0) AS BIGINT) AS deg, CAST(coalesce(tri, 0) AS BIGINT) AS tri,
        CASE WHEN coalesce(deg, 0) < 2 THEN 0.0::DOUBLE ELSE CAST(2.0 AS DOUBLE) * coalesce(tri, 0) / (deg * (deg - 1)) END AS coef
        FROM {name}_v g LEFT JOIN deg ON deg.v = g.id LEFT JOIN tri ON tri.v = g.id)"""


def lcc(name: str, percent: float | None = None, tail: str = "SELECT v, deg, tri, coef FROM lcc", **mix) -> str:
    return f"WITH {graph(name, percent, **mix)},\n{_LCC.format(e=_e(name, percent), name=name)}\n{tail}"


def chain_dfs(name: str, percent: float | None = None, **mix) -> str:
    """Intervals where every component is a path along ascending ids."""
    e = _e(name, percent)
    return f"""WITH {graph(name, percent, **mix)},
n AS (SELECT g.id, i.src AS parent, row_number() OVER (ORDER BY g.id) AS place, sum(CASE WHEN i.src IS NULL THEN 1 ELSE 0 END) OVER (ORDER BY g.id) AS part
      FROM {name}_v g LEFT JOIN {e} i ON i.dst = g.id),
k AS (SELECT *, row_number() OVER (PARTITION BY part ORDER BY id) AS i, count(*) OVER (PARTITION BY part) AS size, min(place) OVER (PARTITION BY part) AS lead FROM n)
SELECT id AS v, CAST(2 * (lead - 1) + i AS BIGINT) AS first, CAST(2 * (lead - 1) + 2 * size + 1 - i AS BIGINT) AS last, coalesce(parent, -1) AS parent FROM k"""


def dfs(name: str, percent: float | None = None, tail: str = "SELECT v, first, last, parent FROM forest", **mix) -> str:
    """The forest of any directed graph, tick by tick: one row for each entering or
    leaving, with the open vertices and the visited ones as lists. Roots go by
    component (its least vertex) and id, neighbours by id."""
    return f"""WITH RECURSIVE {graph(name, percent, **mix)},
sym AS MATERIALIZED (SELECT src, dst FROM {_e(name, percent)} UNION ALL SELECT dst, src FROM {_e(name, percent)}),
cid(v, cid) USING KEY (v) AS (
  SELECT id, id FROM {name}_v
  UNION ALL (
    SELECT c.v, min(c.n) FROM (SELECT a.dst AS v, d.cid AS n FROM cid d JOIN sym a ON a.src = d.v) c
    JOIN recurring.cid r ON r.v = c.v WHERE c.n < r.cid GROUP BY c.v)),
roots AS MATERIALIZED (SELECT list(v ORDER BY cid, v) AS ids FROM cid),
near AS MATERIALIZED (SELECT src, list(dst ORDER BY dst) AS ids FROM {_e(name, percent)} GROUP BY src),
walk(tick, v, entered, parent, open, seen) AS (
  SELECT CAST(0 AS BIGINT), CAST(-1 AS BIGINT), false, CAST(-1 AS BIGINT), CAST([] AS BIGINT[]), CAST([] AS BIGINT[])
  UNION ALL
  SELECT tick + 1, coalesce(nxt, open[-1]), nxt IS NOT NULL, CASE WHEN nxt IS NULL OR len(open) = 0 THEN -1 ELSE open[-1] END,
         CASE WHEN nxt IS NULL THEN open[:-2] ELSE list_append(open, nxt) END, CASE WHEN nxt IS NULL THEN seen ELSE list_append(seen, nxt) END
  FROM (SELECT w.*, list_filter(CASE WHEN len(w.open) = 0 THEN r.ids ELSE coalesce(n.ids, []) END, lambda x: NOT list_contains(w.seen, x))[1] AS nxt
        FROM walk w CROSS JOIN roots r LEFT JOIN near n ON n.src = w.open[-1]) s
  WHERE nxt IS NOT NULL OR len(open) > 0),
forest AS (
  SELECT a.v, a.tick AS first, b.tick AS last, a.parent FROM walk a JOIN walk b ON b.v = a.v AND NOT b.entered AND b.tick > 0 WHERE a.entered)
{tail}"""
