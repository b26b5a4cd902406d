"""Graphs that the given tables carry, as SQL that Spark and DuckDB both read.

Each entry gives `<name>_e` (src, dst, w, label) and, where vertices have labels
or may be isolated, `<name>_v` (id, label). Edges are unique; undirected ones
have src < dst.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.sources.tables import table

from .model import KIND, PropertyGraph
from .store import held

#: Orders that may be broadcast to pick their lines.
FEW_ORDERS = 1 << 20


@dataclass(frozen=True)
class Definition:
    tables: tuple[str, ...]
    edges: str
    vertices: str
    directed: bool
    #: What the SQL asks of orders, if they are a small part: lines of others are not joined.
    orders: str | None = None


_MARCH = "o_orderdate >= TIMESTAMP '1998-03-01 00:00:00' AND o_orderdate < TIMESTAMP '1998-04-01 00:00:00'"
_PART_LABEL = "CAST(CAST(p_size AS BIGINT) % 5 AS VARCHAR(10))"

DEFINITIONS: dict[str, Definition] = {
    # two parts in one order; an order has few lines, so the join stays near the input's size
    "copurchase": Definition(
        ("lineitem", "part"),
        """SELECT a.l_partkey AS src, b.l_partkey AS dst,
                  CAST(1 + min(abs(CAST(a.l_quantity AS BIGINT) - CAST(b.l_quantity AS BIGINT))) AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
           FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey
           GROUP BY a.l_partkey, b.l_partkey""",
        f"SELECT p_partkey AS id, {_PART_LABEL} AS label FROM part",
        False,
    ),
    "cosupply": Definition(
        ("lineitem", "supplier"),
        """SELECT a.l_suppkey AS src, b.l_suppkey AS dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
           FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey
           GROUP BY a.l_suppkey, b.l_suppkey""",
        "SELECT s_suppkey AS id, CAST(s_nationkey AS VARCHAR(10)) AS label FROM supplier",
        False,
    ),
    "month_slice": Definition(
        ("lineitem", "orders", "part"),
        """SELECT a.l_partkey AS src, b.l_partkey AS dst,
                  CAST(1 + min(abs(CAST(a.l_quantity AS BIGINT) - CAST(b.l_quantity AS BIGINT))) AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
           FROM orders o JOIN lineitem a ON o.o_orderkey = a.l_orderkey
                JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey
           WHERE o.o_orderdate >= TIMESTAMP '1998-03-01 00:00:00' AND o.o_orderdate < TIMESTAMP '1998-04-01 00:00:00'
           GROUP BY a.l_partkey, b.l_partkey""",
        f"SELECT p_partkey AS id, {_PART_LABEL} AS label FROM part",
        False,
        _MARCH,
    ),
    # the same pairs as arcs both ways, for patterns with cycles
    "month_arcs": Definition(
        ("lineitem", "orders", "part"),
        """SELECT a.l_partkey AS src, b.l_partkey AS dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
           FROM orders o JOIN lineitem a ON o.o_orderkey = a.l_orderkey
                JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey
           WHERE o.o_orderdate >= TIMESTAMP '1998-03-01 00:00:00' AND o.o_orderdate < TIMESTAMP '1998-04-01 00:00:00'
           GROUP BY a.l_partkey, b.l_partkey""",
        f"SELECT p_partkey AS id, {_PART_LABEL} AS label FROM part",
        True,
        _MARCH,
    ),
    # customer -> part -> supplier -> nation -> region
    "purchase_flow": Definition(
        ("lineitem", "orders", "customer", "part", "supplier", "nation", "region"),
        f"""SELECT o.o_custkey AS src, {KIND} + l.l_partkey AS dst, CAST(min(CAST(l.l_quantity AS BIGINT)) AS BIGINT) AS w, 'buys' AS label
            FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey GROUP BY o.o_custkey, l.l_partkey
            UNION ALL SELECT {KIND} + l_partkey, {2 * KIND} + l_suppkey, CAST(min(CAST(l_quantity AS BIGINT)) AS BIGINT), 'from'
            FROM lineitem GROUP BY l_partkey, l_suppkey
            UNION ALL SELECT {2 * KIND} + s_suppkey, {3 * KIND} + s_nationkey, CAST(1 AS BIGINT), 'in' FROM supplier
            UNION ALL SELECT {3 * KIND} + n_nationkey, {4 * KIND} + n_regionkey, CAST(1 AS BIGINT), 'in' FROM nation""",
        f"""SELECT CAST(c_custkey AS BIGINT) AS id, 'customer' AS label FROM customer
            UNION ALL SELECT {KIND} + p_partkey, 'part' FROM part
            UNION ALL SELECT {2 * KIND} + s_suppkey, 'supplier' FROM supplier
            UNION ALL SELECT {3 * KIND} + n_nationkey, 'nation' FROM nation
            UNION ALL SELECT {4 * KIND} + r_regionkey, 'region' FROM region""",
        True,
    ),
    # all foreign keys; labels refine the kind, so patterns can have cycles of kinds only by value
    "entity_kb": Definition(
        ("lineitem", "orders", "customer", "part", "supplier", "nation", "region"),
        f"""SELECT {5 * KIND} + o_orderkey AS src, CAST(o_custkey AS BIGINT) AS dst, CAST(1 AS BIGINT) AS w, 'by' AS label FROM orders GROUP BY o_orderkey, o_custkey
            UNION ALL SELECT {5 * KIND} + l_orderkey, {KIND} + l_partkey, CAST(1 AS BIGINT), 'of' FROM lineitem GROUP BY l_orderkey, l_partkey
            UNION ALL SELECT {KIND} + l_partkey, {2 * KIND} + l_suppkey, CAST(1 AS BIGINT), 'from' FROM lineitem GROUP BY l_partkey, l_suppkey
            UNION ALL SELECT CAST(c_custkey AS BIGINT), {3 * KIND} + c_nationkey, CAST(1 AS BIGINT), 'in' FROM customer
            UNION ALL SELECT {2 * KIND} + s_suppkey, {3 * KIND} + s_nationkey, CAST(1 AS BIGINT), 'in' FROM supplier
            UNION ALL SELECT {3 * KIND} + n_nationkey, {4 * KIND} + n_regionkey, CAST(1 AS BIGINT), 'in' FROM nation""",
        f"""SELECT CAST(c_custkey AS BIGINT) AS id, c_mktsegment AS label FROM customer
            UNION ALL SELECT {KIND} + p_partkey, p_type FROM part
            UNION ALL SELECT {2 * KIND} + s_suppkey, 'supplier' FROM supplier
            UNION ALL SELECT {3 * KIND} + n_nationkey, 'nation' FROM nation
            UNION ALL SELECT {4 * KIND} + r_regionkey, 'region' FROM region
            UNION ALL SELECT {5 * KIND} + o_orderkey, o_orderpriority FROM orders""",
        True,
    ),
    "event_chain": Definition(
        ("events",),
        """SELECT src, dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label FROM (
             SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) x
           WHERE dst IS NOT NULL""",
        "SELECT event_id AS id, event_type AS label FROM events",
        True,
    ),
    "event_key": Definition(
        ("events",),
        f"""SELECT user_id AS src, {KIND} + CAST(regexp_replace(props, '[^0-9]', '', 'g') AS BIGINT) AS dst, CAST(count(*) AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
            FROM events GROUP BY 1, 2""",
        f"""SELECT DISTINCT user_id AS id, 'user' AS label FROM events
            UNION ALL SELECT DISTINCT {KIND} + CAST(regexp_replace(props, '[^0-9]', '', 'g') AS BIGINT), 'key' FROM events""",
        False,
    ),
    "conv_chain": Definition(
        ("conversations",),
        """SELECT conv_id * 1000 + turn AS src, conv_id * 1000 + nxt AS dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label FROM (
             SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM (SELECT DISTINCT conv_id, turn FROM conversations) d) x
           WHERE nxt IS NOT NULL""",
        "SELECT conv_id * 1000 + turn AS id, min(role) AS label FROM conversations GROUP BY conv_id * 1000 + turn",
        True,
    ),
    # customer - part, alive from the shipment on, for 30 days if it came back
    "trade_live": Definition(
        ("lineitem", "orders", "customer", "part"),
        f"""SELECT o.o_custkey AS src, {KIND} + l.l_partkey AS dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label
            FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey
            WHERE l.l_shipdate <= TIMESTAMP '2001-01-01 00:00:00'
              AND (l.l_returnflag <> 'R' OR l.l_shipdate + INTERVAL 30 DAY > TIMESTAMP '2001-01-01 00:00:00')
            GROUP BY o.o_custkey, l.l_partkey""",
        f"SELECT CAST(c_custkey AS BIGINT) AS id, 'customer' AS label FROM customer UNION ALL SELECT {KIND} + p_partkey, 'part' FROM part",
        False,
    ),
}


def _spark_text(sql: str) -> str:
    return sql.replace("VARCHAR(10)", "STRING").replace("TIMESTAMP '", "TIMESTAMP_NTZ '").replace(", 'g')", ")")


def ctes(name: str) -> str:
    """`<name>_e` and `<name>_v` for DuckDB, to stand after WITH."""
    d = DEFINITIONS[name]
    return f"{name}_e AS MATERIALIZED ({d.edges}), {name}_v AS MATERIALIZED ({d.vertices})"


def _lines_of(lineitem: DataFrame, orders: DataFrame, text: str) -> DataFrame:
    """The lines of some orders, found without a shuffle of all lines if those are few."""
    keys, n = held(orders.where(_spark_text(text)).select(F.col("o_orderkey").alias("l_orderkey")), "orders")
    return lineitem.join(F.broadcast(keys) if n <= FEW_ORDERS else keys, "l_orderkey", "left_semi")


def build(spark: SparkSession, sf_dir: str, name: str) -> PropertyGraph:
    """One of the graphs above, lazily, from the tables of a folder."""
    d = DEFINITIONS[name]
    views = {t: table(spark, sf_dir, t) for t in d.tables}
    if d.orders:
        views["lineitem"] = _lines_of(views["lineitem"], views["orders"], d.orders)

    def run(text: str):
        import re

        marked = re.sub(r"\b(FROM|JOIN)\s+(" + "|".join(d.tables) + r")\b", lambda m: f"{m[1]} {{{m[2]}}}", _spark_text(text))
        return spark.sql(marked, **{t: v for t, v in views.items() if f"{{{t}}}" in marked})

    return PropertyGraph(run(d.vertices), run(d.edges).select("src", "dst", "w", "label"), d.directed)


def _living(day: str) -> str:
    """Whether a line is alive on a day."""
    return f"""l.l_shipdate <= TIMESTAMP '{day} 00:00:00'
              AND (l.l_returnflag <> 'R' OR l.l_shipdate + INTERVAL 30 DAY > TIMESTAMP '{day} 00:00:00')"""


def _trade(day: str, arcs: bool) -> Definition:
    """The customer - part graph as it lives on a day; as arcs both ways with finer labels."""
    live = f"""FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey
            WHERE {_living(day)}
            GROUP BY o.o_custkey, l.l_partkey"""
    one = f"SELECT o.o_custkey AS src, {KIND} + l.l_partkey AS dst, CAST(1 AS BIGINT) AS w, CAST(NULL AS VARCHAR(10)) AS label {live}"
    back = f" UNION ALL SELECT {KIND} + l.l_partkey, o.o_custkey, CAST(1 AS BIGINT), CAST(NULL AS VARCHAR(10)) {live}" if arcs else ""
    labels = ("c_mktsegment", _PART_LABEL) if arcs else ("'customer'", "'part'")
    vertices = f"SELECT CAST(c_custkey AS BIGINT) AS id, {labels[0]} AS label FROM customer UNION ALL SELECT {KIND} + p_partkey, {labels[1]} FROM part"
    return Definition(("lineitem", "orders", "customer", "part"), one + back, vertices, arcs)


#: Days at which the temporal graph is looked at: the start and the five months after it.
DAYS = ("2001-01-01", "2001-02-01", "2001-03-01", "2001-04-01", "2001-05-01", "2001-06-01")
for _i, _day in enumerate(DAYS):
    DEFINITIONS[f"trade_{_i}"] = _trade(_day, False)
    DEFINITIONS[f"trade_arcs_{_i}"] = _trade(_day, True)


def lives(spark: SparkSession, sf_dir: str, name: str, days: int) -> PropertyGraph:
    """The graphs <name>_0, <name>_1 and so on of the first days as one: its edges have
    `alive`, with bit i set if they are of graph i. The lines are joined once for all."""
    first = build(spark, sf_dir, f"{name}_0")
    bits = " | ".join(f"CASE WHEN {_living(day)} THEN {1 << i} ELSE 0 END" for i, day in enumerate(DAYS[:days]))
    lines = table(spark, sf_dir, "lineitem").alias("l").select("l_orderkey", "l_partkey", F.expr(_spark_text(bits)).alias("alive")).where("alive <> 0")
    both = lines.join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    one = both.groupBy(F.col("o_custkey").alias("src"), (F.col("l_partkey") + KIND).alias("dst")).agg(F.bit_or("alive").alias("alive"))
    edges = one.select("src", "dst", F.lit(1).cast("long").alias("w"), F.lit(None).cast("string").alias("label"), "alive")
    if first.directed:
        ways = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
        edges = edges.withColumn("_way", F.explode(ways)).select("_way.src", "_way.dst", "w", "label", "alive")
    return PropertyGraph(first.vertices, edges, first.directed)
