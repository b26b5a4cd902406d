"""Synthetic graphs of any size, made on the executors by whole-number hashes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.graph.model import PropertyGraph


def _labelled(ids: DataFrame, labels: int) -> DataFrame:
    return ids.select("id", F.concat(F.lit("l"), F.pmod("id", F.lit(labels)).cast("string")).alias("label"))


def _weight():
    return F.pmod(F.col("src") * 31 + F.col("dst") * 17, F.lit(100)) + 1


def synthetic(spark: SparkSession, vertices: int, arcs_each: int, labels: int = 5, directed: bool = True) -> PropertyGraph:
    """About vertices * arcs_each arcs with weights 1 to 100 and `labels` labels."""
    v = _labelled(spark.range(vertices), labels)
    e = spark.range(vertices * arcs_each).select(F.pmod("id", F.lit(vertices)).alias("src"), F.floor(F.col("id") / vertices).cast("long").alias("k"))
    e = e.select("src", F.pmod(F.col("src") * (F.lit(7919) + F.col("k") * 104) + 13 + F.col("k") * 31, F.lit(vertices)).alias("dst")).where("src <> dst")
    return PropertyGraph.of(v, e.withColumn("w", _weight()), directed)


def over(ids: DataFrame, arcs_each: int, labels: int = 5, directed: bool = True) -> PropertyGraph:
    """The same over the ids of a table (column id, not negative; nulls and repeats
    count once at most): heads are taken modulo the greatest id and one, and an
    arc whose head is no id of the table is left out."""
    v = ids.where("id IS NOT NULL").distinct()
    e = v.select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(arcs_each - 1).cast("long"))).alias("k"))
    e = e.crossJoin(F.broadcast(v.agg((F.max("id") + 1).alias("n"))))
    e = e.select("src", F.pmod(F.col("src") * (F.lit(7919) + F.col("k") * 104) + 13 + F.col("k") * 31, "n").alias("dst")).where("src <> dst")
    e = e.join(v.select(F.col("id").alias("dst")), "dst", "left_semi").select("src", "dst")
    return PropertyGraph.of(_labelled(v, labels), e.withColumn("w", _weight()), directed)
