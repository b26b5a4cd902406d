"""Running totals over any number of rows without one task for all."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from deltafix.session import written


def running_total(df: DataFrame, order: str, value: str, out: str) -> DataFrame:
    """`df` with the sum of `value` over all rows before each, by a unique `order`.

    Rows are dealt by ranges; only one total for each range meets in one task.
    """
    dealt = written(df.repartitionByRange(order).withColumn("_part", F.spark_partition_id()), "ranges")
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    base = dealt.groupBy("_part").agg(F.sum(value).alias("_sum")).select("_part", F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_base"))
    inside = Window.partitionBy("_part").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return dealt.withColumn("_in", F.coalesce(F.sum(value).over(inside), F.lit(0))).join(F.broadcast(base), "_part").withColumn(out, (F.col("_base") + F.col("_in")).cast("long")).drop("_part", "_base", "_in")
