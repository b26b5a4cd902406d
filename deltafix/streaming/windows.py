"""Windowed counts over a stream of the table `events`."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.session import fresh_path


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def tumbling_counts(spark: SparkSession, sf_dir: str, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Events by window and type, updated batch by batch; the last update counts."""
    out, marks = fresh_path(spark, "stream"), fresh_path(spark, "stream-marks")
    seen = event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late).groupBy(F.window("at", width).alias("w"), "event_type").agg(F.count("*").alias("n"))

    def keep(batch: DataFrame, number: int) -> None:
        batch.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", F.lit(number).alias("batch")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    run = seen.writeStream.outputMode("update").option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    return spark.read.option("recursiveFileLookup", True).parquet(out).groupBy("start", "event_type").agg(F.max_by("n", "batch").alias("n"))
