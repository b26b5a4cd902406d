"""Reading and writing: given tables, other formats, versioned answers."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("w", T.LongType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    """The given tables as temporary views, for SQL."""
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(n)


def edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """Text lines of src, dst and perhaps w; lines that start with # are comments."""
    return spark.read.schema(EDGE_SCHEMA).option("sep", sep).option("comment", "#").csv(path).fillna({"w": 1})


def json_lines(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    return spark.read.schema(schema).json(path)


def csv(spark: SparkSession, path: str, schema: T.StructType, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).csv(path)


def orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def write_partitioned(df: DataFrame, path: str, by: list[str], fmt: str = "parquet") -> None:
    df.write.mode("overwrite").partitionBy(*by).format(fmt).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: list[str]) -> None:
    """A table whose buckets join without an exchange on the same columns."""
    df.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).saveAsTable(name)


def drain(df: DataFrame) -> None:
    """Run a plan for its cost alone."""
    df.write.format("noop").mode("overwrite").save()


class StateStore:
    """Answers by algorithm and version: <root>/<name>/v=<version>/.

    A version counts once its pointer file is there, which is written last; a
    replayed batch finds its version and does nothing. Files are read and
    written by Spark and Hadoop's file systems only.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _fs(self, path: str):
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p, p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _mark(self, name: str, version: int) -> str:
        return f"{self.root}/{name}/committed/{version:012d}"

    def versions(self, name: str) -> list[int]:
        p, fs = self._fs(f"{self.root}/{name}/committed")
        return sorted(int(s.getPath().getName()) for s in fs.listStatus(p)) if fs.exists(p) else []

    def commit(self, name: str, version: int, state: DataFrame, meta: dict | None = None) -> bool:
        """Write a version; False if it is there already."""
        p, fs = self._fs(self._mark(name, version))
        if fs.exists(p):
            return False
        state.write.mode("overwrite").parquet(f"{self.root}/{name}/v={version}")
        out = fs.create(p, True)
        out.write(bytearray(json.dumps(meta or {}).encode()))
        out.close()
        return True

    def read(self, name: str, version: int | None = None) -> DataFrame:
        have = self.versions(name)
        if version is None and have:
            version = have[-1]
        if version not in have:
            raise LookupError(f"no version {version} of {name}; committed are {have}")
        return self.spark.read.parquet(f"{self.root}/{name}/v={version}")

    def meta(self, name: str, version: int) -> dict:
        p, fs = self._fs(self._mark(name, version))
        stream = fs.open(p)
        size = fs.getFileStatus(p).getLen()
        data = bytes(stream.readNBytes(size))
        stream.close()
        return json.loads(data.decode())
