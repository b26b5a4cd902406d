"""Session helpers: shared storage, written intermediate tables, shipping code."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: `spark.checkpoint.dir`.

    Only where that is unset (tests, one machine) a temporary folder is made.
    """
    sc = spark.sparkContext
    known = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not known:
        held = sc._jsc.sc().getCheckpointDir()
        if held.isEmpty():
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="deltafix-"))
            held = sc._jsc.sc().getCheckpointDir()
        known = held.get()
    return known.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/deltafix-{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """`df`, written as a table in the shared folder and read again: later jobs
    depend on the files, not on executors that may be lost."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._deltafix_path = path
    return out


#: Bytes of files up to which a table is broadcast unmeasured, and bytes of rows
#: up to which a join side is that a shuffle has measured.
FILE_BYTES, ROW_BYTES = 1 << 20, 10 << 20


@contextmanager
def measured(spark: SparkSession) -> Iterator[None]:
    """Plan joins by what shuffles measure: states and frontiers take a byte or two a
    row in files, and a hundred in the driver's memory when they are broadcast."""
    conf, known = spark.conf, spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold()
    names = "spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"
    before = [conf.get(n, None) for n in names]
    if known > FILE_BYTES:
        conf.set(names[0], str(FILE_BYTES))
        if before[1] is None:
            conf.set(names[1], str(min(known, ROW_BYTES)))
    try:
        yield
    finally:
        for n, value in zip(names, before, strict=True):
            if value is None:
                conf.unset(n)
            else:
                conf.set(n, value)


def discard(df: DataFrame | None) -> None:
    """Delete the files of a table that `written` made and nothing reads any more."""
    path = getattr(df, "_deltafix_path", None)
    if path:
        spark = df.sparkSession
        jvm = spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def ship(spark: SparkSession) -> None:
    """Give the executors this package, once for a Spark application."""
    sc = spark.sparkContext
    if getattr(sc, "_deltafix_shipped", False):
        return
    root = Path(__file__).resolve().parent
    out = Path(tempfile.mkdtemp(prefix="deltafix-")) / "deltafix_package.zip"
    with zipfile.ZipFile(out, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, os.path.join(root.name, p.relative_to(root)))
    sc.addPyFile(str(out))
    sc._deltafix_shipped = True
