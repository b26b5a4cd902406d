"""A training corpus from raw documents, in five stages.

Each stage gets what its predecessor kept, written as Parquet and read again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltafix.llm import common, decontaminate, langid, packing, secret_scan, simhash

#: Names a row while its doc_id may be null or repeated.
ROW = "_row_key"


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without letters, or of which no filter knows an n-gram, go."""
    marked = langid.annotate(docs, langid.fit(docs))
    return marked.where("lang_pred <> 'und' AND score > 0").select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by a similarity of 0.8 or more of their
    five-word shingles one row stays: that of the least doc_id (null is the last),
    and of the least row key among rows of one doc_id."""
    keyed = common.row_keys(docs, ROW)
    named = simhash.similar(keyed.select(F.col(ROW).alias("row"), F.col("text").cast("string").alias("text")), words=5, similarity=0.8).select(F.col("row").alias(ROW), "component")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", ROW)).alias("first")
    stay = named.join(keyed.select(ROW, "doc_id"), ROW).groupBy("component").agg(first).select(F.col(f"first.{ROW}").alias(ROW))
    return common.among(keyed, common.written(stay, "near-copies"), ROW).select(*docs.columns)


def decontaminate_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item go."""
    return decontaminate.clean(docs, common.table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; what is a secret in them is masked."""
    return secret_scan.masked(docs, secret_scan.train(docs))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    # less memory than alone: the executors' JVMs have grown in the stages before
    return packing.pack(docs, "byte_bpe_50k.json", capacity=1024, end_id=0, cache_pieces=250_000, chunk_bytes=4 << 20)


STAGES = [
    ("language", identify_language),
    ("near_copies", drop_near_copies),
    ("decontamination", decontaminate_benchmark),
    ("secrets", mask_secrets),
    ("packing", pack_sequences),
]

#: SQL cannot express the fingerprints, models and tokenizer of these stages.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
