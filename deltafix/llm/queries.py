"""The queries of this subpackage, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common, decontaminate, embedding_dedup, langid, lm_score, packing, secret_scan, simhash, token_codes, toxicity, warc

WORD_TOKENIZER, BYTE_TOKENIZER = "word_bpe_49k.json", "byte_bpe_50k.json"
LANGUAGE_FOLDS, TOXICITY_FOLDS, TOXIC_HELD_OUT, TOXIC_FROM = 5, 4, 2, 0.3


def op1_token_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = common.fresh_path(spark, "codes")
    token_codes.write(common.table(spark, sf_dir, "documents"), WORD_TOKENIZER, path, end_id=1)
    return token_codes.documents(spark, path)


def op2_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.digest(warc.resolve(warc.captures_of(common.table(spark, sf_dir, "pages"))))


def op3_language_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", common.fold("doc_id", LANGUAGE_FOLDS) == 0)
    filters = langid.fit(docs.where("NOT held_out").drop("held_out"))
    return langid.annotate(docs.select("doc_id", "held_out", "text"), filters).select("doc_id", "held_out", "lang_pred", "score")


def op4_toxic_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = common.table(spark, sf_dir, "documents").select("doc_id", "text"), common.table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.where(common.fold("doc_id", TOXICITY_FOLDS) != TOXIC_HELD_OUT))
    scored = toxicity.annotate(docs, model)
    held_out = common.fold("doc_id", TOXICITY_FOLDS) == TOXIC_HELD_OUT
    return scored.select("doc_id", held_out.alias("held_out"), "score", F.when(F.col("score") >= TOXIC_FROM, 1).otherwise(0).alias("predicted"), "n_segments", "segments")


def op5_lm_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = common.table(spark, sf_dir, "documents").select("doc_id", "text"), common.table(spark, sf_dir, "labels")
    # tokenized once, for the counts and for the scores
    return lm_score.scored_by_own(lm_score.coded(lm_score.flagged(docs, lm_score.target_documents(labels))))


def op6_benchmark_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


def op7_embedding_tiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(common.table(spark, sf_dir, "embeddings"), threshold=0.98)


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(common.table(spark, sf_dir, "documents"), BYTE_TOKENIZER, capacity=1024, end_id=0)


def op9_simhash_anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(common.table(spark, sf_dir, "documents"), words=4, radius=4)


def op10_secret_models(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents").select("doc_id", "text")
    return secret_scan.scan(docs, secret_scan.train(docs))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = (op1_token_codes, op2_warc_revisits, op3_language_filters, op4_toxic_segments, op5_lm_difference, op6_benchmark_windows, op7_embedding_tiles, op8_packing, op9_simhash_anchors, op10_secret_models)
    return {f.__name__: f for f in every}


def oracle_sql() -> dict[str, str]:
    return {"op2_warc_revisits": warc.ORACLE}
