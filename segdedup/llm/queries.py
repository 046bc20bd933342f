"""The queries of this folder for the entry module, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segdedup.llm import decontaminate, line_dedup, near_dup, packing, pii, quality, secrets, substring_dedup, topk, url_filters
from segdedup.llm.common import checkpointed, table


def top_k_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = checkpointed(topk.quantised(table(spark, sf_dir, "embeddings")))
    return topk.top_k(vectors, vectors.where("vec_id % 50 = 0"), k=5).withColumn("rank", F.col("rank").cast("int"))


def quality_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = quality.score_quality(docs, quality.fit_quality(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", F.coalesce(quality.held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def packed_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan_secrets(table(spark, sf_dir, "documents"))


def repeats_removed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.remove_repeats(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")


def url_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.filter_urls(table(spark, sf_dir, "pages"))


def near_duplicate_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), near_dup.JoinSpec(shingle=3, percent=85))


def surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.replace_entities(table(spark, sf_dir, "documents"), key="a key of the caller").select("doc_id", "text", "n_entities")


def lines_removed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.without_shared_lines(table(spark, sf_dir, "documents")).select("doc_id", "text", "n_lines", "n_lines_removed")


def leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).select("doc_id", "item_id", "start", "length", "similarity")


QUERIES = {
    "op1_top_k_search": top_k_search,
    "op2_quality_scores": quality_scores,
    "op3_packed_sequences": packed_sequences,
    "op4_secret_scan": secret_scan,
    "op5_surrogates": surrogates,
    "op6_repeats_removed": repeats_removed,
    "op7_url_verdicts": url_verdicts,
    "op8_near_duplicate_groups": near_duplicate_groups,
    "op9_lines_removed": lines_removed,
    "op10_leaks": leaks,
}
