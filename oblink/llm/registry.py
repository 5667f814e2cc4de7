"""Queries of the subpackage, each over its whole tables, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from oblink.llm import embedding_dedup, jaccard_join, kd_sharding, packing, positional_index, quality, sql, suffix_trees, token_counts, toxicity, warc
from oblink.llm.shared import table


def op1_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings"))


def op2_positional_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return positional_index.digest(positional_index.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def op3_kd_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kd_sharding.shard(table(spark, sf_dir, "documents"), 40, "bytes")


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def op7_suffix_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_trees.deduplicate(table(spark, sf_dir, "documents"))


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def op9_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op10_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join(table(spark, sf_dir, "documents"))


def near_benchmark_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return positional_index.near_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def law_kd_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sql.sharding_laws(op3_kd_sharding(spark, sf_dir))


def law_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sql.packing_laws(op9_packing(spark, sf_dir))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_embedding_dedup, op2_positional_index, op3_kd_sharding, op4_warc, op5_token_counts, op6_toxicity, op7_suffix_trees, op8_quality, op9_packing, op10_jaccard_join, near_benchmark_items, law_kd_sharding, law_packing)}


def oracle_sql() -> dict[str, str]:
    return dict(sql.ORACLES)
