"""The registered queries of this folder: thin digests of what the operators return."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontamination, mixing, quality, sharding, simhash, suffix_dedup, topk, url_filter, window_dedup
from .common import id_out, table

#: The rules of the URL query.
URL_RULES = [
    url_filter.parse_rule("block", "com/en/"),
    url_filter.parse_rule("allow", "example.com/en/7"),
    url_filter.parse_rule("allow", "net/de/"),
    url_filter.parse_rule("block", "example.net/de/8"),
    url_filter.parse_rule("block", "org/es/"),
]


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = window_dedup.remove_repeated_windows(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


def op2_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate_perspectives(table(spark, sf_dir, "conversations"))


def op3_exact_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0, k=10)


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "domain", "lang", "source", "epoch", "n_tokens", "take_tokens")


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(table(spark, sf_dir, "pages"), URL_RULES)


def op6_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents")).drop("group_sha256")


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup.remove_repeated_bytes(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontamination.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), "contaminated")


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scorer = quality.train(docs, table(spark, sf_dir, "labels"))
    out = quality.score_documents(docs.select("doc_id", "text"), scorer)
    held = F.expr("crc32(cast(cast(doc_id as string) as binary)) % 5 = 0")
    return out.select("doc_id", F.coalesce(held, F.lit(False)).alias("held_out"), F.col("quality_score").alias("score"), F.when(F.col("quality_score") >= 0.3, 1).otherwise(0).alias("predicted"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return out.select(id_out().alias("doc_id"), simhash.hex_digits().alias("fingerprint"), id_out("component_id").alias("component_id"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = [op1_substring_dedup, op2_chat_formatting, op3_exact_topk, op4_source_mixing, op5_url_filter, op6_sharding, op7_suffix_dedup, op8_decontamination, op9_quality, op10_simhash]
    return {f.__name__: f for f in found}
