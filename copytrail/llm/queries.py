"""The queries of this folder, as ``__spark_entry__`` registers them, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from copytrail.llm import chat_collapse, decontaminate, jaccard_join, language_mix, quality_rules, secret_scan, source_mix, token_orc, url_filter, warc_zstd
from copytrail.llm.common import load


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return quality_rules.judge(docs, quality_rules.learn(docs, load(spark, sf_dir, "labels")))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.judge(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join(load(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id")


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(load(spark, sf_dir, "pages"))


def tokenizer_file() -> str:
    from copytrail import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op5_token_orc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_orc.round_trip(load(spark, sf_dir, "documents"), tokenizer_file())


def op6_language_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_mix.identify(load(spark, sf_dir, "documents"))


def op7_chat_collapse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_collapse.collapse(load(spark, sf_dir, "conversations"))


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan(load(spark, sf_dir, "documents"))


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mix(load(spark, sf_dir, "documents"))


def op10_warc_zstd(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc_zstd.round_trip(load(spark, sf_dir, "pages"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k[:2] == "op" and k[2].isdigit()}


def oracle_sql() -> dict[str, str]:
    return {"op2_decontaminate": decontaminate.SQL, "op3_jaccard_join": jaccard_join.SQL, "op4_url_filter": url_filter.SQL, "op7_chat_collapse": chat_collapse.SQL, "op8_secret_scan": secret_scan.SQL, "op10_warc_zstd": warc_zstd.SQL}
