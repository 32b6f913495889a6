"""Registered queries of this subpackage; each is a thin call of its operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from bicount.llm import decontaminate, html_blocks, minmax_dedup, mixing_lm, packing, quality_fm, quality_rules, sharding, token_codec, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = _table(spark, sf_dir, "labels")
    return quality_rules.apply_rules(_table(spark, sf_dir, "documents"), labels.where("quality = 1"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(_table(spark, sf_dir, "documents"), shards=24)


def op4_quality_fm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_fm.score(docs, quality_fm.fit(docs, _table(spark, sf_dir, "labels")))


def op5_html_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.main_text(_table(spark, sf_dir, "pages"))


def op6_minmax_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minmax_dedup.near_duplicates(_table(spark, sf_dir, "documents"), size=3, percent=85)


def op7_mixing_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing_lm.score(_table(spark, sf_dir, "documents"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), capacity=1024)


def op9_token_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_codec.round_trip(_table(spark, sf_dir, "documents"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, _table(spark, sf_dir, "labels")))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_quality_rules, op2_decontaminate, op3_sharding, op4_quality_fm, op5_html_blocks, op6_minmax_dedup, op7_mixing_lm, op8_packing, op9_token_codec, op10_toxicity)}


def oracle_sql() -> dict[str, str]:
    return {}
