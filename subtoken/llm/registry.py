"""Queries of this subpackage by name, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import ngram_join

    return ngram_join.jaccard_components(table(spark, sf_dir, "documents"))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import quality

    return quality.judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import secrets

    return secrets.find_secrets(table(spark, sf_dir, "documents"))


def op6_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import packing

    return packing.pack(table(spark, sf_dir, "documents"))


def op8_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import records

    return records.round_trip(table(spark, sf_dir, "documents"))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import decontaminate

    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("items")


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import line_dedup

    return line_dedup.report(table(spark, sf_dir, "documents"), passages=True)


SHARD_BYTES = 1 << 20


def op4_extendible_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import sharding

    return sharding.assign(table(spark, sf_dir, "documents"), SHARD_BYTES)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import warc

    return warc.round_trip(table(spark, sf_dir, "pages"))


def op5_bloom_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    from subtoken.llm import bloom_lm

    return bloom_lm.score(table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (op1_ngram_jaccard, op2_quality_rules, op3_secret_scan, op4_extendible_shards, op5_bloom_lm, op6_best_fit_packing, op7_decontamination, op8_token_records, op9_warc, op10_line_dedup)
}


def _oracles() -> dict[str, str]:
    from subtoken.llm import sharding, warc

    return {"op4_extendible_shards": sharding.sql(SHARD_BYTES), "op9_warc": warc.SQL}


ORACLES = _oracles()
