"""The operators as queries over the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from provspark.llm import bpe, common, contamination, langid, nearmin, passages, quality, records, toxicity, urlrules

Query = Callable[[SparkSession, str], DataFrame]


def op3_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = common.scratch_path(spark, "records")
    manifest = common.durable(records.write_records(spark.read.parquet(f"{sf_dir}/documents.parquet"), folder), "manifest")
    return records.read_records(spark, manifest, folder)


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_table(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op8_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.length_histogram(common.durable(bpe.token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet")), "lengths"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.query(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op10_near(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearmin.near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), percent=85)


def op1_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return passages.repeated_passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op5_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination.leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.query(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op7_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.query(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op9_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlrules.query(spark.read.parquet(f"{sf_dir}/pages.parquet"))


QUERIES: dict[str, Query] = {
    "op1_passages": op1_passages, "op2_quality": op2_quality, "op3_records": op3_records, "op4_bpe": op4_bpe, "op5_leaks": op5_leaks,
    "op6_toxicity": op6_toxicity, "op7_langid": op7_langid, "op8_lengths": op8_lengths, "op9_urls": op9_urls, "op10_near": op10_near,
}
ORACLES: dict[str, str] = {"op2_quality": quality.oracle_sql(), "op9_urls": urlrules.oracle_sql()}
