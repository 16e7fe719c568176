"""The corpus pipeline: STAGES in order, each over all rows that the one before kept.

Quality rules drop documents, near-duplicate detection keeps one of each group, repeated passages are cut out of all documents but
their first, documents that leak a test item are dropped, and the rest are encoded. The last stage returns doc_id, n_tokens and digests of the ids
and of the text decoded from them.

Rows that share an id are one document: they go or stay by its id, except that quality rules judge each row. Rows without an id are judged by the quality rules alone and never link, leak or lose a passage.
Null, empty and short texts fail the base rules and go. Texts are read whole, whatever their length. Further columns are kept up to the last stage, whatever they are called. An empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from provspark.llm import bpe, common, contamination, nearmin, passages, quality


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.reject_outliers(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return nearmin.drop_near_duplicates(docs, percent=80)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return passages.cut_passages(docs, common.durable(passages.repeated_passages(docs), "spans"))


def test_items(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return contamination.drop_leaking(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.encode_table(docs)


STAGES = [("quality rules", quality_rules), ("near-duplicates", near_duplicates), ("repeated passages", repeated_passages), ("test items", test_items), ("byte-level BPE", encode)]
#: SQL can't express sketches, chains, retrieval and encoding; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = common.durable(docs, f"stage{i}")
    return docs
