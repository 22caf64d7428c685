"""The corpus pipeline: quality classifier, quality rules, near-duplicates, repeated passages, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fdscope.llm import near_copies, packing, pairwise_quality, quality_rules, suffix_dedup
from fdscope.llm.common import removed, shared_path, table


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the pairwise ranking puts below its cut go."""
    model = pairwise_quality.learn(docs, table(spark, sf_dir, "labels"))
    return pairwise_quality.kept_documents(docs, model)


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the learned list rejects go. The list is learned on the whole labelled table, before any filter."""
    found = quality_rules.learn(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return quality_rules.kept_documents(docs, found).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one of the smallest doc_id: equal or nearly equal fingerprints, then a similarity of 0.8 on 5-word shingles."""
    return near_copies.one_of_each_group(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bytes that repeat a passage of 100 bytes or more go."""
    return suffix_dedup.without_repeats(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality classifier", quality_classifier),
    ("quality rules", rules),
    ("simhash near-duplicates", near_duplicates),
    ("suffix-array dedup", repeated_passages),
    ("packing", pack),
]

#: A fitted classifier, suffix sorting and tokenizing are beyond SQL; tests/llm/test_pipeline.py holds run() against a pipeline by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = table(spark, sf_dir, "documents"), None
    for number, (_, stage) in enumerate(STAGES):
        path = shared_path(spark, f"pipeline-{number}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            removed(spark, before)  # what it held has been written on
        before = path
    return docs.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", F.col("bucket").cast("int").alias("bucket"))
