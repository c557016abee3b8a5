"""The corpus pipeline: quality, toxicity, near-duplicates, repeated passages, packing.

Every stage takes null, empty and very long texts, repeated rows, rows without an id, empty tables and columns of any name
as its operator says; all but the last keep the columns. Null and empty texts are judged as texts without words. Rows
without an id pass the near-duplicate stage and lose no passage. Intermediate tables lie in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from shapeclust.llm import near_dedup, packing, rule_ensemble, substring_dedup, toxicity
from shapeclust.llm.common import drop_path, scratch
from shapeclust.llm.queries import CAPACITY, pattern, table, vocabulary


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that the rule ensemble scores under 0.3."""
    return rule_ensemble.keep_quality(docs, table(spark, sf_dir, "labels"))


def toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents that the classifier chain flags. It learns from the documents before the quality stage: what is
    left has hardly any of low quality, and the chain's first link would have nothing to learn from."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"), source=table(spark, sf_dir, "documents"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the least id of each group of near-duplicates."""
    return near_dedup.keep_first(docs)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts bytes of 100-byte strings that start earlier in the corpus."""
    return substring_dedup.cut_repeats(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into sequences."""
    return packing.pack_documents(docs, CAPACITY, vocabulary("byte_bpe_50k.json"), vocabulary("byte_bpe_50k.tiktoken"), pattern())


STAGES = [("quality", quality), ("toxicity", toxic), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("packing", pack)]
ORACLE_SQL = None  # no stage can be said in SQL; tests/llm/test_pipeline.py compares each with a version by hand


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written as Parquet and read again."""
    docs, before = table(spark, sf_dir, "documents"), None
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            path = scratch(spark, name)
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
            if before:
                drop_path(spark, before)  # a stage reads its predecessor's rows only
            before = path
    return docs
