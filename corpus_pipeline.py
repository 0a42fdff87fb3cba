"""A training corpus from raw documents, in stages that each filter or reshape what the one before kept.

Quality classifier, n-gram Jaccard join, benchmark decontamination, secret scans, best-fit packing. Every stage works on
all rows that the one before it kept; all but the last return the columns of documents. Null texts count as empty and are
kept unless a stage's decision is about them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from copart.llm import decontamination, ngram_join, packing, quality, secrets
from copart.llm.common import table


def classify(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score reaches the accepting one."""
    score = quality.scorer(spark, quality.fit_on(docs, table(spark, sf_dir, "labels")))
    return docs.filter(score(F.col("text")) >= quality.ACCEPT)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of each group of near duplicates."""
    return ngram_join.keep_one(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with a mark for each secret in their texts."""
    return secrets.redact(docs, secrets.train_on(docs))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Where each piece of each document lies among the packed sequences."""
    return packing.pack(docs)


STAGES = [("quality", classify), ("ngram_jaccard", deduplicate), ("decontamination", decontaminate), ("secrets", mask_secrets), ("packing", pack)]
#: SQL can't express the fitted models and the tokenizer; tests compare each stage with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
    return docs
