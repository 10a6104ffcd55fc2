"""Prepares a training corpus from documents in five stages, each written and read again.

Low quality goes, of near copies one stays, documents that hold a benchmark item go, secrets are
masked, and what is left is mixed to the sources' target weights. Every stage works on all its
predecessor kept; all but the last return the columns of documents. Stages that learn or compare
read labels and benchmark, and the classifier's examples from the original documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.llm import decontamination, mixing, quality, secret_scan, simhash
from graphkeep.llm.common import table, written


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    return quality.keep_good(docs, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the document with the smallest id stays."""
    return simhash.keep_first(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a benchmark item occurs, within its error budget, go."""
    return decontamination.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets become their kind in brackets; n_chars follows the new text."""
    return secret_scan.redact(docs).withColumn("n_chars", F.length("text").cast("bigint"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Draws the mix: a row for each copy taken, with its shard and its order in the shard."""
    return mixing.mix(docs)


STAGES = [
    ("quality_classifier", drop_low_quality),
    ("simhash_near_dedup", drop_near_copies),
    ("benchmark_decontamination", drop_contaminated),
    ("secret_scan", mask_secrets),
    ("source_mixing", mix_sources),
]

#: Most stages hash or learn in ways that SQL has no words for; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
