"""A corpus pipeline over ``documents``: five stages, each on all that its predecessor kept.

Language ID drops what it rejects, MinHash near-dedup keeps one document of each group, decontamination drops
documents that hold benchmark items, the secret scan masks what it finds, packing lays out the rest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicegraph.llm import decontaminate, langid, neardup, packing, secrets
from slicegraph.plans.shared import materialise


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts without a letter and those of which no language labels half."""
    return langid.identify(docs, langid.fit(docs), keep=0.5)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the least id of each group: five-word shingles, similarity 0.8."""
    return neardup.deduplicate(docs)


def clean_of_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold half of a benchmark item; null and token-less texts, and items shorter than a tile, match nothing."""
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Masks every span of the scan; all rows stay, null texts stay null, a null source counts as the empty one."""
    return secrets.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row per packed piece; a null text is its end id alone, rows that repeat are packed each, no rows give none."""
    return packing.pack(docs)


STAGES = [("language_id", language), ("minhash_near_dedup", near_dedup), ("benchmark_decontamination", clean_of_benchmark), ("secret_scan", mask_secrets), ("best_fit_packing", pack)]

#: Token ids and MinHash are beyond SQL; tests/llm hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the whole table, each but the last written and reread."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
