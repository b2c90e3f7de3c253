"""A training-data pipeline over ``documents``: each stage reads what the one before it kept, and its decisions take effect.

The stages return the columns of documents; the last, mixing, returns each document as often as it is drawn, with copy_no.
SQL can't express the fitted models and the field, so there is no ORACLE_SQL; tests/llm compares stages with brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankjoin.llm import decontam, jaccard_join, mixing, pii, quality
from rankjoin.llm.common import cut, discard, table


#: Near duplicates share 0.8 of their five-word shingles; op4's own words and similarity hold for its query.
NEAR = {"words": 5, "num": 80, "den": 100}


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorisation machine accepts."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates."""
    return jaccard_join.keep_first(docs, **NEAR)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by the benchmark."""
    return decontam.clean(docs, table(spark, sf_dir, "benchmark"))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by the name of its kind."""
    return pii.redact(docs)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixed corpus."""
    return mixing.mix(docs)


STAGES = [
    ("quality", quality_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("pii", pii_stage),
    ("mixing", mixing_stage),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        before, docs = docs, stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = cut(docs, f"pipeline-{name}")
            discard(before)
    return docs
