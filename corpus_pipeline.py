"""Training-data pipeline: quality rules, near-duplicate removal, redaction of personal data, packing."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from joinsketch.llm.common import checkpoint_dir
from joinsketch.llm.packing import pack_documents
from joinsketch.llm.pii import redact_documents
from joinsketch.llm.quality import filter_quality
from joinsketch.llm.simhash import drop_near_duplicates


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose posterior quality is at least one half; texts that fail the base go."""
    return filter_quality(docs)


def simhash_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of exact and near copies: SimHash candidates by Golay keys, checked by their whole shingle sets; an exact filter finds the rest."""
    return drop_near_duplicates(docs)


def redact_pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data in their texts replaced by its kind."""
    return redact_documents(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their place in sequences of 1024 tokens."""
    return pack_documents(docs)


STAGES = [("quality_rules", quality_rules), ("simhash_dedup", simhash_dedup), ("redact_pii", redact_pii), ("best_fit_packing", best_fit_packing)]

#: Fingerprints, tokens and the packing have no SQL form; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages one after the other over documents; each stage's rows are written to the shared folder and read again."""
    folder = f"{checkpoint_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        path = f"{folder}/{i}-{name}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
