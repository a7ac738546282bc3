"""Corpus pipeline: toxicity, near duplicates, benchmark passages, secrets, tokens.

Each stage reads what the one before it wrote. Toxic and contaminated documents go, one document of each
near-duplicate component stays, secrets are blanked out in the text, and the last stage adds token counts.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from crowdgraph.llm import bpe, decontaminate, secrets, simhash, toxicity
from crowdgraph.llm.common import table
from crowdgraph.plans.materialize import Scratch


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores under one half; it is fitted on the labelled documents of its input."""
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each component of texts whose five-word shingles are 0.8 alike or more."""
    return simhash.keep_one_similar(docs)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of a benchmark item."""
    return decontaminate.remove_contaminated(docs, table(spark, sf_dir, "benchmark"))


def blank_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, found secrets replaced by a mark."""
    return secrets.redact(docs)


def count_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents with their number of tokens and the digests of ids and decoded text."""
    return bpe.with_counts(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash_near_dedup", drop_near_copies),
    ("benchmark_decontamination", drop_contaminated),
    ("secret_scan", blank_secrets),
    ("bpe_encoding", count_tokens),
]

#: Hashes of shingles, learned weights and merges are beyond SQL; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        done = stage(spark, docs, sf_dir)
        docs = done if k == len(STAGES) - 1 else scratch.save(done)
    return docs
