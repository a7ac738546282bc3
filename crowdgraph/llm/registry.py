"""Queries of the corpus operators, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from crowdgraph.llm import bpe, chat, decontaminate, fertility, fm_dedup, kneser_ney, secrets, simhash, suffix_dedup, toxicity
from crowdgraph.llm.common import table


def op1_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.report(table(spark, sf_dir, "documents"))


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_tokeniser_fertility(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fertility.quality(table(spark, sf_dir, "documents"), labels=table(spark, sf_dir, "labels"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.repeated_bytes(table(spark, sf_dir, "documents"))


def op5_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op6_bpe_segment_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.digests(table(spark, sf_dir, "documents"))


def op7_pu_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.read_back(chat.format_chats(chat.with_probe(spark, table(spark, sf_dir, "conversations"))))


def op9_kneser_ney_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kneser_ney.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_fm_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fm_dedup.repeated_words(table(spark, sf_dir, "documents"))


QUERIES = {
    "op1_secret_scan": op1_secret_scan,
    "op2_simhash_near_dedup": op2_simhash_near_dedup,
    "op3_tokeniser_fertility": op3_tokeniser_fertility,
    "op4_suffix_dedup": op4_suffix_dedup,
    "op5_benchmark_decontamination": op5_benchmark_decontamination,
    "op6_bpe_segment_tree": op6_bpe_segment_tree,
    "op7_pu_toxicity": op7_pu_toxicity,
    "op8_chat_formatting": op8_chat_formatting,
    "op9_kneser_ney_quality": op9_kneser_ney_quality,
    "op10_fm_substring_dedup": op10_fm_substring_dedup,
}
ORACLES: dict[str, str] = {
    "op8_chat_formatting": chat.ORACLE,
}
