"""The corpus pipeline: quality rules, near-duplicates, repeated passages, secrets, packing.

Each stage takes (spark, docs, sf_dir); its result is written as Parquet and read
again as the documents of the next one. All but the last keep the columns of
``documents``, whatever else these are called.

Defined results: rows without an id are documents of their own, which no stage on
groups touches; rows that repeat an id are judged one by one, but near-dedup keeps
one of those that stand for a group. Null, empty and blank texts fail the quality
rules; a stage that meets them alone leaves them as they are, and packing gives
them their end id. Texts of any length pass whole. An empty table passes every stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from spacejoin.llm import near_dedup, packing, quality, secrets, substring_dedup
from spacejoin.llm.scratch import Scratch


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or a coverage limit go; the others stay as they are."""
    return quality.keep_good(docs)


def minhash_near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays, the one with the smallest id."""
    return near_dedup.keep_one_per_group(docs)


def substring_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Windows of 50 words that a document with a smaller id has go out of the text; a text that loses every word goes."""
    return substring_dedup.remove_repeats(docs)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in the text become a mark; no document goes."""
    return secrets.redact(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of 2048 tokens."""
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("minhash_near_dedup", minhash_near_dedup),
    ("substring_dedup", substring_dedup_stage),
    ("secret_scan", secret_scan),
    ("packing", pack_sequences),
]

# Signatures, automata and token merges have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    tables = Scratch(spark, "pipeline")
    for name, stage in STAGES:
        docs = tables.save(stage(spark, docs, sf_dir), name)
    return docs
