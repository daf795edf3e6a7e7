"""A training corpus from documents: five stages, each written as Parquet and reread by the next."""

from __future__ import annotations

from itemtrail import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from itemtrail.llm import line_dedup, packing, quality_rules, secrets, simhash
from itemtrail.llm.common import read_table, stage
from itemtrail.llm.registry import rank_file, word_file


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality_rules.keep_good(docs)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without lines that an earlier document or line has; what is nearly all copy goes."""
    return line_dedup.dedup_lines(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component."""
    return simhash.keep_one(docs)


def hide_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts with secrets replaced by a mark."""
    return secrets.redact(docs, rank_file(), _tokenizer_assets.PATTERN)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token pieces packed into sequences."""
    return packing.pack(docs, word_file())


STAGES = [("quality_rules", quality), ("line_dedup", lines), ("simhash", near_copies), ("secrets", hide_secrets), ("packing", pack)]

#: Tokenizing and edit distances on words are not SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, f in STAGES:
        docs = stage(f(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
