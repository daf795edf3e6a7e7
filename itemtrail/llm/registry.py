"""The corpus operators' queries: thin, each applies its operator to its whole tables."""

from __future__ import annotations

from itemtrail import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import byte_bpe, exact_dedup, language_id, line_dedup, packing, quality_net, quality_rules, secrets, simhash, suffix_tree
from .common import read_table


def rank_file() -> dict[bytes, int]:
    return byte_bpe.load_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))


def word_file() -> str:
    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.encode_digests(read_table(spark, sf_dir, "documents"), rank_file(), _tokenizer_assets.PATTERN)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(read_table(spark, sf_dir, "documents"), rank_file(), _tokenizer_assets.PATTERN)


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(read_table(spark, sf_dir, "documents"))


def op4_suffix_tree_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_tree.score_documents(read_table(spark, sf_dir, "documents"))


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge_documents(read_table(spark, sf_dir, "documents"))


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_net.score_documents(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_documents(read_table(spark, sf_dir, "documents"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents"), word_file())


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.predict_documents(read_table(spark, sf_dir, "documents"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.report(read_table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_byte_bpe, op2_secret_scan, op3_exact_dedup, op4_suffix_tree_scores, op5_quality_rules, op6_quality_classifier, op7_simhash, op8_packing, op9_language_id, op10_line_dedup)}

ORACLE_SQL = {"op3_exact_dedup": exact_dedup.ORACLE_SQL}
