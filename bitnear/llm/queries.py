"""The registered queries of this subpackage, each applying one operator to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from bitnear.llm import line_dedup, mixing, near_dedup, topk
from bitnear.llm.ann import twenty_nearest
from bitnear.llm.common import table
from bitnear.llm.langid import language_digest
from bitnear.llm.lm_scoring import score_digest
from bitnear.llm.packing import packed_digest
from bitnear.llm.token_counts import count_tokens
from bitnear.llm.token_store import stored_documents


def op10_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored_documents(table(spark, sf_dir, "documents"))


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mixture(table(spark, sf_dir, "documents"))


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed_digest(table(spark, sf_dir, "documents"))


def op6_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"))


def op1_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_five(table(spark, sf_dir, "embeddings"))


def op2_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return twenty_nearest(table(spark, sf_dir, "embeddings"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.line_digest(table(spark, sf_dir, "documents"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_digest(table(spark, sf_dir, "documents"))


def op9_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_digest(table(spark, sf_dir, "documents"))


_ALL = [
    op1_exact_top_k,
    op2_nearest_neighbours,
    op3_line_dedup,
    op4_mixing,
    op5_packing,
    op6_near_dedup,
    op7_token_counts,
    op8_language_id,
    op9_lm_scoring,
    op10_token_store,
]
QUERIES = {query.__name__: query for query in _ALL}
ORACLES: dict[str, str] = {"op1_exact_top_k": topk.ORACLE, "op3_line_dedup": line_dedup.ORACLE, "op4_mixing": mixing.ORACLE, "op6_near_dedup": near_dedup.ORACLE}
