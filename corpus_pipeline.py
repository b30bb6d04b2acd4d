"""The corpus pipeline: language id, line dedup, near-dedup, mixing, packing.

Every stage takes ``(spark, docs, sf_dir)`` and works on all documents that the one before it kept.  Between stages the
documents are written as Parquet to the shared folder and read again, so a lost executor never reaches back over a
stage.  All but the last return the columns of the documents they are given.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitnear.llm.common import stage, table
from bitnear.llm.langid import UNKNOWN, fit, identify
from bitnear.llm.line_dedup import dedup_lines
from bitnear.llm.mixing import mix
from bitnear.llm.near_dedup import near_duplicates
from bitnear.llm.packing import packed_digest

#: A language must hold this share of the probability, or the document is rejected.
LEAST_SCORE = 0.5


def _same_columns(out: DataFrame, docs: DataFrame) -> DataFrame:
    """The leading columns of ``out``, which are those of ``docs``, by place: names may repeat."""
    n = len(docs.columns)
    return out.toDF(*[f"c{k}" for k in range(len(out.columns))]).select(*[f"c{k}" for k in range(n)]).toDF(*docs.columns)


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a recognised language: null texts, texts without letters, undecided ones."""
    n = len(docs.columns)
    found = identify(docs, fit(docs))
    found = found.toDF(*[f"c{k}" for k in range(n + 2)])
    kept = found.where((F.col(f"c{n}") != UNKNOWN) & (F.col(f"c{n + 1}") >= LEAST_SCORE))
    return kept.select(*[f"c{k}" for k in range(n)]).toDF(*docs.columns)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that an earlier document has."""
    return _same_columns(dedup_lines(docs), docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies; rows without doc_id stay, repeated rows are one."""
    kept = near_duplicates(docs).where("kept and doc_id is not null").select(F.col("doc_id").alias("kept_id")).distinct()
    n = len(docs.columns)
    plain = docs.toDF(*[f"c{k}" for k in range(n)])
    own = F.col(f"c{docs.columns.index('doc_id')}")
    winners = plain.where(own.isNotNull()).join(kept.hint("shuffle_hash"), own.cast("long") == F.col("kept_id"), "left_semi").dropDuplicates([f"c{docs.columns.index('doc_id')}"])
    return winners.unionByName(plain.where(own.isNull())).toDF(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats or drops documents so that sources come near their target shares."""
    return _same_columns(mix(docs), docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places all tokens into training sequences."""
    return packed_digest(docs)


STAGES = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("near_dedup", near_dedup),
    ("mix_sources", mix_sources),
    ("pack", pack),
]

#: Neither language id nor packing can be said in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs, _ = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
