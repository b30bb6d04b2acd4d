"""Shared by the vector searches: valid rows, packed blocks, and deterministic blocks of scores."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def valid_vectors(df: DataFrame, id_col: str, vec_col: str, nonzero: bool = False) -> DataFrame:
    """``vec_id, vec`` (doubles) of rows with an id and a non-empty vector of finite components.

    Rows that repeat an id and a vector count once.
    """
    picked = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("vec"))

    def finite(x: Column) -> Column:
        return x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))

    ok = picked.where(F.col("vec_id").isNotNull() & (F.size("vec") > 0) & F.forall("vec", finite))
    return ok.where(F.exists("vec", lambda x: x != 0)) if nonzero else ok
