"""Scale-up of a vector table by shifting each component to the next value of its dimension."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def scale_up(df: DataFrame, id_col: str, cols: list[str], factor: int, successor: str = "value") -> DataFrame:
    """``factor`` copies of the rows; copy j holds, in every column, the j-th next value of that column.

    ``successor='value'``: the next larger value; ``'frequency'``: the next in order of (frequency, value).  The last
    one stays.  Ids of copy j are shifted by j times (largest id + 1).  Only distinct values are sorted, one range per
    column; rows find theirs by joins on (column, value).
    """
    if factor < 1 or successor not in ("value", "frequency"):
        raise ValueError("factor is 1 or more, successor value or frequency")
    rows = df.select(F.col(id_col).cast("long").alias("id"), *[F.col(c).cast("double").alias(c) for c in cols])
    long = rows.select("id", F.explode(F.array(*[F.struct(F.lit(c).alias("dim"), F.col(c).alias("value")) for c in cols])).alias("x")).select("id", "x.*")
    counts = long.where("value is not null").groupBy("dim", "value").agg(F.count(F.lit(1)).alias("n"))
    order = ["value"] if successor == "value" else ["n", "value"]
    by_dim = Window.partitionBy("dim").orderBy(*order)
    ranked = counts.withColumn("place", F.row_number().over(by_dim)).withColumn("last", F.max("place").over(Window.partitionBy("dim")))
    shift = rows.agg((F.coalesce(F.max("id"), F.lit(-1)) + 1).alias("shift"))
    copies = ranked.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(factor - 1)))).select("dim", F.col("value").alias("old"), "copy", F.least(F.col("place") + F.col("copy"), "last").alias("target"))
    mapped = copies.join(ranked.select("dim", F.col("place").alias("target"), F.col("value").alias("new")), ["dim", "target"]).select("dim", "old", "copy", "new")
    shifted = long.join(mapped.withColumnRenamed("old", "value"), ["dim", "value"]).select("id", "dim", "copy", "new")
    wide = shifted.groupBy("id", "copy").agg(*[F.max(F.when(F.col("dim") == c, F.col("new"))).alias(c) for c in cols])
    return wide.crossJoin(F.broadcast(shift)).select((F.col("id") + F.col("copy") * F.col("shift")).alias("id"), "copy", *cols)
