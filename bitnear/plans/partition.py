"""Samples, pivots and partitions by Gray order."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import gray_rank, unsigned_key
from bitnear.operators.index import CodeIndex, build_pattern


def sample_rows(df: DataFrame, id_col: str, size: int, seed: str = "s") -> DataFrame:
    """The ``size`` rows with the smallest md5 of seed and id: a uniform sample which is the same in any plan.

    The limit becomes a top-k per partition and a merge; ``size`` is the bound of what follows.
    """
    return df.withColumn("__draw", F.md5(F.concat_ws(":", F.lit(seed), F.col(id_col).cast("string")))).orderBy("__draw", id_col).limit(size).drop("__draw")


def gray_pivots(sample: DataFrame, parts: int) -> list[int]:
    """Keys of equal-depth borders, at most parts - 1: the floor(i * size / parts)-th of the sorted sample."""
    keys = sorted(r[0] for r in sample.where("code is not null").select(unsigned_key(gray_rank("code")).alias("key")).collect())
    return sorted({keys[i * len(keys) // parts] for i in range(1, parts)}) if keys else []


def part_of(key: Column, pivots: list[int]) -> Column:
    """Number of pivots <= key, by binary search written out as nested conditions."""

    def search(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(key < F.lit(pivots[mid]), search(lo, mid)).otherwise(search(mid + 1, hi))

    return search(0, len(pivots))


def assign_partition(codes: DataFrame, pivots: list[int]) -> DataFrame:
    """Rows with ``part_id``; equal codes always share one."""
    return codes.withColumn("__key", unsigned_key(gray_rank("code"))).withColumn("part_id", part_of(F.col("__key"), pivots)).drop("__key")


def partition_skew(assigned: DataFrame) -> DataFrame:
    """``parts, largest, mean, skew`` of a partitioning."""
    sizes = assigned.groupBy("part_id").agg(F.count(F.lit(1)).alias("n"))
    return sizes.agg(F.count(F.lit(1)).alias("parts"), F.max("n").alias("largest"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.max("n") / F.avg("n"), 6).alias("skew"))


@dataclass(frozen=True)
class JoinPlan:
    """What preprocessing learned: pivots in key order, and how many rows it saw of each side's sample."""

    pivots: list[int]
    sample_size: int


def preprocess(r: DataFrame, s: DataFrame, sample_size: int, parts: int) -> JoinPlan:
    """A bounded sample of both sides' codes, and the pivots it gives."""
    both = sample_rows(r.select("id", "code"), "id", sample_size, "r").unionByName(sample_rows(s.select("id", "code"), "id", sample_size, "s"))
    return JoinPlan(gray_pivots(both, parts), sample_size)


def build_partitioned(codes: DataFrame, bits: int, pivots: list[int], **build: object) -> CodeIndex:
    """Local pattern indexes per range of the Gray order, merged: ids are hashes of patterns, so equal nodes are one.

    Ranges are the partition key of every window and group, so a task sorts one range only.
    """
    key = unsigned_key(gray_rank("code"))
    part = part_of(key, pivots) if pivots else F.lit(0)
    return build_pattern(codes, bits, part=part, **build)


def join_vectors(r: DataFrame, s: DataFrame, vec_col: str, bits: int, h: int, sample_size: int = 10_000, parts: int = 16, **options: object) -> DataFrame:
    """``r_id, s_id, dist`` of vectors ``(id, vec_col)`` whose learned codes lie within ``h`` bits: all three phases.

    A code learned on a sample of both sides, pivots from the sample's codes, both sides encoded, local indexes of R's
    ranges merged, and S joined with them.  The smaller side should be R.
    """
    from bitnear.operators.encoders import fit_spectral
    from bitnear.operators.join import pattern_join

    sample = sample_rows(r.select("id", vec_col), "id", sample_size, "r").unionByName(sample_rows(s.select("id", vec_col), "id", sample_size, "s"))
    model = fit_spectral(sample, vec_col, bits)
    pivots = gray_pivots(model.encode(sample, vec_col), parts)
    left, right = model.encode(r, vec_col).select("id", "code"), model.encode(s, vec_col).select("id", "code")
    return pattern_join(left, right, bits, h, index=build_partitioned(left, bits, pivots), **options)
