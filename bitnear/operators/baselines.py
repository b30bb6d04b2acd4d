"""Methods to compare the indexes with: scans, block tables, one-flip lookup, the Hamming ball.

All of them but the scan turn the distance predicate into equalities, which Spark can hash and spill.
"""

from __future__ import annotations

from itertools import combinations
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import hamming, lit, segment_mask
from bitnear.operators.search import check_threshold


def scan_join(r: DataFrame, s: DataFrame, h: int) -> DataFrame:
    """Every pair compared: the truth, for small sides."""
    check_threshold(h)
    left, right = r.select(F.col("id").alias("r_id"), F.col("code").alias("r_code")), s.select(F.col("id").alias("s_id"), F.col("code").alias("s_code"))
    return left.join(right, hamming("r_code", "s_code") <= h).select("r_id", "s_id", hamming("r_code", "s_code").alias("dist"))


def as_select(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("r_id").alias("query_id"), F.col("s_id").alias("id"), "dist")


def as_rows(queries: DataFrame) -> DataFrame:
    return queries.select(F.col("query_id").alias("id"), "code")


def scan_select(codes: DataFrame, queries: DataFrame, h: int) -> DataFrame:
    return as_select(scan_join(as_rows(queries), codes, h))


# --- block tables


def block_masks(bits: int, blocks: int) -> list[int]:
    """Nearly equal contiguous blocks, leftmost first."""
    edges = [k * bits // blocks for k in range(blocks + 1)]
    return [((1 << (b - a)) - 1) << (bits - b) for a, b in zip(edges, edges[1:], strict=False)]


def table_masks(bits: int, blocks: int, h: int) -> list[int]:
    """One mask per table: two codes within ``h`` bits agree on some ``blocks - h`` whole blocks."""
    if h >= blocks or blocks > bits:
        raise ValueError("there must be more blocks than bits that may differ, and no more blocks than bits")
    masks = block_masks(bits, blocks)
    return [sum(chosen) for chosen in combinations(masks, blocks - h)]


def blocks_for_tables(tables: int, h: int) -> int:
    """Least number of blocks that gives at least so many tables."""
    blocks = h + 1
    while comb(blocks, blocks - h) < tables:
        blocks += 1
    return blocks


def _keyed(rows: DataFrame, masks: list[int]) -> DataFrame:
    keys = F.array(*[F.struct(F.lit(k).alias("table_no"), F.col("code").bitwiseAND(lit(m)).alias("key")) for k, m in enumerate(masks)])
    return rows.where("code is not null").select("id", "code", F.explode(keys).alias("t")).select("id", "code", "t.table_no", "t.key")


def _first_table(a: Column, b: Column, masks: list[int]) -> Column:
    """The first table in which two codes meet."""
    return F.coalesce(*[F.when(a.bitwiseXOR(b).bitwiseAND(lit(m)) == 0, F.lit(k)) for k, m in enumerate(masks)])


def _table_join(r: DataFrame, s: DataFrame, masks: list[int], h: int) -> DataFrame:
    """Equality in any table, distance checked; a pair is reported by its first table, so nothing is made distinct.

    Codes are joined without repetition and ids attached after: a hot code costs one row a table.
    """
    left, right = r.where("code is not null").select("code").distinct(), s.where("code is not null").select("code").distinct()

    def keyed(codes: DataFrame, name: str) -> DataFrame:
        keys = F.array(*[F.struct(F.lit(k).alias("table_no"), F.col("code").bitwiseAND(lit(m)).alias("key")) for k, m in enumerate(masks)])
        return codes.select(F.col("code").alias(name), F.explode(keys).alias("t")).select(name, "t.table_no", "t.key")

    met = keyed(left, "r_code").join(keyed(right, "s_code"), ["table_no", "key"])
    pairs = met.where((hamming("r_code", "s_code") <= h) & (F.col("table_no") == _first_table(F.col("r_code"), F.col("s_code"), masks)))
    return attach(pairs.select("r_code", "s_code", hamming("r_code", "s_code").alias("dist")), r, s)


def attach(pairs: DataFrame, r: DataFrame, s: DataFrame) -> DataFrame:
    """Row ids for pairs of codes ``r_code, s_code, dist``."""
    left, right = r.select(F.col("id").alias("r_id"), F.col("code").alias("r_code")), s.select(F.col("id").alias("s_id"), F.col("code").alias("s_code"))
    return pairs.join(left, "r_code").join(right, "s_code").select("r_id", "s_id", "dist")


def block_join(r: DataFrame, s: DataFrame, bits: int, h: int, blocks: int | None = None, tables: int = 10) -> DataFrame:
    check_threshold(h)
    blocks = blocks or blocks_for_tables(tables, h)
    if blocks > bits:
        return scan_join(r, s, h)
    return _table_join(r, s, table_masks(bits, blocks, h), h)


def block_select(codes: DataFrame, queries: DataFrame, bits: int, h: int, blocks: int) -> DataFrame:
    """``blocks`` = h + 1 gives h + 1 tables; h + 2 gives (h + 2)(h + 1)/2, which are more selective."""
    return as_select(block_join(as_rows(queries), codes, bits, h, blocks))


# --- one-flip lookup


def one_flip_join(r: DataFrame, s: DataFrame, bits: int, h: int) -> DataFrame:
    """Two codes within ``h`` bits differ in one bit at most in one of h/2 + 1 segments.

    Each code of ``r`` offers every segment as it is and with each single bit flipped; ``s`` offers its segments.
    """
    check_threshold(h)
    segments = h // 2 + 1
    if segments > bits:
        return scan_join(r, s, h)
    masks = block_masks(bits, segments)
    places = [[b for b in range(bits) if m >> b & 1] for m in masks]
    left, right = r.where("code is not null").select(F.col("code").alias("r_code")).distinct(), s.where("code is not null").select(F.col("code").alias("s_code")).distinct()
    probes = F.array(*[
        F.struct(F.lit(k).alias("segment_no"), F.col("r_code").bitwiseXOR(lit(flip)).bitwiseAND(lit(m)).alias("key"))
        for k, m in enumerate(masks) for flip in [0, *[1 << b for b in places[k]]]
    ])
    own = F.array(*[F.struct(F.lit(k).alias("segment_no"), F.col("s_code").bitwiseAND(lit(m)).alias("key")) for k, m in enumerate(masks)])
    met = left.select("r_code", F.explode(probes).alias("p")).select("r_code", "p.*").join(right.select("s_code", F.explode(own).alias("p")).select("s_code", "p.*"), ["segment_no", "key"])
    first = F.coalesce(*[F.when(F.bit_count(F.col("r_code").bitwiseXOR(F.col("s_code")).bitwiseAND(lit(m))) <= 1, F.lit(k)) for k, m in enumerate(masks)])
    pairs = met.where((hamming("r_code", "s_code") <= h) & (F.col("segment_no") == first))
    return attach(pairs.select("r_code", "s_code", hamming("r_code", "s_code").alias("dist")), r, s)


def one_flip_select(codes: DataFrame, queries: DataFrame, bits: int, h: int) -> DataFrame:
    return as_select(one_flip_join(as_rows(queries), codes, bits, h))


# --- ball


def ball_size(bits: int, h: int) -> int:
    return sum(comb(bits, k) for k in range(min(h, bits) + 1))


def ball(bits: int, h: int) -> list[int]:
    return [sum(1 << b for b in flips) for k in range(min(h, bits) + 1) for flips in combinations(range(bits), k)]


def ball_select(codes: DataFrame, queries: DataFrame, bits: int, h: int, most: int = 4096) -> DataFrame:
    """Every code of the ball around each query, joined by equality; for small balls."""
    check_threshold(h)
    if ball_size(bits, h) > most:
        raise ValueError(f"the ball has {ball_size(bits, h)} codes, more than {most}")
    flips = F.explode(F.array(*[lit(x) for x in ball(bits, h)]))
    around = queries.where("code is not null").select("query_id", F.col("code").alias("q"), flips.alias("flip"))
    around = around.select("query_id", F.col("q").bitwiseXOR(F.col("flip")).alias("code"), F.bit_count("flip").cast("int").alias("dist"))
    return around.join(codes, "code").select("query_id", "id", "dist")


def exact_select(codes: DataFrame, queries: DataFrame) -> DataFrame:
    """h = 0: plain equality, which reaches the scan as a filter and joins by hash."""
    return queries.join(codes, "code").select("query_id", "id", F.lit(0).alias("dist"))


def segment_of(code: Column | str, number: int, width: int, bits: int) -> Column:
    """Segment value, right-aligned."""
    mask = segment_mask(number, width, bits)
    shift = max(0, bits - (number + 1) * width)
    c = F.col(code) if isinstance(code, str) else code
    return F.shiftrightunsigned(c.bitwiseAND(lit(mask)), shift)
