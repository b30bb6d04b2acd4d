"""Algebra of fixed-length binary codes and bit patterns as column expressions.

A code of up to 64 bits is a bigint; bit 0 is the first of the written code and stands at position bits-1 of the
integer.  A pattern is a mask of effective positions and a value with no bit outside the mask.  Everything here is a
built-in expression, so it stays in generated code and null codes give null.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

MIN_LONG = -(1 << 63)


def col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def signed(x: int) -> int:
    """The bigint with the same 64 bits."""
    x &= (1 << 64) - 1
    return x - (1 << 64) if x >> 63 else x


def full_mask(bits: int) -> int:
    if not 1 <= bits <= 64:
        raise ValueError("a code in one word has 1 to 64 bits")
    return signed((1 << bits) - 1)


def lit(x: int) -> Column:
    return F.lit(signed(x)).cast("long")


# --- parse and format


def code_from_bits(text: Column | str) -> Column:
    """'0101' to a bigint; null if the text isn't all zeros and ones or has more than 64."""
    ok = col(text).rlike("^[01]{1,64}$")
    high, low = F.substring(F.lpad(col(text), 64, "0"), 1, 32), F.substring(F.lpad(col(text), 64, "0"), 33, 32)
    word = F.shiftleft(F.conv(high, 2, 10).cast("long"), 32).bitwiseOR(F.conv(low, 2, 10).cast("long"))
    return F.when(ok, word)


def code_to_bits(code: Column | str, bits: int) -> Column:
    return F.substring(F.lpad(F.bin(col(code)), 64, "0"), 65 - bits, bits)


# --- distances


def hamming(a: Column | str, b: Column | str) -> Column:
    return F.bit_count(col(a).bitwiseXOR(col(b))).cast("int")


def pattern_distance(code: Column | str, mask: Column | str, value: Column | str) -> Column:
    """Differing bits in the effective positions only; never more than the distance of whole codes."""
    return F.bit_count(col(code).bitwiseXOR(col(value)).bitwiseAND(col(mask))).cast("int")


def matches(code: Column | str, mask: Column | str, value: Column | str) -> Column:
    return col(code).bitwiseXOR(col(value)).bitwiseAND(col(mask)) == 0


def hamming_words(a: Column | str, b: Column | str) -> Column:
    """Distance of codes of several 64-bit words (array<bigint>)."""
    return F.aggregate(F.zip_with(col(a), col(b), lambda x, y: F.bit_count(x.bitwiseXOR(y)).cast("int")), F.lit(0), lambda s, x: s + x)


# --- patterns


def contiguous_mask(first: int, length: int, bits: int) -> int:
    """Mask of ``length`` positions from the ``first`` (0 is the leftmost)."""
    return signed(((1 << length) - 1) << (bits - first - length))


def is_contiguous(mask: Column | str) -> Column:
    """Whether the effective positions are one run."""
    m = col(mask)
    lowest = m.bitwiseAND(-m)
    return (m != 0) & (m.bitwiseAND(m + lowest) == 0)


def segment_mask(number: int, width: int, bits: int) -> int:
    first = number * width
    return contiguous_mask(first, min(width, bits - first), bits)


def common_pattern(mask: Column | str = "mask", value: Column | str = "value") -> tuple[Column, Column]:
    """Aggregates (mask, value) of the largest pattern shared by a group of patterns: bit_and and bit_or, in parts.

    Only positions effective in every pattern count, so differing bits elsewhere do no harm.
    """
    every = F.bit_and(col(mask))
    same = F.bitwise_not(F.bit_or(col(value)).bitwiseXOR(F.bit_and(col(value))))
    shared = every.bitwiseAND(same)
    return shared, F.bit_and(col(value)).bitwiseAND(shared)


def residual(mask: Column | str, value: Column | str, parent_mask: Column | str) -> tuple[Column, Column]:
    """What of a pattern is left when its parent's positions are taken out."""
    rest = col(mask).bitwiseAND(F.bitwise_not(col(parent_mask)))
    return rest, col(value).bitwiseAND(rest)


# --- Gray order


def gray_forward(code: Column | str) -> Column:
    """x ^ (x >> 1)."""
    return col(code).bitwiseXOR(F.shiftrightunsigned(col(code), 1))


def gray_rank(code: Column | str) -> Column:
    """Place of a code in the Gray order: prefix parity of its bits, in six shifts."""
    x = col(code)
    for shift in (1, 2, 4, 8, 16, 32):
        x = x.bitwiseXOR(F.shiftrightunsigned(x, shift))
    return x


def gray_code(rank: Column | str) -> Column:
    """The code at a place of the Gray order."""
    return gray_forward(rank)


def unsigned_key(x: Column | str) -> Column:
    """A bigint that sorts as x does without sign."""
    return col(x).bitwiseXOR(F.lit(MIN_LONG))


ORDERS = ("gray_rank", "gray_forward", "plain")


def order_key(code: Column | str, order: str = "gray_rank") -> Column:
    """Sort key of a code: Gray rank, the printed forward order, or plain binary order; unsigned."""
    if order not in ORDERS:
        raise ValueError(f"order is one of {ORDERS}")
    x = {"gray_rank": gray_rank, "gray_forward": gray_forward, "plain": col}[order](code)
    return unsigned_key(x)


def order_quality(codes: DataFrame, order: str, parts: int = 1) -> DataFrame:
    """``order, pairs, mean_distance`` of neighbours in an order; ``parts`` ranges are measured apart.

    The ranges are hash-free: a part is a run of the order found by its leading key bits, so no task sorts everything.
    """
    shift = max(0, 64 - max(0, math.ceil(math.log2(parts)))) if parts > 1 else 64
    key = order_key("code", order)
    part = F.lit(0).cast("long") if shift == 64 else F.shiftrightunsigned(unsigned_key(key), shift)
    distinct = codes.where("code is not null").select("code").distinct().withColumn("key", key).withColumn("part", part)
    before = F.lag("code").over(Window.partitionBy("part").orderBy("key"))
    steps = distinct.withColumn("step", hamming("code", before)).where("step is not null")
    return steps.agg(F.lit(order).alias("order"), F.count(F.lit(1)).alias("pairs"), F.round(F.avg("step"), 6).alias("mean_distance"))
