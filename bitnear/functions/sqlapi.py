"""The algebra under SQL names: temporary functions whose bodies Catalyst inlines, and two table functions."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

_SHIFTS = (1, 2, 4, 8, 16, 32)


def _rank_sql(x: str) -> str:
    for s in _SHIFTS:
        x = f"({x} ^ shiftrightunsigned({x}, {s}))"
    return x


@udtf(returnType="code bigint, dist int")
class HammingBall:
    """All codes within h bits of a code; for small balls."""

    def eval(self, code: int, h: int, bits: int) -> Iterator[tuple[int, int]]:
        if code is None or h is None or bits is None:
            return
        for k in range(min(h, bits) + 1):
            for flips in combinations(range(bits), k):
                x = (code ^ sum(1 << b for b in flips)) & ((1 << 64) - 1)
                yield (x - (1 << 64) if x >> 63 else x), k


def register(spark: SparkSession) -> None:
    """``hamming``, ``pattern_distance``, ``pattern_matches``, ``gray_rank``, ``gray_code`` and ``hamming_ball``."""
    bodies = {
        "hamming(a BIGINT, b BIGINT) RETURNS INT": "CAST(bit_count(a ^ b) AS INT)",
        "pattern_distance(code BIGINT, mask BIGINT, value BIGINT) RETURNS INT": "CAST(bit_count((code ^ value) & mask) AS INT)",
        "pattern_matches(code BIGINT, mask BIGINT, value BIGINT) RETURNS BOOLEAN": "((code ^ value) & mask) = 0",
        "gray_code(r BIGINT) RETURNS BIGINT": "r ^ shiftrightunsigned(r, 1)",
        "gray_rank(x BIGINT) RETURNS BIGINT": _rank_sql("x"),
    }
    for head, body in bodies.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("hamming_ball", HammingBall)
