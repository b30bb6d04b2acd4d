"""Choice of a method from sizes, and an estimate of the answer."""

from __future__ import annotations

from bitnear.operators.baselines import ball_size

#: Comparisons up to which a scan is simplest and as fast as anything.
SCAN_COMPARISONS = 1_000_000
BALL_CODES = 4096
FEW_QUERIES = 1000


def expected_pairs(n: int, q: int, bits: int, h: int) -> float:
    """Answer size for uniform codes; real ones cluster, so take it as a lower estimate."""
    return n * q * ball_size(bits, h) / 2.0**bits


def explain_choice(n: int, q: int, bits: int, h: int, scan_comparisons: int = SCAN_COMPARISONS, ball_codes: int = BALL_CODES, few_queries: int = FEW_QUERIES) -> dict[str, object]:
    """The method for n rows and q queries, with the numbers it was chosen by.

    A scan for few comparisons; balls for few queries whose balls are small; the pattern index while the threshold is at
    most an eighth of the code, where patterns still prune; else ten block tables.
    """
    size = ball_size(bits, h)
    if n * q <= scan_comparisons:
        method = "scan"
    elif size <= ball_codes and q <= few_queries:
        method = "ball"
    elif 8 * h <= bits:
        method = "pattern"
    else:
        method = "block10" if h + 2 <= bits else "scan"
    return {"method": method, "comparisons": n * q, "ball": size, "expected_pairs": expected_pairs(n, q, bits, h)}
