"""Hamming joins: broadcast pattern index with or without leaves, sharded, and relational forms."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.operators import baselines
from bitnear.operators.index import CodeIndex, build_index, build_segment, build_trie
from bitnear.operators.packed import select_packed, walks_of
from bitnear.operators.search import check_threshold, select_codes

#: Bytes of an index part which may be broadcast.
BROADCAST_BYTES = 256 << 20
#: Rows of R from which leaves are assumed to dominate the index.
LEAFLESS_ROWS = 1_000_000


def index_cost(nodes: int, edges: int, codes: int, rows: int) -> tuple[int, int]:
    """Bytes of the index without and with its leaves, as they are sent: a node in 28, an edge in four longs."""
    inner = 28 * nodes + 32 * edges
    return inner, inner + 8 * codes + 8 * rows


def choose_mode(nodes: int, edges: int, codes: int, rows: int, cap: int = BROADCAST_BYTES) -> str:
    """'leafy', 'leafless' or 'sharded' by the bytes that a broadcast would take."""
    inner, whole = index_cost(nodes, edges, codes, rows)
    if rows < LEAFLESS_ROWS and whole <= cap:
        return "leafy"
    return "leafless" if inner <= cap else "sharded"


def _queries(s: DataFrame) -> DataFrame:
    """Distinct codes of the probing side, as queries named by themselves."""
    return s.where("code is not null").select("code").distinct().select(F.col("code").alias("query_id"), "code")


def pattern_join(r: DataFrame, s: DataFrame, bits: int, h: int, mode: str = "auto", attach: str = "auto", window: int | None = None, max_depth: int | None = None, cap: int = BROADCAST_BYTES, index: CodeIndex | None = None) -> DataFrame:
    """``r_id, s_id, dist`` of all pairs within ``h`` bits: index on R, distinct codes of S search it.

    * ``leafy``: nodes, edges and leaves are broadcast; S never moves.
    * ``leafless``: leaves stay; candidate codes find R's ids by an equality join, broadcast or shuffled (``attach``).
    * ``sharded``: for an index beyond the broadcast bound; survivors of the roots shuffle to the edges.
    * ``auto``: a fresh index is searched by its walks in shares (:mod:`bitnear.operators.packed`), which sends nothing; a given
      one, or one in which codes have several walks, by its size.

    The index is counted before anything is sent; a mode that would send more than ``cap`` bytes is refused.
    """
    check_threshold(h)
    if mode not in ("auto", "leafy", "leafless", "sharded"):
        raise ValueError("mode is auto, leafy, leafless or sharded")
    if mode == "auto" and index is None:
        index = build_index(r, bits, window, max_depth)
        if walks := walks_of(index):
            return _attached(select_packed(walks, _queries(s), h), r.where("code is not null").select(F.col("id").alias("r_id"), F.col("code").alias("r_code")), s)
    index = index if index is not None and index.sizes else (index or build_index(r, bits, window, max_depth)).ready()
    n_rows = r.count()
    size = (index.nodes.count(), index.sizes["edges"], index.sizes["codes"], n_rows)
    mode = choose_mode(*size, cap) if mode == "auto" else mode
    inner, whole = index_cost(*size)
    if (mode == "leafy" and whole > cap) or (mode == "leafless" and inner > cap):
        raise ValueError(f"the index takes {whole if mode == 'leafy' else inner} bytes, more than {cap} that may be sent; use sharded")
    queries = _queries(s)
    rows = r.where("code is not null").select(F.col("id").alias("r_id"), F.col("code").alias("r_code"))
    sent = replace(index, edges=F.broadcast(index.edges), roots=F.broadcast(index.roots)) if mode != "sharded" else replace(index, sizes=None)
    found = select_codes(sent, queries, h, verify=False, send=None)
    if mode == "leafy" or (mode == "leafless" and attach == "broadcast" and 16 * n_rows <= cap):
        rows = F.broadcast(rows)
    elif attach == "shuffle":
        rows = rows.hint("merge")  # spills, whatever R's size
    return _attached(found, rows, s)


def _attached(found: DataFrame, rows: DataFrame, s: DataFrame) -> DataFrame:
    """``r_id, s_id, dist``: found codes with the ids of both sides."""
    pairs = found.join(rows, F.col("code") == F.col("r_code")).select("query_id", "r_id", "dist")
    own = s.select(F.col("id").alias("s_id"), F.col("code").alias("query_id"))
    return pairs.join(own, "query_id").select("r_id", "s_id", "dist")


def index_join(r: DataFrame, s: DataFrame, bits: int, h: int, index: CodeIndex | None = None) -> DataFrame:
    """The centralised join: one index on R, one search per row of S."""
    index = index if index is not None and index.sizes else (index or build_index(r, bits)).ready()
    found = select_codes(index, _queries(s), h, verify=False)
    rows = r.where("code is not null").select(F.col("id").alias("r_id"), F.col("code").alias("code"))
    return found.join(rows, "code").join(s.select(F.col("id").alias("s_id"), F.col("code").alias("query_id")), "query_id").select("r_id", "s_id", "dist")


METHODS = ("scan", "block4", "block10", "one_flip", "ball", "trie", "segment", "pattern", "pattern_tree")


def hamming_select(codes: DataFrame, queries: DataFrame, bits: int, h: int, method: str = "auto", **options: object) -> DataFrame:
    """``query_id, id, dist`` of rows ``(id, code)`` within ``h`` bits of queries ``(query_id, code)``."""
    from bitnear.operators.search import select_batch
    from bitnear.plans.planner import explain_choice

    check_threshold(h)
    if h == 0 and method == "auto":
        return baselines.exact_select(codes, queries)
    if method == "auto":
        method = str(explain_choice(codes.count(), queries.count(), bits, h)["method"])
    if method == "scan":
        return baselines.scan_select(codes, queries, h)
    if method in ("block4", "block10"):
        return baselines.block_select(codes, queries, bits, h, h + (1 if method == "block4" else 2))
    if method == "one_flip":
        return baselines.one_flip_select(codes, queries, bits, h)
    if method == "ball":
        return baselines.ball_select(codes, queries, bits, h)
    if method == "trie":
        return select_batch(build_trie(codes, bits, **options).ready(), queries, h)
    if method == "segment":
        return select_batch(build_segment(codes, bits, **({"width": 8} | options)).ready(), queries, h)
    if method in ("pattern", "pattern_tree"):
        return select_batch(build_index(codes, bits, layout="tree" if method == "pattern_tree" else "dag", **options).ready(), queries, h)
    raise ValueError(f"unknown method {method}")


def hamming_join(r: DataFrame, s: DataFrame, bits: int, h: int, method: str = "auto", pairs: str = "ordered", limits: dict[str, int] | None = None, **options: object) -> DataFrame:
    """``r_id, s_id, dist`` of all pairs within ``h`` bits; the smaller side is indexed and columns are swapped back.

    ``pairs='unordered'`` is for a self-join: each pair once, no row with itself.  ``limits`` are those of
    :func:`bitnear.plans.planner.explain_choice`, ``options`` those of :func:`pattern_join`.
    """
    from bitnear.plans.planner import explain_choice

    check_threshold(h)
    turned = False
    if method == "auto":
        n_r, n_s = r.count(), s.count()
        method = str(explain_choice(max(n_r, n_s), min(n_r, n_s), bits, h, **(limits or {}))["method"])
        turned = n_s < n_r if method == "pattern" else n_s > n_r if method == "ball" else False
    left, right = (s, r) if turned else (r, s)
    if method == "scan":
        out = baselines.scan_join(left, right, h)
    elif method in ("block4", "block10"):
        out = baselines.block_join(left, right, bits, h, h + (1 if method == "block4" else 2))
    elif method == "one_flip":
        out = baselines.one_flip_join(left, right, bits, h)
    elif method == "ball":  # the right side offers its balls
        found = baselines.ball_select(left, right.select(F.col("id").alias("query_id"), "code"), bits, h)
        out = found.select(F.col("id").alias("r_id"), F.col("query_id").alias("s_id"), "dist")
    elif method == "pattern":
        out = pattern_join(left, right, bits, h, **options)
    elif method == "index":
        out = index_join(left, right, bits, h)
    else:
        raise ValueError(f"unknown method {method}")
    if turned:
        out = out.select(F.col("s_id").alias("r_id"), F.col("r_id").alias("s_id"), "dist")
    return out.where("r_id < s_id") if pairs == "unordered" else out


def hamming_intersect(r: DataFrame, s: DataFrame, bits: int, h: int, method: str = "auto") -> DataFrame:
    """Rows of R with a partner in S."""
    partners = hamming_join(r, s, bits, h, method).select(F.col("r_id").alias("id")).distinct()
    return r.join(partners, "id", "left_semi")


def hamming_except(r: DataFrame, s: DataFrame, bits: int, h: int, method: str = "auto") -> DataFrame:
    """Rows of R without a partner in S; null codes have none."""
    partners = hamming_join(r, s, bits, h, method).select(F.col("r_id").alias("id")).distinct()
    return r.join(partners, "id", "left_anti")
