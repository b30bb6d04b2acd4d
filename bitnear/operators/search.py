"""Breadth-first search of a layered index for a batch of query codes.

One join per level: what is still within the threshold meets the edges below it, the child's own distance is added,
and walks beyond the threshold go.  A partial distance never exceeds the whole one, so nothing is lost.  The number of
levels is fixed by the index, so the whole search is one plan without a driver round trip.

Joined layers can hold walks that are no row's code; walks whose positions overlap are dropped at once and
complete ones are verified against the code table.

Edge cases: queries with a null code find nothing; queries that repeat an id and a code are one; one id with several codes
finds the union; a threshold over the length finds all; a negative one raises; an empty index or batch gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import full_mask, hamming, lit, pattern_distance
from bitnear.operators.index import CodeIndex


def check_threshold(h: int) -> None:
    if h < 0:
        raise ValueError("the threshold is 0 or more")


def seed(index: CodeIndex, queries: DataFrame, h: int, send: str | None = "auto") -> DataFrame:
    """Queries against the roots.

    ``send``: ``auto`` sends the roots if they are counted and below the bound, else nothing; ``queries`` is for a
    stated batch, ``roots`` for a caller who has checked their size (a stream), None for neither.
    """
    roots = index.roots.select("node_id", "mask", "value")
    if send == "queries":
        queries = F.broadcast(queries)
    elif send == "roots" or (send == "auto" and index.small("roots")):
        roots = F.broadcast(roots)
    near = pattern_distance("q", "mask", "value")
    return queries.select(F.col("query_id"), F.col("code").alias("q")).where("q is not null").join(roots, near <= h, "inner").withColumn("dist", near)


def expand(index: CodeIndex, frontier: DataFrame, h: int) -> DataFrame:
    """The children of the frontier's nodes that stay within the threshold."""
    below = index.edges.select("parent_id", "child_id", F.col("mask").alias("c_mask"), F.col("value").alias("c_value"))
    met = frontier.join(below, frontier["node_id"] == below["parent_id"]).where(F.col("mask").bitwiseAND(F.col("c_mask")) == 0)
    dist = F.col("dist") + pattern_distance("q", "c_mask", "c_value")
    return met.where(dist <= h).select("query_id", "q", F.col("child_id").alias("node_id"), F.col("mask").bitwiseOR(F.col("c_mask")).alias("mask"), F.col("value").bitwiseOR(F.col("c_value")).alias("value"), dist.alias("dist"))


def levels(index: CodeIndex, queries: DataFrame, h: int, send: str | None = "auto") -> list[DataFrame]:
    """The frontier after each step."""
    check_threshold(h)
    out = [seed(index, queries, h, send)]
    for _ in range(index.depth - 1):
        out.append(expand(index, out[-1].where(F.col("mask") != lit(full_mask(index.bits))), h))
    return out


def select_codes(index: CodeIndex, queries: DataFrame, h: int, verify: bool = True, send: str | None = "auto") -> DataFrame:
    """``query_id, code, dist``: qualifying codes, without row ids.

    ``verify=False`` leaves spurious walks in, for a caller who joins with the rows' codes anyway.
    """
    whole = None
    for frontier in levels(index, queries, h, send):
        done = frontier.where(F.col("mask") == lit(full_mask(index.bits))).select("query_id", F.col("value").alias("code"), "dist")
        whole = done if whole is None else whole.unionByName(done)
    whole = whole.distinct()
    return whole.join(index.codes, "code", "left_semi").select("query_id", "code", "dist") if verify else whole


def select_batch(index: CodeIndex, queries: DataFrame, h: int, send: str | None = "auto") -> DataFrame:
    """``query_id, id, dist`` of all rows within ``h`` bits of each query ``(query_id, code)``."""
    if not index.leafy:
        raise ValueError("a leafless index answers with codes only")
    return select_codes(index, queries, h, verify=False, send=send).join(index.leaves, "code").select("query_id", "id", "dist")


def trace(index: CodeIndex, queries: DataFrame, h: int, send: str | None = "auto") -> DataFrame:
    """``step, query_id, node_id, mask, value, dist``: the queue's content per level."""
    out = None
    for step, frontier in enumerate(levels(index, queries, h, send)):
        rows = frontier.select(F.lit(step).alias("step"), "query_id", "node_id", "mask", "value", "dist")
        out = rows if out is None else out.unionByName(rows)
    return out


def search_stats(index: CodeIndex, queries: DataFrame, h: int, send: str | None = "auto") -> DataFrame:
    """``step, visited, distances, kept``: edges visited, distinct (query, node) distances, and walks kept, per level."""
    frontiers = levels(index, queries, h, send)
    n_queries = queries.where("code is not null").select(F.count(F.lit(1)).alias("n"))
    roots = index.roots.select(F.count(F.lit(1)).alias("r"))
    out = n_queries.crossJoin(roots).select(F.lit(0).alias("step"), (F.col("n") * F.col("r")).alias("visited"), (F.col("n") * F.col("r")).alias("distances"))  # one row each
    for step in range(1, index.depth):
        met = frontiers[step - 1].where(F.col("mask") != lit(full_mask(index.bits))).join(index.edges.select("parent_id", "child_id"), F.col("node_id") == F.col("parent_id"))
        out = out.unionByName(met.agg(F.lit(step).alias("step"), F.count(F.lit(1)).alias("visited"), F.count_distinct("query_id", "child_id").alias("distances")))
    kept = None
    for step, frontier in enumerate(frontiers):
        row = frontier.agg(F.lit(step).alias("step"), F.count(F.lit(1)).alias("kept"))
        kept = row if kept is None else kept.unionByName(row)
    return out.join(kept, "step")


def select_with_misses(index: CodeIndex, queries: DataFrame, h: int) -> DataFrame:
    """As :func:`select_batch`, with a row of nulls for queries that find nothing."""
    return queries.select("query_id").distinct().join(select_batch(index, queries, h), "query_id", "left")


def verified_distance(rows: DataFrame, a: str, b: str, h: int) -> DataFrame:
    return rows.withColumn("dist", hamming(a, b)).where(F.col("dist") <= h)
