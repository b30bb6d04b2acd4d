"""Approximate nearest neighbours by cross-polytope hashing with multiprobe tables and exact reranking.

A table turns unit vectors by a pseudo-random rotation - three rounds of random signs and a fast Hadamard transform -
and files each under the signed axis it lies nearest to.  A query looks into the ``PROBES`` signed axes where its own
rotated components are largest, in each of ``TABLES`` tables.  Who shares a bucket with a query is compared with it by
the exact inner product of the original vectors in double precision; the best of all buckets are the answer.

Buckets can be hot, so both sides of a bucket are cut into blocks of at most about ``BLOCK`` rows, by counts per
(table, axis), of which there are 2 x dimensions x TABLES at any size; every row block of a bucket meets every query
block of it in some task.  A task returns at most k candidates per query.

Edge cases: ties go to the smaller vec_id; a query's own id is no candidate; fewer candidates than k give those found;
null, empty, zero or non-finite vectors and null ids take no part; of rows under one id the least vector counts; vectors
shorter than the longest are padded with zeros, as are dimensions up to a power of two.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bitnear.llm.common import slices, stage
from bitnear.llm.vectors import valid_vectors

TABLES = 6
#: Share of a table's signed axes that a query looks into.
PROBES = 0.22
BLOCK = 1024
SEED = 20
_SLACK = 1e-9


def rotate(x: np.ndarray, table: int, seed: int = SEED) -> np.ndarray:
    """Rows of x (a power of two wide) turned by the table's pseudo-random rotation."""
    width = x.shape[1]
    signs = np.random.default_rng([seed, table]).choice([-1.0, 1.0], (3, width))
    for sign in signs:
        x = x * sign
        step = 1
        while step < width:
            pairs = x.reshape(len(x), -1, 2, step)
            x = np.stack([pairs[:, :, 0] + pairs[:, :, 1], pairs[:, :, 0] - pairs[:, :, 1]], axis=2).reshape(len(x), width)
            step *= 2
    return x


def _matrix(rows: list, width: int) -> np.ndarray:
    out = np.zeros((len(rows), width))
    for k, row in enumerate(rows):
        out[k, : len(row)] = row
    return out


def _axes(width: int, tables: int, probes: int):
    """Rows (vec_id, vec) under the signed axes of every table: the nearest one, or the ``probes`` nearest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            x = _matrix(batch.column(1).to_pylist(), width)
            x /= np.linalg.norm(x, axis=1, keepdims=True)
            for table in range(tables):
                turned = rotate(x, table)
                both = np.concatenate([turned, -turned], axis=1)
                axes = both.argmax(axis=1)[:, None] if probes == 1 else np.argpartition(-both, probes - 1, axis=1)[:, :probes]
                at = np.repeat(np.arange(batch.num_rows), axes.shape[1])
                taken = batch.take(pa.array(at))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), table, np.int32)), pa.array(axes.ravel().astype(np.int32)), *taken.columns], ["table", "axis", "vec_id", "vec"])

    return run


def exact_scores(q: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """Inner products of one vector with rows, the same for equal rows wherever they stand."""
    return (rows * q[None, :]).sum(axis=1)


def _nearest(k: int, width: int):
    def run(key, left, right):
        import pandas as pd

        ids, q_ids = left["vec_id"].to_numpy(), right["vec_id"].to_numpy()
        out: list[list] = [[], [], []]
        if len(ids) and len(q_ids):
            rows, asked = _matrix(left["vec"].tolist(), width), _matrix(right["vec"].tolist(), width)
            rough = asked @ rows.T
            rough[q_ids[:, None] == ids[None, :]] = -np.inf
            cut = np.partition(rough, -k, axis=1)[:, -k] if len(ids) > k else np.full(len(q_ids), -np.inf)
            for i in range(len(q_ids)):
                near = np.flatnonzero((rough[i] >= cut[i] - _SLACK) & (rough[i] > -np.inf))
                scores = exact_scores(asked[i], rows[near])
                order = np.lexsort((ids[near], -scores))[:k]
                out[0].append(q_ids[i])
                out[1].append(ids[near][order])
                out[2].append(scores[order])
        return pd.DataFrame({"query_id": out[0], "ids": out[1], "scores": out[2]})

    return run


def nearest(vectors: DataFrame, queries: DataFrame, k: int, tables: int = TABLES, probes: float = PROBES) -> DataFrame:
    """``query_id, rank, vec_id, score`` over ``(vec_id long, vec array<double>)`` rows, ids unique on either side."""
    sizes = vectors.agg(F.max(F.size("vec")).alias("longest"), F.count(F.lit(1)).alias("n")).first()
    width = 1 << (int(sizes["longest"] or 1) - 1).bit_length()
    found, _ = stage(_probed(vectors, queries, k, width, tables, max(1, min(2 * width, round(probes * 2 * width)))), "neighbours")
    is_row = vectors.select(F.col("vec_id").alias("query_id"), F.lit(1).alias("own"))
    asked = queries.select(F.col("vec_id").alias("query_id"), "vec").join(found.groupBy("query_id").agg(F.count(F.lit(1)).alias("hits")), "query_id", "left")
    short = asked.where(F.coalesce("hits", F.lit(0)) < k).join(is_row, "query_id", "left")
    short, _ = stage(short.where(F.coalesce("hits", F.lit(0)) < sizes["n"] - F.coalesce("own", F.lit(0))).select(F.col("query_id").alias("vec_id"), "vec"), "short-queries")
    if short.isEmpty():
        return found
    exact = _probed(vectors, short, k, width, 1, 2 * width)
    return found.join(short.select(F.col("vec_id").alias("query_id")), "query_id", "left_anti").select("query_id", "rank", "vec_id", "score").unionByName(exact)


def _probed(vectors: DataFrame, queries: DataFrame, k: int, width: int, tables: int, probes: int) -> DataFrame:
    schema = "table int, axis int, vec_id long, vec array<double>"
    index, _ = stage(vectors.select("vec_id", "vec").mapInArrow(_axes(width, tables, 1), schema), "buckets")
    asked, _ = stage(queries.select("vec_id", "vec").mapInArrow(_axes(width, tables, probes), schema), "probes")
    counts = index.groupBy("table", "axis").agg(F.count(F.lit(1)).alias("n")).join(asked.groupBy("table", "axis").agg(F.count(F.lit(1)).alias("m")), ["table", "axis"])
    blocks = F.broadcast(counts.select("table", "axis", F.ceil(F.col("n") / BLOCK).cast("int").alias("row_blocks"), F.ceil(F.col("m") / BLOCK).cast("int").alias("query_blocks")))  # 2 x width x tables rows
    salt = F.xxhash64("vec_id", "table")

    def every(n: str):
        return F.explode(F.sequence(F.lit(0), F.col(n) - 1))

    rows = index.join(blocks, ["table", "axis"]).withColumn("i", F.pmod(salt, F.col("row_blocks")).cast("int")).withColumn("j", every("query_blocks"))
    wanted = asked.join(blocks, ["table", "axis"]).withColumn("j", F.pmod(salt, F.col("query_blocks")).cast("int")).withColumn("i", every("row_blocks"))
    cell = ["table", "axis", "i", "j"]
    found = rows.select(*cell, "vec_id", "vec").groupBy(*cell).cogroup(wanted.select(*cell, "vec_id", "vec").groupBy(*cell)).applyInPandas(_nearest(k, width), "query_id long, ids array<long>, scores array<double>")
    pairs = found.select("query_id", F.explode(F.arrays_zip("ids", "scores")).alias("x")).groupBy("query_id", F.col("x.ids").alias("vec_id")).agg(F.max("x.scores").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def search_vectors(embeddings: DataFrame) -> DataFrame:
    valid = valid_vectors(embeddings, "vec_id", "embedding", nonzero=True)
    return valid.groupBy("vec_id").agg(F.min("vec").alias("vec"))


def twenty_nearest(embeddings: DataFrame) -> DataFrame:
    """The twenty nearest of every row whose vec_id is divisible by 20."""
    vectors = search_vectors(embeddings)
    return nearest(vectors, vectors.where(F.col("vec_id") % 20 == 0), 20)
