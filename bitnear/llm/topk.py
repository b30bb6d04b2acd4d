"""Exact top-k inner products by a three-phase uniform threshold over vertical fragments.

The components of all vectors are dealt to ``NODES`` nodes, each holding a range of dimensions; a candidate's score is
the sum of its nodes' partial scores, and no node sees another's.

Phase 1: every node reports, per query, its ``DEPTH`` highest partial scores.  The reported candidates are resolved
exactly; the k-th highest of their scores is a safe cutoff, for the true k-th can't be lower.
Phase 2: the cutoff over the number of nodes is broadcast to the nodes with the queries.  A candidate that reaches the
cutoff reaches that share at one node at least, so each node reports all entries from there up, and only those.
Entries reported by all nodes are known; for the others the missing parts lie below the share, and candidates whose
best possible sum is below the cutoff go.
Phase 3: the partial scores still missing are looked up at their nodes, and the k highest sums are the result.

Work is laid out as a grid: blocks of at most ``BLOCK`` queries meet blocks of at most ``BLOCK`` rows; per node, each
query block goes to ``groups`` groups of row blocks, so a task holds two blocks at a time however many queries there
are.  Phases exchange reports only.

Edge cases: ties go to the smaller vec_id; a query's own id is no candidate; fewer candidates than k give all; vectors
of different lengths meet as if padded with zeros; components that are null or not finite, null or empty vectors and
null ids take no part; of rows under one id the least vector counts; scores are exact sums of whole numbers - long where
the largest component says that no sum can leave its range, else decimals of 38 digits - and a score beyond the range
of long is returned as its end (ranks are those of the true scores); components beyond 2^57 are held at that bound.
Where very many rows tie at the cutoff, phase 2 reports them all: with all vectors equal that is every pair.
"""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bitnear.llm.common import slices, stage
from bitnear.llm.vectors import valid_vectors

NODES = 2
DEPTH = 32
BLOCK = 1024
#: Largest size of a component; sums of a thousand products of two of them have 38 digits at most.
HELD = 1 << 57
_LEAST, _LEAST_WIDE = np.iinfo(np.int64).min, -(1 << 126)
_FRAGMENT = "block long, node int, ids binary, parts binary"


def _fragments(nodes: int, kind: str):
    """Blocks of rows (vec_id, array of integers), one fragment per node, in numbers of ``kind``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        serial = TaskContext.get().partitionId() << 32
        for batch in slices(batches, BLOCK):
            ids = np.array(batch.column(0).to_pylist(), "<i8")
            rows = batch.column(1).to_pylist()
            width = max(map(len, rows))
            full = np.zeros((len(rows), width), "<i8")
            for k, row in enumerate(rows):
                full[k, : len(row)] = row
            parts = [full[:, node::nodes].astype(kind).tobytes() for node in range(nodes)]
            out = [[serial] * nodes, list(range(nodes)), [ids.tobytes()] * nodes, parts]
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, (pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], ["block", "node", "ids", "parts"])
            serial += 1

    return run


def _partials(q_ids: bytes, q_parts: bytes, ids: bytes, parts: bytes, kind: str, wide: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query ids, row ids and their exact integer partial scores; Python's integers where ``wide``."""
    a, b = np.frombuffer(q_ids, "<i8"), np.frombuffer(ids, "<i8")
    x, y = np.frombuffer(q_parts, kind).reshape(len(a), -1), np.frombuffer(parts, kind).reshape(len(b), -1)
    width = min(x.shape[1], y.shape[1])
    x, y = x[:, :width], y[:, :width]
    most = max(map(abs, (int(x.min()), int(x.max())))) * max(map(abs, (int(y.min()), int(y.max())))) * width if width else 1 << 53
    if most < 1 << 53:  # doubles hold every sum exactly; below 2^24 floats do
        real = np.float32 if most < 1 << 24 else np.float64
        part = (x.astype(real) @ y.astype(real).T).astype(np.int64)
        return a, b, part.astype(object) if wide else part
    if wide:
        return a, b, x.astype(object) @ y.astype(object).T if width else np.zeros((len(a), len(b)), np.int64).astype(object)
    return a, b, x.astype(np.int64) @ y.astype(np.int64).T


def _column(values: np.ndarray, wide: bool) -> pa.Array:
    return pa.array([Decimal(v) for v in values.tolist()], pa.decimal128(38, 0)) if wide else pa.array(values.astype(np.int64))


def _local_tops(depth: int, kind: str, wide: bool):
    """Phase 1: per node and query block, the highest partial scores over all row blocks of the task."""

    least = _LEAST_WIDE if wide else _LEAST

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[tuple[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        key = None

        def give() -> pa.RecordBatch:
            q, ids, scores = best.pop(key)
            real = scores != least
            query = np.repeat(q, ids.shape[1])[real.ravel()]
            return pa.RecordBatch.from_arrays([pa.array([key[1]] * len(query), pa.int32()), pa.array(query), pa.array(ids[real]), _column(scores[real], wide)], ["node", "query_id", "vec_id", "partial"])

        for batch in batches:
            for row in batch.to_pylist():
                if (row["q_block"], row["node"]) != key:
                    if best:
                        yield give()
                    key = (row["q_block"], row["node"])
                q, ids, part = _partials(row["q_ids"], row["q_parts"], row["ids"], row["parts"], kind, wide)
                part = np.where(q[:, None] == ids[None, :], least, part)
                ids = np.broadcast_to(ids[None, :], part.shape)
                if part.shape[1] > depth:
                    at = np.argpartition(part, -depth, axis=1)[:, -depth:]
                    ids, part = np.take_along_axis(ids, at, 1), np.take_along_axis(part, at, 1)
                if key in best:
                    ids, part = np.concatenate([best[key][1], ids], axis=1), np.concatenate([best[key][2], part], axis=1)
                    if part.shape[1] > depth:
                        at = np.argpartition(part, -depth, axis=1)[:, -depth:]
                        ids, part = np.take_along_axis(ids, at, 1), np.take_along_axis(part, at, 1)
                best[key] = (q, ids, part)
        if best:
            yield give()

    return run


def _above_share(nodes: int, kind: str, wide: bool):
    """Phase 2: all entries of a node whose partial score reaches the query's share of the cutoff."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                q, ids, part = _partials(row["q_ids"], row["q_parts"], row["ids"], row["parts"], kind, wide)
                cut = dict(zip(row["cut_ids"] or (), row["cuts"] or (), strict=True))
                # no cutoff: fewer than k candidates are known, so all entries are needed
                least = np.array([-(-int(cut[x]) // nodes) if x in cut else (_LEAST_WIDE if wide else _LEAST) for x in q.tolist()], object if wide else np.int64)
                i, j = np.nonzero((part >= least[:, None]) & (q[:, None] != ids[None, :]))
                for lo in range(0, len(i), 100_000):
                    a, b = i[lo : lo + 100_000], j[lo : lo + 100_000]
                    n = len(a)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(n, row["node"], np.int32)), pa.array(np.full(n, row["q_block"])), pa.array(np.full(n, row["block"])), pa.array(q[a]), pa.array(ids[b]), _column(part[a, b], wide)],
                        ["node", "q_block", "block", "query_id", "vec_id", "partial"],
                    )

    return run


def _missing_parts(kind: str, wide: bool):
    """Phase 3: partial scores of listed pairs at one node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                q, ids, part = _partials(row["q_ids"], row["q_parts"], row["ids"], row["parts"], kind, wide)
                q_at, at = {x: k for k, x in enumerate(q.tolist())}, {x: k for k, x in enumerate(ids.tolist())}
                query, vec = [p["query_id"] for p in row["pairs"]], [p["vec_id"] for p in row["pairs"]]
                found = part[[q_at[x] for x in query], [at[x] for x in vec]]
                yield pa.RecordBatch.from_arrays([pa.array(query, pa.int64()), pa.array(vec, pa.int64()), _column(found, wide)], ["query_id", "vec_id", "partial"])

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int, nodes: int = NODES, depth: int = DEPTH) -> DataFrame:
    """``query_id, rank, vec_id, score`` over ``(vec_id long, vec array<long>)`` rows, ids unique on either side."""
    spark = vectors.sparkSession
    sizes = vectors.unionByName(queries.select("vec_id", "vec")).agg(F.max(F.size("vec")).alias("width"), F.max(F.array_max(F.transform("vec", lambda x: F.abs(x)))).alias("largest")).first()
    wide = 2 * nodes * (sizes["width"] or 0) * (sizes["largest"] or 0) ** 2 >= 1 << 63  # below, no sum of 2 x nodes scores leaves long
    number = "decimal(38,0)" if wide else "long"
    kind = "<i2" if (sizes["largest"] or 0) < 1 << 15 else "<i8"
    rows, _ = stage(vectors.select("vec_id", "vec").mapInArrow(_fragments(nodes, kind), _FRAGMENT), "row-fragments")
    asked, _ = stage(queries.select("vec_id", "vec").mapInArrow(_fragments(nodes, kind), _FRAGMENT).toDF("q_block", "node", "q_ids", "q_parts"), "query-fragments")
    blocks = asked.select("q_block").distinct()
    n_blocks = blocks.count()
    to_query = F.broadcast(blocks) if n_blocks <= 4096 else blocks
    # as many cells as partitions: queries are copied, and tops reported, once a group
    groups = max(1, -(-int(spark.conf.get("spark.sql.shuffle.partitions")) // (nodes * max(1, n_blocks))))
    spread = rows.withColumn("group", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int")).crossJoin(to_query)  # blocks, a bounded number of rows each
    # merged, never sent whole: Spark takes the exploded blocks for as small as the file they are read from
    sent = asked.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).hint("merge")
    grid = spread.join(sent, ["q_block", "node", "group"])

    picked = ["q_block", "node", "block", "ids", "parts", "q_ids", "q_parts"]
    tops = grid.select(*picked).sortWithinPartitions("q_block", "node").mapInArrow(_local_tops(depth, kind, wide), f"node int, query_id long, vec_id long, partial {number}")
    by_node = Window.partitionBy("node", "query_id").orderBy(F.desc("partial"), "vec_id")
    first = tops.withColumn("nth", F.row_number().over(by_node)).where(F.col("nth") <= depth).select("query_id", "vec_id").distinct()
    left = queries.select(F.col("vec_id").alias("query_id"), F.col("vec").alias("q_vec"))
    factor = "decimal(18,0)" if wide else "long"
    dot = F.aggregate(F.zip_with("q_vec", "vec", lambda x, y: F.coalesce(x.cast(factor) * y.cast(factor), F.lit(0)).cast(number)), F.lit(0).cast(number), lambda s, x: (s + x).cast(number))
    resolved = first.join(left, "query_id").join(vectors, "vec_id").select("query_id", "vec_id", dot.alias("score"))
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    cutoff = resolved.withColumn("nth", F.row_number().over(best)).where(F.col("nth") == k).select("query_id", F.col("score").alias("cutoff"))
    cutoff, _ = stage(cutoff, "cutoffs")

    def ids_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for q_block, ids in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                found = np.frombuffer(ids, "<i8")
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), q_block)), pa.array(found)], ["q_block", "query_id"])

    placed = asked.where("node = 0").select("q_block", "q_ids").mapInArrow(ids_of, "q_block long, query_id long")
    cuts = placed.join(cutoff, "query_id").groupBy("q_block").agg(F.collect_list("query_id").alias("cut_ids"), F.collect_list("cutoff").alias("cuts"))  # at most BLOCK
    asked_again = asked.join(cuts, "q_block", "left")
    sent = asked_again.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1)))).hint("merge")
    entries = spread.join(sent, ["q_block", "node", "group"]).select(*picked, "cut_ids", "cuts").mapInArrow(_above_share(nodes, kind, wide), f"node int, q_block long, block long, query_id long, vec_id long, partial {number}")
    joined = entries.groupBy("query_id", "vec_id").agg(F.sum("partial").cast(number).alias("known"), F.bit_or(F.expr("shiftleft(1L, node)")).alias("nodes"), F.min("q_block").alias("q_block"), F.min("block").alias("block"))
    joined = joined.join(cutoff, "query_id", "left")
    below = F.col("cutoff") - 1
    share = below - F.pmod(below, F.lit(nodes))  # the most that a node which didn't report can hold, times the nodes
    open_to = F.col("cutoff").isNull() | (nodes * F.col("known") + (nodes - F.bit_count("nodes")) * share >= nodes * F.col("cutoff"))
    kept, _ = stage(joined.where(open_to).drop("cutoff"), "candidates")
    wanted = kept.select("q_block", "block", "query_id", "vec_id", F.explode(F.filter(F.array(*[F.lit(x) for x in range(nodes)]), lambda x: F.getbit("nodes", x) == 0)).alias("node"))
    pairs = wanted.groupBy("q_block", "block", "node").agg(F.collect_list(F.struct("query_id", "vec_id")).alias("pairs"))  # at most BLOCK x BLOCK
    lookups = pairs.join(rows, ["block", "node"]).join(asked, ["q_block", "node"]).select("q_block", "node", "ids", "parts", "q_ids", "q_parts", "pairs")
    found = lookups.mapInArrow(_missing_parts(kind, wide), f"query_id long, vec_id long, partial {number}")
    sums = kept.select("query_id", "vec_id", F.col("known").alias("partial")).unionByName(found).groupBy("query_id", "vec_id").agg(F.sum("partial").cast(number).alias("score"))
    ranked = sums.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    bound = (1 << 63) - 1
    held = F.greatest(F.least("score", F.lit(Decimal(bound)).cast(number)), F.lit(Decimal(-bound - 1)).cast(number)).cast("long") if wide else F.col("score")
    return ranked.select("query_id", "rank", "vec_id", held.alias("score"))


def integer_vectors(embeddings: DataFrame, scale: int = 256) -> DataFrame:
    """``vec_id, vec``: components as floor(scale * x)."""
    bound = float(HELD)
    valid = valid_vectors(embeddings, "vec_id", "embedding").withColumn("vec", F.transform("vec", lambda x: F.floor(F.greatest(F.least(x * scale, F.lit(bound)), F.lit(-bound)))))
    return valid.groupBy("vec_id").agg(F.min("vec").alias("vec"))


def top_five(embeddings: DataFrame) -> DataFrame:
    """The five highest scores of every row whose vec_id is divisible by 50."""
    vectors = integer_vectors(embeddings)
    return top_k(vectors, vectors.where(F.col("vec_id") % 50 == 0), 5)


ORACLE = """
WITH v AS (
    SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS vec
    FROM embeddings
    WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
        AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), scored AS (
    SELECT q.vec_id AS query_id, c.vec_id,
        CAST(list_sum(list_transform(range(1, len(q.vec) + 1), lambda i: q.vec[i] * c.vec[i])) AS BIGINT) AS score
    FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0
), ranked AS (
    SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM scored
)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 5
"""
