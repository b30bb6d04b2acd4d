"""Searches of an index by its walks, a block of queries and a share of the codes at a time.

A code's walk is the list of masks of its nodes, from the top.  A share's walks make a tree in arrays, and a block of queries
goes down it level by level.  Only prefixes that some code has are followed, so a frontier never exceeds queries x codes,
however wide the threshold is; answers are those of :func:`bitnear.operators.search.select_codes`.

Walks come from an index (:func:`walks_of`; codes with a common top node lie in one share) or are built in arrays, a range of the
Gray order at a time, without the index's nodes and edges (:func:`pattern_walks`, :func:`segment_walks`).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import full_mask, gray_rank, lit, segment_mask, unsigned_key
from bitnear.operators import index as indexes
from bitnear.operators.index import CodeIndex, depth_for
from bitnear.sources.staging import staged

#: Codes that a share of the index holds about, and (query, code) pairs that one step looks at: what a core's cache holds.
SHARE_CODES, STEP_PAIRS = 50_000, 1 << 19
#: A level is computed for all its nodes while more than one in so many of the level above is within the threshold.
FEW = 8


@dataclass(frozen=True)
class Walks:
    """``part, code, masks`` of all codes, dealt to shares; also ``n``, the rows of a code, where ``counts`` (code, n) has them."""

    rows: DataFrame
    shares: int
    bits: int
    counts: DataFrame | None = None
    #: Whether no query id comes with two codes, so that no answer is found twice.
    once: bool = False


def walks_of(index: CodeIndex) -> Walks | None:
    """The walks of an index in which every code has one; None where codes have several, as after merging."""
    if index.walks is None:
        return None
    level = F.col("level") if index.kind == "trie" else -F.col("level")
    met = index.walks.distinct().join(index.nodes.select("node_id", "mask"), "node_id").select("code", F.struct(level.alias("at"), "mask").alias("step"))
    found = met.groupBy("code").agg(F.sort_array(F.collect_list("step")).alias("steps")).select("code", F.col("steps.mask").alias("masks"))
    rows = staged(found, "walks")
    sums = rows.agg(F.count(F.lit(1)).alias("n"), F.count_if((F.aggregate("masks", F.lit(0), lambda s, m: s + F.bit_count(m)) != index.bits) | (F.aggregate("masks", lit(0), lambda s, m: s.bitwiseOR(m)) != lit(full_mask(index.bits)))).alias("odd")).first()
    if sums["odd"]:
        return None
    shares = max(1, -(-sums["n"] // SHARE_CODES))
    top = F.col("masks")[0]
    return Walks(rows.select(F.pmod(F.xxhash64(top, F.col("code").bitwiseAND(top)), F.lit(shares)).cast("int").alias("part"), "code", "masks"), shares, index.bits)


def code_counts(rows: DataFrame) -> DataFrame:
    """``code, n``: distinct codes and their rows, written."""
    return staged(rows.where("code is not null").groupBy("code").agg(F.count(F.lit(1)).alias("n")), "code-counts")


def _ranged(counts: DataFrame) -> tuple[DataFrame, int, int]:
    """The codes with their range of the Gray order as ``part``, how many ranges and how many codes there are."""
    from bitnear.plans.partition import gray_pivots, part_of, sample_rows

    n = counts.count()
    parts, part = max(1, -(-n // indexes.CODES_PER_PART)), F.lit(0)
    if parts > 1:
        pivots = gray_pivots(sample_rows(counts, "code", 64 * parts, "pivots"), parts)
        parts, part = len(pivots) + 1, part_of(unsigned_key(gray_rank("code")), pivots)
    return counts.select(part.cast("int").alias("part"), "code", "n"), parts, n


def pattern_walks(rows: DataFrame, bits: int, window: int = 8, max_depth: int | None = None) -> Walks:
    """The walks of :func:`bitnear.operators.index.build_index`, each range built by one task in arrays."""
    counts = code_counts(rows)
    ranged, shares, n = _ranged(counts)
    built = ranged.groupBy("part").applyInArrow(_built(bits, window, max_depth or depth_for(n, window)), "part int, code long, n long, masks array<long>")
    return Walks(staged(built, "walks"), shares, bits, counts)


def segment_walks(rows: DataFrame, bits: int, width: int) -> Walks:
    """The walks of :func:`bitnear.operators.index.build_segment`: the same masks for every code."""
    if not 1 <= width <= bits:
        raise ValueError("a segment has 1 to all bits")
    counts = code_counts(rows)
    ranged, shares, _ = _ranged(counts)
    masks = F.array(*[lit(segment_mask(k, width, bits)) for k in range(-(-bits // width))])
    return Walks(ranged.withColumn("masks", masks), shares, bits, counts)


def pattern_masks(codes: np.ndarray, bits: int, window: int, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Masks of each code's nodes from the top, 0 beyond its walk, and how many there are.

    Windows of neighbours in Gray order share a pattern, the windows' patterns are windowed in turn, ``depth`` times.
    """
    n = len(codes)
    pos = codes.copy()
    for shift in (1, 2, 4, 8, 16, 32):
        pos ^= pos >> np.uint64(shift)
    mask, value = np.full(n, full_mask(bits), np.int64).view(np.uint64), codes
    walk, sizes = np.zeros((n, depth + 1), np.uint64), np.zeros(n, np.int64)
    who, at = np.arange(n), np.arange(n)  # codes that still climb, and their patterns
    for level in range(depth):
        if not len(who):
            break
        order = np.lexsort((value.view(np.int64), mask.view(np.int64), pos))
        place = np.empty_like(order)
        place[order] = np.arange(len(order))
        pos, mask, value, at = pos[order], mask[order], value[order], place[at]
        starts = np.arange(0, len(pos), window)
        low, high = np.bitwise_and.reduceat(value, starts), np.bitwise_or.reduceat(value, starts)
        shared = np.bitwise_and.reduceat(mask, starts) & ~(low ^ high)
        up = at // window
        walk[who, level] = mask[at] & ~shared[up]
        sizes[who] += 1
        who, up = who[shared[up] != 0], up[shared[up] != 0]
        order = np.lexsort((pos[starts], low & shared, shared))  # equal patterns are one, at the first place
        order = order[shared[order] != 0]
        tops, values = shared[order], (low & shared)[order]
        new = np.append(True, (tops[1:] != tops[:-1]) | (values[1:] != values[:-1]))[: len(order)]
        group = np.zeros(len(starts), np.int64)
        group[order] = np.cumsum(new) - 1
        pos, mask, value, at = pos[starts][order][new], tops[new], values[new], group[up]
    walk[who, depth] = mask[at]
    sizes[who] += 1
    back = sizes[:, None] - 1 - np.arange(depth + 1)
    return np.where(back >= 0, np.take_along_axis(walk, np.maximum(back, 0), 1), np.uint64(0)), sizes


def _built(bits: int, window: int, depth: int):
    def run(table: pa.Table) -> pa.Table:
        masks, sizes = pattern_masks(table.column("code").to_numpy().view(np.uint64), bits, window, depth)
        there = np.arange(masks.shape[1])[None, :] < sizes[:, None]
        lists = pa.ListArray.from_arrays(np.append(0, np.cumsum(sizes)).astype(np.int32), masks[there].view(np.int64))
        return table.select(["part", "code", "n"]).append_column("masks", lists)

    return run


def select_packed(walks: Walks, queries: DataFrame, h: int) -> DataFrame:
    """``query_id, code, dist`` of the codes within ``h`` bits of each query ``(query_id, code)``; also ``n``, where the walks have it."""
    if h < 0:
        raise ValueError("the threshold is 0 or more")
    counted = "n" in walks.rows.columns
    blocks = max(1, -(-2 * queries.sparkSession.sparkContext.defaultParallelism // walks.shares))
    asked = queries.where("code is not null").select("query_id", F.col("code").alias("q")).distinct()
    asked = asked.withColumn("block", F.pmod(F.xxhash64("query_id", "q"), F.lit(blocks)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(walks.shares - 1))))
    held = walks.rows.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    n = blocks * walks.shares  # a number of its own: small inputs would be put together into one task
    left, right = asked.repartition(n, "part", "block"), held.repartition(n, "part", "block")
    found = left.groupBy("part", "block").cogroup(right.groupBy("part", "block")).applyInArrow(_searched(h, counted), "query_id long, code long, dist int" + ", n long" * counted)
    return found if walks.once else found.distinct()


@dataclass(frozen=True)
class _Level:
    """Nodes in tree order: where each begins among the codes, what it adds to the node above, and its whole pattern."""

    at: np.ndarray
    mask: np.ndarray
    value: np.ndarray
    all_mask: np.ndarray
    all_value: np.ndarray

    def distances(self, q: np.ndarray) -> np.ndarray:
        differ = q[:, None] ^ self.all_value[None, :]
        differ &= self.all_mask[None, :]
        return np.bitwise_count(differ)


def _tree(codes: np.ndarray, masks: np.ndarray) -> tuple[np.ndarray, list[_Level]]:
    """Places of the codes in tree order, and the levels from the top."""
    depth = masks.shape[1]
    order = np.lexsort([key for k in reversed(range(depth)) for key in (codes & masks[:, k], masks[:, k])])
    codes, masks = codes[order], masks[order]
    new, so_far = np.zeros(len(codes), bool), np.zeros(len(codes), np.uint64)
    new[:1] = True
    levels = []
    for k in range(depth):
        mask, value = masks[:, k], codes & masks[:, k]
        so_far = so_far | mask
        new[1:] |= (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])
        at = np.flatnonzero(new)
        levels.append(_Level(at, mask[at], value[at], so_far[at], (codes & so_far)[at]))
    return order, levels


def _descended(levels: list[_Level], q: np.ndarray, h: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Places of queries and codes within the threshold, and their distances.

    While much of a level is within it, the next is computed as a whole, and levels whose nodes have less than two below them
    are passed over: to look at them costs what they could spare.  Then only nodes below those within it are followed.
    """
    k, near = 0, levels[0].distances(q)
    while k + 1 < len(levels) and FEW * np.count_nonzero(near <= h) > near.size:
        k += 1
        while k + 1 < len(levels) and 2 * len(levels[k].at) > len(levels[k + 1].at):
            k += 1
        near = levels[k].distances(q)
    at = levels[k].at
    who, node = np.nonzero(near <= h)
    dist = near[who, node]
    for level in levels[k + 1 :]:
        below, mask, value = level.at, level.mask, level.value
        first = np.searchsorted(below, at)
        n = np.diff(np.append(first, len(below)))[node]
        child = np.arange(n.sum()) + np.repeat(first[node] - (np.cumsum(n) - n), n)
        who, dist = np.repeat(who, n), np.repeat(dist, n)
        dist = dist + np.bitwise_count((q[who] ^ value[child]) & mask[child])
        kept = dist <= h
        who, node, dist, at = who[kept], child[kept], dist[kept], below
    return who, at[node], dist


def _searched(h: int, counted: bool):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[list[np.ndarray]] = [[np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int32)]]
        if left.num_rows and right.num_rows:
            lists = right.column("masks").combine_chunks()
            sizes = np.diff(lists.offsets.to_numpy())
            masks = np.zeros((len(sizes), sizes.max()), np.int64)
            masks[np.arange(sizes.max())[None, :] < sizes[:, None]] = lists.flatten().to_numpy(zero_copy_only=False)
            order, levels = _tree(right.column("code").to_numpy().view(np.uint64), masks.view(np.uint64))
            ids, asked = left.column("query_id").to_numpy(), left.column("q").to_numpy().view(np.uint64)
            step = max(1, STEP_PAIRS // len(order))
            for lo in range(0, len(ids), step):
                who, at, dist = _descended(levels, asked[lo : lo + step], h)
                out[0].append(ids[lo : lo + step][who])
                out[1].append(order[at])
                out[2].append(dist.astype(np.int32))
        at = np.concatenate(out[1])
        found = {"query_id": np.concatenate(out[0]), "code": right.column("code").to_numpy()[at], "dist": np.concatenate(out[2])}
        return pa.table(found | ({"n": right.column("n").to_numpy()[at]} if counted else {}))

    return run
