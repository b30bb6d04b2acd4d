"""Packing token sequences by vector bin packing with the dot-product heuristic.

A training sequence has three limits at once: tokens, segments (pieces of examples) and loss-bearing tokens.  The
bin that is open takes, among the examples that fit, the one whose demand vector has the largest dot product with
what the bin has left, each dimension counted in shares of its limit.  Where nothing fits whole, the best example
is cut so that the bin is full.  A bin that must close early - its segments are used up, or the shard has no more
tokens - closes at a power of two and gives the rest back, so that it needs no padding.

Scale.  Pieces which fill a sequence by themselves never meet others: they are cut off where the text is encoded.
Only the remainders, one per document and shorter than a sequence, are dealt into shards of about ``PER_SHARD``
documents, by the place of their row in its task and not by its content, so neither null nor repeated ids nor equal
texts gather in one shard.  One task packs a shard at a time from a sorted stream, and packs what it has whenever that
is ``2 * PER_SHARD`` remainders.  The places of rows must be the same whenever a task is run again: a table read from
files has that, every other frame is staged first.

Loss.  All tokens bear loss but those of a ``prompt``, which stand before the text's; :func:`instructions` makes such
rows from conversations.

Edge cases: a null or empty text has the end id only; a null prompt is empty; a null doc_id is an id like others;
repeated rows are packed each; an empty table gives no rows; further columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from bitnear.llm.common import rows_per_part, slices, stage
from bitnear.llm.tokens import codec

PER_SHARD = 1024
PIECES = "sequence_id long, offset long, doc_id long, start long, length long, doc_tokens long, n_loss long, ids binary"


@dataclass(frozen=True)
class Limits:
    """The most that one sequence takes, by dimension."""

    tokens: int = 2048
    segments: int = 64
    loss: int = 2048


def pack(lengths: list[int], loss: list[np.ndarray | None], limits: Limits, cut: bool = True) -> list[list[tuple[int, int, int]]]:
    """Bins of (example, first token, tokens).

    ``loss[i]`` is the running count of loss-bearing tokens of example i (length + 1 entries), None where every
    token bears loss.  ``cut=False`` cuts only examples that no empty bin could hold.
    """
    caps = np.array([limits.tokens, limits.segments, limits.loss], float)

    def loss_of(i: int, a: int, b: int) -> int:
        return b - a if loss[i] is None else int(loss[i][b] - loss[i][a])

    def longest(i: int, a: int, room: list[int]) -> int:
        """Tokens of example i from a on that fit into the room."""
        n = min(lengths[i] - a, room[0])
        if loss[i] is None:
            return min(n, room[2])
        return min(n, int(np.searchsorted(loss[i], loss[i][a] + room[2], side="right")) - 1 - a)

    begins = [0] * len(lengths)
    demand = np.array([[n, 1, loss_of(i, 0, n)] for i, n in enumerate(lengths)], float).reshape(-1, 3)
    live = np.array([n > 0 for n in lengths], bool)
    bins = []
    while live.any():
        room, placed = [limits.tokens, limits.segments, limits.loss], []
        while room[0] > 0 and room[1] > 0 and live.any():
            score = (demand / caps) @ (np.array(room) / caps)
            score[~live] = -1.0
            fits = live & (demand <= room).all(axis=1)
            if fits.any():
                i = int(np.where(fits, score, -1.0).argmax())
            elif cut or not placed:
                i = int(score.argmax())
            else:
                break
            take = longest(i, begins[i], room)
            if take <= 0:
                break
            placed.append((i, begins[i], take))
            room = [room[0] - take, room[1] - 1, room[2] - loss_of(i, begins[i], begins[i] + take)]
            begins[i] += take
            demand[i] = [lengths[i] - begins[i], 1, loss_of(i, begins[i], lengths[i])]
            live[i] = begins[i] < lengths[i]
        filled = limits.tokens - room[0]
        excess = filled - (1 << (filled.bit_length() - 1)) if cut and filled < limits.tokens else 0
        while excess:  # give back what is over a power of two
            i, a, n = placed.pop()
            back = min(n, excess)
            begins[i] -= back
            demand[i] = [lengths[i] - begins[i], 1, loss_of(i, begins[i], lengths[i])]
            live[i] = True
            excess -= back
            if n > back:
                placed.append((i, a, n - back))
        bins.append(placed)
    return bins


_CUT = "shard int, is_full boolean, place long, doc_id long, start long, doc_tokens long, quiet long, ids binary"


def _cut_full(tokenizer: str | None, end_id: int, shards: int, limits: Limits):
    """Pieces of texts; ``quiet`` of a piece are its leading tokens without loss."""
    whole = min(limits.tokens, limits.loss)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(tokenizer)
        context = TaskContext.get()
        place = (context.partitionId() if context else 0) << 40
        for batch in slices(batches, 256):
            asked, quiet = enc.encode_flat(batch.column(2).to_pylist())
            said, spoken = enc.encode_flat(batch.column(1).to_pylist())
            n = quiet + spoken + 1
            ends = np.cumsum(n)
            flat = np.full(int(n.sum()), end_id, np.uint32)
            if len(asked):
                flat[np.arange(len(asked)) + np.repeat(ends - n - (np.cumsum(quiet) - quiet), quiet)] = asked
            flat[np.arange(len(said)) + np.repeat(ends - n + quiet - (np.cumsum(spoken) - spoken), spoken)] = said
            raw = flat.astype("<u4").tobytes()
            rows: list[tuple] = []
            for doc_id, lo, size, silent in zip(batch.column(0).to_pylist(), (ends - n).tolist(), n.tolist(), quiet.tolist(), strict=True):
                for a in range(0, size, whole):
                    b, left = min(size, a + whole), max(0, min(silent, a + whole) - a)
                    shard = zlib.crc32(place.to_bytes(8, "little")) % shards
                    rows.append((shard, b - a == limits.tokens or b - a - left == limits.loss, place, doc_id, a, size, left, raw[4 * (lo + a) : 4 * (lo + b)]))
                    place += 1
            kinds = [pa.int32(), pa.bool_(), *[pa.int64()] * 5, pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], [c.split()[0] for c in _CUT.split(", ")])

    return run


def _running_loss(n: int, quiet: int) -> np.ndarray | None:
    """Running count of loss-bearing tokens; None where all are."""
    return np.maximum(0, np.arange(n + 1) - quiet) if quiet else None


def _packed(limits: Limits, cut: bool, digest: bool, most: int):
    """Places pieces; with ``digest`` the ids leave as their crc32, so that no second worker has to read them."""
    kinds = [pa.int64()] * 7 + [pa.int64() if digest else pa.binary()]
    names = ["sequence_id", "offset", "doc_id", "start", "length", "doc_tokens", "n_loss", "ids_crc32" if digest else "ids"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, serial, rest = None, 0, []

        def flush() -> list[tuple]:
            nonlocal rest, serial
            out = []
            loss = [_running_loss(len(r[-1]) // 4, r[3]) for r in rest]
            for placed in pack([len(r[-1]) // 4 for r in rest], loss, limits, cut):
                offset = 0
                for i, a, n in placed:
                    doc_id, start, size, quiet, ids = rest[i]
                    out.append((shard << 32 | serial, offset, doc_id, start + a, n, size, n - max(0, min(quiet, a + n) - a), ids[4 * a : 4 * (a + n)]))
                    offset += n
                serial += 1
            rest = []
            return out

        def batch_of(rows: list[tuple]) -> pa.RecordBatch:
            if digest:
                rows = [(*row[:-1], zlib.crc32(row[-1])) for row in rows]
            return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

        for batch in slices(batches, 512):
            rows: list[tuple] = []
            for own, is_full, *r in zip(*[batch.column(c).to_pylist() for c in ("shard", "is_full", "doc_id", "start", "doc_tokens", "quiet", "ids")], strict=True):
                if own != shard:
                    rows += flush() if rest else []
                    shard, serial = own, 0
                if is_full:
                    n = len(r[-1]) // 4
                    rows.append((shard << 32 | serial, 0, r[0], r[1], n, r[2], n - r[3], r[-1]))
                    serial += 1
                    continue
                rest.append(r)
                if len(rest) == most:
                    rows += flush()
            if rows:
                yield batch_of(rows)
        if rest:
            yield batch_of(flush())

    return run


def pack_documents(
    docs: DataFrame, tokenizer: str | None = None, end_id: int = 1, limits: Limits = Limits(), cut: bool = True, per_shard: int = PER_SHARD, digest: bool = False,
    prompt: str | None = None, from_files: bool = False,
) -> DataFrame:
    """Pieces of every whole text, placed: ``sequence_id, offset, doc_id, start, length, doc_tokens, n_loss, ids``.

    ``ids`` are the piece's ids, little-endian unsigned 32-bit; ``digest`` gives their ``ids_crc32`` instead.  ``prompt``
    names a column whose tokens come before the text's and bear no loss.  ``from_files`` says that ``docs`` is read from
    files with projections and filters only, so that it need not be staged.
    """
    before = F.col(prompt).cast("string") if prompt else F.lit(None).cast("string")
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), before.alias("prompt"))
    if not from_files:
        picked, _ = stage(picked, "to-pack")
    shards = rows_per_part(picked.count(), per_shard)
    pieces = picked.mapInArrow(_cut_full(tokenizer, end_id, shards, limits), _CUT)
    dealt = pieces.repartition("shard").sortWithinPartitions("shard", F.desc("is_full"), "place")
    return dealt.mapInArrow(_packed(limits, cut, digest, 2 * per_shard), PIECES.replace("ids binary", "ids_crc32 long") if digest else PIECES)


def instructions(conversations: DataFrame, answers: str = "assistant") -> DataFrame:
    """``doc_id, prompt, text`` of every answer: the turn right before it and what it says; ``doc_id`` is the conv_id.

    Columns ``conv_id, turn, role, text``; an answer that begins a conversation, or has no conv_id, has no prompt.
    """
    turns = conversations.select(F.col("conv_id").cast("long").alias("doc_id"), F.col("turn").alias("turn"), F.col("role").alias("role"), F.col("text").cast("string").alias("text"))
    known = turns.where("doc_id is not null").withColumn("prompt", F.lag("text").over(Window.partitionBy("doc_id").orderBy("turn", "role", "text")))
    return known.unionByName(turns.where("doc_id is null").withColumn("prompt", F.lit(None).cast("string"))).where(F.col("role") == answers).select("doc_id", "prompt", "text")


def packed_digest(docs: DataFrame, from_files: bool = True) -> DataFrame:
    """``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset`` of every piece."""
    return pack_documents(docs, digest=True, from_files=from_files).select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
