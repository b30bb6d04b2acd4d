"""Token-id output as a content-addressed store, written and read back.

Format.  A store is a folder of Parquet files in two partitions:

* ``kind=record``: one row per document, ascending by document id across parts: ``part, seq`` (place), ``doc_id``,
  ``n_tokens``, ``start_in_part``, ``recipe`` (16-byte digests of the document's chunks in order), ``lengths`` (ids
  per chunk, unsigned 32-bit), ``width`` (bytes per id), ``held`` (digests whose bytes this record brings), ``payload`` (those chunks' ids),
  ``shared`` (those of ``held`` that other documents refer to), ``common`` (those of ``shared`` that very many refer to).
* ``kind=manifest``: one row per part: ``n_tokens``, ``n_docs`` and the Merkle root over the part's record leaves.

Chunks are cut where a rolling hash over the last ``WINDOW`` ids hits a pattern, so equal passages give equal
chunks wherever they stand.  A chunk's bytes lie only in the first document (by id) which has it.

The text is tokenised once.  Staged rows feed (a) the digests alone, 16 bytes a chunk, which shuffle to find each
chunk's owner, and (b) one range shuffle by document id that streams records to the files.  Nothing that grows
with the corpus reaches the driver but one (part, tokens) pair per output partition.

A chunk that at least ``COMMON`` documents and a 1/``MOST_COMMON`` part of all references name (so there are at most
``MOST_COMMON`` such) never is a join key: its owner is broadcast when writing, its bytes when reading.

Reading checks every record against the manifest first: a leaf is the digest of a record's id, place, size, recipe and
lengths, and a part whose root, count of documents or of tokens differs stops the read.  Then the chunks' bytes are
checked against their digests where they are put together.

Edge cases: a null text has only the end id; a null doc_id sorts first; repeated rows are documents of their own;
an empty table gives an empty store; further columns are not read.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bitnear.llm.common import discard, shared_dir, slices, stage
from bitnear.llm.tokens import codec

WINDOW = 8
SHORTEST, LONGEST, MEAN = 64, 2048, 256
DIGEST = 16
END_ID = 1
COMMON, MOST_COMMON = 1000, 1000
#: Leaves of a subtree that one task hashes; a power of two.
SUBTREE = 4096
RECORD = (
    "kind string, part int, seq long, doc_id long, n_tokens long, start_in_part long, recipe binary, lengths binary, "
    "held binary, payload binary, shared binary, common binary, width int, n_docs long, root binary"
)


def digest(chunk: bytes) -> bytes:
    return hashlib.blake2b(chunk, digest_size=DIGEST).digest()


def chunk_ends(ids: np.ndarray, offsets: np.ndarray) -> list[list[int]]:
    """Ends of the chunks of each document in ``ids[offsets[i]:offsets[i+1]]``, relative to its begin."""
    if not len(ids):
        return [[] for _ in range(len(offsets) - 1)]
    mixed = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    rolled = np.zeros(len(ids), np.uint64)
    for k in range(WINDOW):  # a polynomial hash of the last WINDOW ids at every place
        rolled[k:] += mixed[: len(ids) - k] * np.uint64(pow(0xD6E8FEB86659FD93, k + 1, 1 << 64))
    hits = np.flatnonzero((rolled >> np.uint64(40)) % np.uint64(MEAN) == 0) + 1
    out = []
    for lo, hi in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
        ends, begin = [], lo
        for end in hits[np.searchsorted(hits, lo + WINDOW) : np.searchsorted(hits, hi)].tolist():
            if end - begin < SHORTEST:
                continue
            while end - begin > LONGEST:
                begin += LONGEST
                ends.append(begin - lo)
            ends.append(end - lo)
            begin = end
        while hi - begin > LONGEST:
            begin += LONGEST
            ends.append(begin - lo)
        if hi > begin:
            ends.append(hi - lo)
        out.append(ends)
    return out


def _encoded(tokenizer: str | None, end_id: int | None, width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = codec(tokenizer)
        for batch in slices(batches, 256):
            flat, counts = enc.encode_flat(batch.column(1).to_pylist())
            if end_id is not None:
                flat, counts = np.insert(flat, np.cumsum(counts), end_id), counts + 1
            offsets = np.concatenate([[0], np.cumsum(counts)])
            packed = flat.astype(f"<u{width}").tobytes()
            every, of, lengths, n_chunks = [], [0], [], []
            for lo, ends in zip(offsets.tolist(), chunk_ends(flat, offsets), strict=False):
                bounds = [0, *ends]
                every += [digest(packed[width * (lo + x) : width * (lo + y)]) for x, y in zip(bounds, ends, strict=False)]
                of.append(len(every))
                lengths += bounds
                n_chunks.append(len(ends))
            steps = np.diff(np.array(lengths, np.int64)) if lengths else np.zeros(0, np.int64)
            inside = np.ones(len(steps), bool)
            inside[np.cumsum(np.array(n_chunks) + 1)[:-1] - 1] = False  # from a document's end to the next one's begin
            of = np.array(of, np.int32)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), _binaries(packed, width * offsets), pa.ListArray.from_arrays(pa.array(of), pa.array(every, pa.binary())),
                    _binaries(steps[inside].astype("<u4").tobytes(), 4 * of),
                ],
                ["doc_id", "ids", "digests", "lengths"],
            )

    return run


def _binaries(body: bytes, offsets: np.ndarray) -> pa.Array:
    """Binary values that lie in a row in ``body``."""
    return pa.BinaryArray.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(body)])


def id_width(tokenizer: str | None, end_id: int | None = END_ID) -> int:
    """Bytes of an id in the store: two where all of the vocabulary and the end id fit, else four."""
    return 2 if max(codec(tokenizer).tokenizer.get_vocab_size() - 1, end_id or 0) < 1 << 16 else 4


def encode_documents(docs: DataFrame, tokenizer: str | None = None, end_id: int | None = END_ID) -> DataFrame:
    """``doc_id, ids`` (little-endian, ``id_width`` bytes each), ``digests``, ``lengths`` of every whole text."""
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return picked.mapInArrow(_encoded(tokenizer, end_id, id_width(tokenizer, end_id)), "doc_id long, ids binary, digests array<binary>, lengths binary")


def _leaf(doc_id: int | None, seq: int, n_tokens: int, start: int, recipe: bytes, lengths: bytes) -> bytes:
    return digest(repr((doc_id, seq, n_tokens, start, len(recipe))).encode() + recipe + lengths)


def merkle_root(leaves: list[bytes]) -> bytes:
    """Root of a binary hash tree; an odd node moves up as it is; no leaf: digest of nothing."""
    if not leaves:
        return digest(b"")
    while len(leaves) > 1:
        leaves = [digest(leaves[i] + leaves[i + 1]) if i + 1 < len(leaves) else leaves[i] for i in range(0, len(leaves), 2)]
    return leaves[0]


_BLOBS = ("recipe", "lengths", "held", "payload", "shared", "common")


def _records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (doc_id, uid, kind): a note on foreign and shared chunks comes right before its document."""
    from pyspark import TaskContext

    part = TaskContext.get().partitionId()
    schema = pa.schema(
        [("kind", pa.string()), ("part", pa.int32()), ("seq", pa.int64()), ("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("start_in_part", pa.int64())]
        + [(c, pa.binary()) for c in _BLOBS]
        + [("width", pa.int32()), ("n_docs", pa.int64()), ("root", pa.binary())]
    )
    seq = start = 0
    leaves: list[bytes] = []
    note: tuple[int | None, set[bytes], set[bytes], set[bytes]] = (None, set(), set(), set())
    for batch in slices(batches, 256):
        rows = []
        columns = [batch.column(c).to_pylist() for c in ("is_doc", "uid", "doc_id", "ids", "digests", "lengths", "away", "wanted", "common")]
        for is_doc, uid, doc_id, ids, digests, sizes, gone, others, many in zip(*columns, strict=True):
            if is_doc == 0:
                note = (uid, set(gone or ()), set(others or ()), set(many or ()))
                continue
            lengths = np.frombuffer(sizes, "<u4")
            n, recipe = int(lengths.sum()), b"".join(digests)
            width = len(ids) // max(1, n)
            if note[0] != uid and len(set(digests)) == len(digests):  # all chunks are its own, and no other's
                held, payload, shared, common = recipe, ids, b"", b""
            else:
                away, wanted, frequent = (set(note[1]), note[2], note[3]) if note[0] == uid else (set(), set(), set())
                at, own, bytes_ = 0, [], []
                for d, k in zip(digests, (width * lengths).tolist(), strict=True):
                    if d not in away:
                        away.add(d)  # a second time in this document refers to the first
                        own.append(d)
                        bytes_.append(ids[at : at + k])
                    at += k
                held, payload = b"".join(own), b"".join(bytes_)
                shared, common = (b"".join([d for d in own if d in some]) for some in (wanted, frequent))
            leaves.append(_leaf(doc_id, seq, n, start, recipe, sizes))
            rows.append(("record", part, seq, doc_id, n, start, recipe, sizes, held, payload, shared, common, width, None, None))
            seq, start = seq + 1, start + n
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)
    if leaves:
        row = ("manifest", part, -1, None, start, None, *[None] * len(_BLOBS), None, len(leaves), merkle_root(leaves))
        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip(row, schema, strict=True)], schema=schema)


def write_store(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int | None = END_ID, parts: int | None = None) -> None:
    """Encodes every document and writes the store to ``path`` (a folder that all executors share)."""
    spark = docs.sparkSession
    encoded = encode_documents(docs, tokenizer, end_id).withColumn("uid", F.monotonically_increasing_id())
    staged, staged_at = stage(encoded, "token-ids")
    refs = staged.select(F.struct("doc_id", "uid").alias("at"), F.explode(F.array_distinct("digests")).alias("d"))
    owners, owners_at = stage(refs.groupBy("d").agg(F.min("at").alias("owner"), F.count(F.lit(1)).alias("n")).where("n > 1"), "token-owners")
    total = owners.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    is_common = F.col("n") >= max(COMMON, -(-total // MOST_COMMON))
    frequent, rare = owners.where(is_common), owners.where(~is_common)  # MOST_COMMON rows at most; the others are no hot keys
    foreign = refs.join(F.broadcast(frequent), "d").unionByName(refs.join(rare, "d")).where("at != owner").select("at", "d", F.lit("away").alias("what"))
    own = owners.select(F.col("owner").alias("at"), "d", F.explode(F.when(is_common, F.array(F.lit("wanted"), F.lit("common"))).otherwise(F.array(F.lit("wanted")))).alias("what"))
    lists = [F.collect_list(F.when(F.col("what") == what, F.col("d"))).alias(what) for what in ("away", "wanted", "common")]
    notes, notes_at = stage(foreign.unionByName(own).groupBy("at").agg(*lists).select("at.doc_id", "at.uid", F.lit(0).alias("is_doc"), "away", "wanted", "common"), "token-notes")
    n_parts = parts or max(1, spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = staged.withColumn("is_doc", F.lit(1)).unionByName(notes, allowMissingColumns=True)
    ordered = rows.repartitionByRange(n_parts, "doc_id", "uid").sortWithinPartitions("doc_id", "uid", "is_doc")
    ordered.mapInArrow(_records, RECORD).write.option("compression", "zstd").partitionBy("kind").parquet(path)
    for at in (staged_at, owners_at, notes_at):
        discard(spark, at)


def _split(blob: bytes) -> list[bytes]:
    return [blob[i : i + DIGEST] for i in range(0, len(blob), DIGEST)]


def _held_chunks(doc_id: int | None, recipe: bytes, lengths: bytes, held: bytes, payload: bytes, width: int) -> dict[bytes, bytes]:
    """The chunks a record brings, checked against their digests."""
    out, at = {}, 0
    sizes = dict(zip(_split(recipe), (width * np.frombuffer(lengths, "<u4").astype(np.int64)).tolist(), strict=True))
    for d in _split(held):
        chunk = payload[at : at + sizes[d]]
        if digest(chunk) != d:
            raise ValueError(f"chunk {d.hex()} of document {doc_id} is damaged")
        out[d] = chunk
        at += sizes[d]
    return out


def _shared_chunks(which: str):
    """The chunks that records list in the column ``which``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 256):
            found = []
            columns = [batch.column(c).to_pylist() for c in ("doc_id", "recipe", "lengths", "held", "payload", "width", which, "common")]
            for *record, listed, many in zip(*columns, strict=True):
                chunks = _held_chunks(*record)
                apart = set(_split(many)) if which != "common" else set()
                found += [(d, chunks[d]) for d in _split(listed) if d not in apart]
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.binary()) for k in (0, 1)], ["d", "chunk"])

    return run


def _missing_refs(common, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 256):
        part, seq, want = [], [], []
        for p, k, recipe, held in zip(*[batch.column(c).to_pylist() for c in ("part", "seq", "recipe", "held")], strict=True):
            gone = set(_split(recipe)).difference(_split(held), common.value)
            part += [p] * len(gone)
            seq += [k] * len(gone)
            want += gone
        yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(seq, pa.int64()), pa.array(want, pa.binary())], ["part", "seq", "d"])


_RESTORED = "part int, doc_id long, n_tokens long, start_in_part long, ids binary, ids_crc32 long"


def _restored(with_ids: bool, common, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 256):
        ids, crcs = [], []
        found = batch.column("found").to_pylist() if "found" in batch.schema.names else [None] * batch.num_rows
        columns = [batch.column(c).to_pylist() for c in ("doc_id", "recipe", "lengths", "held", "payload", "width", "n_tokens")]
        for *record, n_tokens, others in zip(*columns, found, strict=True):
            chunks, width = _held_chunks(*record), record[-1]
            for x in others or ():
                if digest(x["chunk"]) != x["d"]:
                    raise ValueError(f"chunk {x['d'].hex()} is damaged")
                chunks[x["d"]] = x["chunk"]
            raw = b"".join([chunks[d] if d in chunks else common.value[d] for d in _split(record[1])])
            if len(raw) != width * n_tokens:
                raise ValueError(f"document {record[0]} has not the size of its record")
            whole = np.frombuffer(raw, f"<u{width}").astype("<u4").tobytes() if raw else b""
            ids.append(whole if with_ids else None)
            crcs.append(zlib.crc32(whole))
        plain = [batch.column(c) for c in ("part", "doc_id", "n_tokens", "start_in_part")]
        yield pa.RecordBatch.from_arrays([*plain, pa.array(ids, pa.binary()), pa.array(crcs, pa.int64())], [c.split()[0] for c in _RESTORED.split(", ")])


def read_store(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """``doc_id, start, ids`` (unsigned 32-bit) and more of every document, rebuilt from recipes.

    Records are verified against the manifests' Merkle roots before, chunks against their digests on the way; what
    differs raises.  ``with_ids=False`` leaves the ids themselves out (null); ``ids_crc32`` is of the rebuilt ids in any case.
    Documents whose chunks all lie in their own record stream through; only the others join the shared chunks.
    """
    bad = [row["part"] for row in damaged_parts(spark, path).limit(20).collect()]
    if bad:
        raise ValueError(f"records of the parts {sorted(bad)} are not those of their manifests")
    records = spark.read.schema(RECORD).parquet(path).where("kind = 'record'").drop("kind", "n_docs", "root")
    bases, total = [], 0
    for row in manifest(spark, path).orderBy("part").select("part", "n_tokens").collect():  # one row per output partition
        bases.append((row["part"], total))
        total += row["n_tokens"]
    pick = ["doc_id", "recipe", "lengths", "held", "payload", "width", "shared", "common"]
    often = records.where(F.length("common") > 0).select(*pick).mapInArrow(_shared_chunks("common"), "d binary, chunk binary")
    often = often.limit(MOST_COMMON + 1).collect()
    if len(often) > MOST_COMMON:
        raise ValueError("the store lists more common chunks than its format allows")
    common = spark.sparkContext.broadcast({bytes(r["d"]): bytes(r["chunk"]) for r in often})
    whole = records.where(F.length("recipe") == F.length("held"))
    incomplete = records.where(F.length("recipe") != F.length("held"))
    refs = incomplete.select("part", "seq", "recipe", "held").mapInArrow(partial(_missing_refs, common), "part int, seq long, d binary")
    chunks = records.where(F.length("shared") > F.length("common")).select(*pick).mapInArrow(_shared_chunks("shared"), "d binary, chunk binary")
    found = refs.join(chunks, "d").groupBy("part", "seq").agg(F.collect_list(F.struct("d", "chunk")).alias("found"))
    restore = partial(_restored, with_ids, common)
    kept = ["part", "seq", "doc_id", "n_tokens", "start_in_part", "recipe", "lengths", "held", "payload", "width"]
    rebuilt = whole.select(*kept).mapInArrow(restore, _RESTORED).unionByName(incomplete.select(*kept).join(found, ["part", "seq"], "left").mapInArrow(restore, _RESTORED))
    base = spark.createDataFrame(bases, "part int, base long")
    return rebuilt.join(F.broadcast(base), "part").withColumn("start", F.col("base") + F.col("start_in_part")).drop("base")


def manifest(spark: SparkSession, path: str) -> DataFrame:
    """One row per part: ``part, n_docs, n_tokens, root``."""
    return spark.read.schema(RECORD).parquet(path).where("kind = 'manifest'").select("part", "n_docs", "n_tokens", "root")


def _leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A leaf per record, with its size where the record's lengths and recipe agree, else none."""
    for batch in slices(batches, 1024):
        leaves, sizes = [], []
        for doc_id, seq, n, start, recipe, lengths in zip(*[batch.column(c).to_pylist() for c in ("doc_id", "seq", "n_tokens", "start_in_part", "recipe", "lengths")], strict=True):
            leaves.append(_leaf(doc_id, seq, n, start, recipe, lengths))
            sizes.append(n if np.frombuffer(lengths, "<u4").sum() == n and len(lengths) * DIGEST == len(recipe) * 4 else None)
        yield pa.RecordBatch.from_arrays([batch.column("part"), batch.column("seq"), pa.array(leaves, pa.binary()), pa.array(sizes, pa.int64())], ["part", "at", "hash", "size"])


def _roots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        roots = [merkle_root([x["hash"] for x in below]) for below in batch.column("below").to_pylist()]
        yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in ("part", "at", "n", "tokens", "whole")], pa.array(roots, pa.binary())], ["part", "at", "n", "tokens", "whole", "hash"])


def damaged_parts(spark: SparkSession, path: str) -> DataFrame:
    """Parts whose records don't give the Merkle root, count and tokens of their manifest; none in a sound store.

    Subtrees of ``SUBTREE`` neighbouring leaves are hashed apart; a part's task sees their roots only.
    """
    records = spark.read.schema(RECORD).parquet(path).where("kind = 'record'").select("doc_id", "part", "seq", "n_tokens", "start_in_part", "recipe", "lengths")
    below = F.sort_array(F.collect_list(F.struct("at", "hash"))).alias("below")
    schema = "part int, at long, n long, tokens long, whole boolean, hash binary"
    leaves = records.mapInArrow(_leaves, "part int, at long, hash binary, size long")
    blocks = leaves.groupBy("part", F.floor(F.col("at") / SUBTREE).alias("block")).agg(
        below, F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("size"), F.lit(0)).alias("tokens"), F.every(F.col("size").isNotNull()).alias("whole")
    )
    subtrees = blocks.withColumnRenamed("block", "at").mapInArrow(_roots, schema)
    tops = subtrees.groupBy("part").agg(below, F.lit(0).cast("long").alias("at"), F.sum("n").alias("n"), F.sum("tokens").alias("tokens"), F.every("whole").alias("whole"))
    found = tops.mapInArrow(_roots, schema).select("part", "n", "tokens", "whole", F.col("hash").alias("found_root"))
    sound = F.col("whole") & (F.col("found_root") == F.col("root")) & (F.col("n") == F.col("n_docs")) & (F.col("tokens") == F.col("n_tokens"))
    return manifest(spark, path).join(found, "part", "full").where(~F.coalesce(sound, F.lit(False))).select("part")


def stored_documents(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """Writes the store, reads it back: ``doc_id, start, n_tokens, ids_crc32``."""
    spark = docs.sparkSession
    path = f"{shared_dir(spark)}/token-store-{uuid.uuid4().hex}"
    write_store(docs, path, tokenizer)
    return read_store(spark, path, with_ids=False).select("doc_id", "start", "n_tokens", "ids_crc32")
