"""Near-duplicate documents: banded MinHash candidates, odd-sketch filter, exact confirmation, components.

A document's set is its distinct five-word shingles, 64-bit hashed (two shingles of a corpus of 10^12 collide with
odds of about 1 in 18 million per pair of sets; nothing else is approximate once a pair is a candidate).

1. Documents with equal sets form a class, named by its smallest doc_id; only representatives go on, so exact copies
   cost one row each however many there are.
2. ``SAMPLES`` MinHash samples, banded; two sets at the threshold miss every band with odds (1 - t^r)^b = 5e-6.  A
   twice-seen Bloom filter of bounded size holds the band keys, and only keys it knows are exploded and shuffled.
3. Buckets with the same members, which near copies give by the dozen, are one.  A bucket is a grid of cells of two
   blocks of at most ``BLOCK`` members; every two members meet in some cell, and no cell grows with the bucket.
4. In a cell, pairs whose odd sketches (parity bitmaps of the samples; the ones of the XOR estimate the difference) are
   clearly too far apart go; the cut lies over five standard deviations beyond the threshold.  What is left is confirmed
   on full sets, but for pairs that confirmed links connect already: a cell returns fewer links than it has members.
5. Connected components over the links of all cells.

Edge cases: a text with fewer than five words has one shingle, the whole sequence; null or wordless texts have an
empty set, link with nothing and are kept; rows without doc_id take no part; repeated rows count once for linking.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.llm import bloom
from bitnear.llm.common import discard, slices, stage

WORDS = 5
PERCENT = 75
ROWS, BANDS = 4, 32
SAMPLES = ROWS * BANDS
SKETCH_BITS = 512
#: Most ones in the XOR of two sketches that go on: expected 57 at a similarity of 0.75, 101 at 0.5.
MOST_ONES = 100
BLOCK = 512
_MEMO_WORDS = 100_000


def _constants(n: int, seed: int) -> np.ndarray:
    """n odd 64-bit multipliers from a counter-based mix."""
    x = np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)
    return _mix(x) | np.uint64(1)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_PLACE = _constants(WORDS, 11)
_DRAW = _constants(SAMPLES, 23)
_BAND = _constants(ROWS, 37)


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > _MEMO_WORDS:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


_HASHES = _WordHashes()


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """Sorted distinct shingle hashes of a whole text."""
    found = text.encode().lower().split() if text else []  # bytes: A-Z only, and just the six blanks
    if not found:
        return np.zeros(0, np.uint64)
    hashes = np.fromiter(map(_HASHES.__getitem__, found), np.uint64, len(found))
    place = _PLACE if words == WORDS else _constants(words, 11)
    if len(found) < words:
        mixed = (hashes * place[: len(found)]).sum(dtype=np.uint64, keepdims=True) + np.uint64(len(found))
    else:
        n = len(found) - words + 1
        mixed = hashes[:n] * place[0]
        for k in range(1, words):
            mixed += hashes[k : k + n] * place[k]
    return np.unique(_mix(mixed))


def min_hashes(shingles: np.ndarray) -> np.ndarray:
    """SAMPLES minima of multiplied hashes of a set that isn't empty."""
    least = np.full(SAMPLES, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(shingles), 2048):
        np.minimum(least, (shingles[lo : lo + 2048, None] * _DRAW[None, :]).min(axis=0), out=least)
    return least


def band_keys(samples: np.ndarray) -> np.ndarray:
    mixed = _mix((samples.reshape(BANDS, ROWS) * _BAND).sum(axis=1, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64))
    return mixed.astype(np.int64)


def odd_sketch(samples: np.ndarray) -> np.ndarray:
    """Parity bitmap of the numbered samples as signed 64-bit words."""
    place = (_mix(samples + np.arange(SAMPLES, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93)) % np.uint64(SKETCH_BITS)).astype(np.int64)
    return np.packbits((np.bincount(place, minlength=SKETCH_BITS) & 1).astype(np.uint8)).view(np.int64)


def estimated_similarity(ones: float) -> float:
    """Similarity at which two sketches are expected to differ in so many bits."""
    differing = np.log(max(1e-9, 1 - 2 * ones / SKETCH_BITS)) / np.log(1 - 2 / SKETCH_BITS)
    return 1 - differing / (2 * SAMPLES)


def _signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches, 1000):
        counts, prints, bands, sketches = [], [], [], []
        for text in part.column(1).to_pylist():
            shingles = shingle_set(text)
            counts.append(len(shingles))
            if not len(shingles):
                prints.append(None)
                bands.append([])
                sketches.append([])
                continue
            samples = min_hashes(shingles)
            prints.append(hashlib.blake2b(shingles.tobytes(), digest_size=16).digest())
            bands.append(band_keys(samples))
            sketches.append(odd_sketch(samples))
        long_list = pa.list_(pa.int64())
        yield pa.RecordBatch.from_arrays(
            [part.column(0), pa.array(counts, pa.int64()), pa.array(prints, pa.binary()), pa.array(bands, long_list), pa.array(sketches, long_list)],
            ["doc_id", "n_shingles", "print", "bands", "sketch"],
        )


def components(links: DataFrame) -> tuple[DataFrame, str]:
    """``node, component`` of every node of undirected links ``a, b``: least node reachable; staged, with its path.

    Least labels travel along links, then each label is replaced by its own label, so paths shorten by half a round.
    """
    spark = links.sparkSession
    both, both_at = stage(links.select("a", "b").union(links.select("b", "a")).distinct(), "links")
    labels, at = stage(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("component")), "labels")
    while True:
        told = both.join(labels.select(F.col("node").alias("a"), "component"), "a").groupBy(F.col("b").alias("node")).agg(F.min("component").alias("heard"))
        nearer = labels.join(told, "node").select("node", F.col("component").alias("old"), F.least("component", "heard").alias("mid"))
        step, step_at = stage(nearer, "labels")
        jump = step.select(F.col("node").alias("mid"), F.col("mid").alias("next"))
        moved, moved_at = stage(step.join(jump, "mid", "left").select("node", "old", F.coalesce(F.least("mid", "next"), "mid").alias("component")), "labels")
        done = moved.where("old != component").isEmpty()
        discard(spark, at)
        discard(spark, step_at)
        labels, at = moved.select("node", "component"), moved_at
        if done:
            discard(spark, both_at)
            return labels, at


def linked(sets: list[np.ndarray], sketches: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Confirmed links between places in ``left`` and ``right``, but for those that earlier ones make needless."""
    sketches = np.ascontiguousarray(sketches).view(np.uint64)  # counts of ones are of absolute values in signed words
    sizes = np.array([len(x) for x in sets])
    words, flat = np.unique(np.concatenate(sets), return_inverse=True)
    begins = np.concatenate([[0], np.cumsum(sizes)])
    group = np.arange(len(sets))
    mark = np.zeros(len(words), np.int64)
    out = []
    same_side = np.array_equal(left, right)
    for k, i in enumerate(left.tolist()):
        others = right[k + 1 :] if same_side else right
        others = others[group[others] != group[i]]
        small, large = np.minimum(sizes[others], sizes[i]), np.maximum(sizes[others], sizes[i])
        others = others[100 * small >= percent * large]
        ones = np.bitwise_count(sketches[others] ^ sketches[i]).sum(axis=1, dtype=np.int64)
        others = others[ones <= MOST_ONES]
        if not len(others):
            continue
        mark[flat[begins[i] : begins[i + 1]]] = 1
        for lo in range(0, len(others), 64):
            some = others[lo : lo + 64]
            some = some[group[some] != group[i]]
            if not len(some):
                continue
            places = np.concatenate([flat[begins[j] : begins[j + 1]] for j in some.tolist()])
            both = np.add.reduceat(mark[places], np.concatenate([[0], np.cumsum(sizes[some])[:-1]]))
            for j in some[100 * both >= percent * (sizes[i] + sizes[some] - both)].tolist():
                if group[j] != group[i]:
                    group[group == group[j]] = group[i]
                    out.append((i, j))
        mark[flat[begins[i] : begins[i + 1]]] = 0
    return out


def _cell(percent: int):
    def run(key, pdf):
        import pandas as pd

        ids, block = pdf["doc"].to_numpy(), pdf["block"].to_numpy()
        sets = [shingle_set(text) for text in pdf["text"]]
        sketches = np.stack(pdf["sketch"].to_numpy()).astype(np.int64)
        links = linked(sets, sketches, np.flatnonzero(block == key[1]), np.flatnonzero(block == key[2]), percent)
        return pd.DataFrame({"a": [ids[i] for i, _ in links], "b": [ids[j] for _, j in links]}, dtype="int64")

    return run


def _band_hashes(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(0).flatten().to_numpy(zero_copy_only=False).view(np.uint64)


def _repeated_bands(shared, bits: int):
    """(doc_id, bucket) for the bands that the filter has twice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 2048):
            bands = batch.column(1)
            flat = bands.flatten().to_numpy(zero_copy_only=False)
            held = bloom.holds(shared.value, flat.view(np.uint64), bits)
            docs = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), pa.compute.list_value_length(bands).to_numpy(zero_copy_only=False))
            yield pa.RecordBatch.from_arrays([pa.array(docs[held], pa.int64()), pa.array(flat[held], pa.int64())], ["doc", "bucket"])

    return run


def _id_hashes(ids: np.ndarray) -> np.ndarray:
    return _mix(ids.astype(np.int64).view(np.uint64) + np.uint64(0x9E3779B97F4A7C15))


def _with_ids(shared, bits: int):
    """Rows (doc_id, text) whose id the filter has."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = bloom.holds(shared.value, _id_hashes(batch.column(0).to_numpy(zero_copy_only=False)), bits)
            yield batch.filter(pa.array(held))

    return run


def near_duplicates(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` of every document; a component keeps its smallest doc_id."""
    spark = docs.sparkSession
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed, _ = stage(picked.mapInArrow(_signatures, "doc_id long, n_shingles long, print binary, bands array<long>, sketch array<long>"), "signatures")
    usable = signed.where("print is not null and doc_id is not null")
    classes, _ = stage(usable.groupBy("print").agg(F.min("doc_id").alias("class_id")), "classes")

    bits = bloom.size_for(BANDS * signed.count())
    shared = spark.sparkContext.broadcast(bloom.build(usable.select("bands"), bits, _band_hashes))
    met = usable.select("doc_id", "bands").mapInArrow(_repeated_bands(shared, bits), "doc long, bucket long")
    in_bucket, _ = stage(met.join(classes.select(F.col("class_id").alias("doc")), "doc", "left_semi").distinct(), "buckets")
    members = [F.count(F.lit(1)).alias("n"), F.bit_xor(F.xxhash64("doc")).alias("x"), F.bit_xor(F.xxhash64(F.lit(1), "doc")).alias("y")]
    chosen = in_bucket.groupBy("bucket").agg(*members).where("n > 1").groupBy("n", "x", "y").agg(F.min("bucket").alias("bucket"))
    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    own = in_bucket.join(chosen.select("bucket", blocks.alias("blocks")), "bucket").withColumn("block", F.pmod(F.xxhash64("doc"), F.col("blocks")).cast("int"))
    rows, _ = stage(own, "shared-buckets")

    met_ids = rows.select(F.col("doc").alias("doc_id")).distinct()
    id_bits = bloom.size_for(signed.count())
    known = spark.sparkContext.broadcast(bloom.build(met_ids, id_bits, lambda batch: _id_hashes(batch.column(0).to_numpy(zero_copy_only=False)), "once"))
    texts = picked.where("doc_id is not null").mapInArrow(_with_ids(known, id_bits), "doc_id long, text string")
    full = texts.join(signed.select("doc_id", "sketch"), "doc_id").join(met_ids, "doc_id", "left_semi").groupBy("doc_id").agg(F.first("text").alias("text"), F.first("sketch").alias("sketch"))
    grid = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("bucket", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "doc", "block")
    cells = grid.join(full.withColumnRenamed("doc_id", "doc"), "doc").groupBy("bucket", "lo", "hi")
    links, _ = stage(cells.applyInPandas(_cell(percent), "a long, b long").distinct(), "confirmed")
    groups, _ = components(links)

    named = signed.select("doc_id", "n_shingles", "print").join(classes, "print", "left").join(groups.withColumnRenamed("node", "class_id"), "class_id", "left")
    component = F.coalesce("component", "class_id", "doc_id")
    return named.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), component).alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


ORACLE = r"""
WITH RECURSIVE words AS (
    SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w
    FROM documents
), shingles AS (
    SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS s
    FROM (SELECT doc_id, w, unnest(range(1, greatest(1, len(w) - 4) + 1)) AS i FROM words WHERE len(w) > 0)
), sizes AS (
    SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id
), links AS (
    SELECT p.a, p.b FROM (
        SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS both FROM shingles x JOIN shingles y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY 1, 2
    ) p JOIN sizes m ON m.doc_id = p.a JOIN sizes n ON n.doc_id = p.b
    WHERE 100 * p.both >= 75 * (m.n + n.n - p.both)
), reach(doc_id, other) AS (
    SELECT a, b FROM links
    UNION
    SELECT r.doc_id, l.b FROM reach r JOIN links l ON r.other = l.a
), least AS (
    SELECT doc_id, least(doc_id, min(other)) AS component_id FROM reach GROUP BY doc_id
)
SELECT d.doc_id, coalesce(s.n, 0) AS n_shingles, coalesce(l.component_id, d.doc_id) AS component_id, d.doc_id = coalesce(l.component_id, d.doc_id) AS kept
FROM documents d LEFT JOIN sizes s ON s.doc_id = d.doc_id LEFT JOIN least l ON l.doc_id = d.doc_id
"""
