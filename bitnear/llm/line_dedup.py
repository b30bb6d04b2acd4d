"""Line deduplication with a pair of Bloom filters and exact confirmation.

1. Every task sets the hashes of its lines in a once-seen filter; hashes that come again go into a twice-seen one; the
   tasks' pairs are merged (:mod:`bitnear.llm.bloom`).
2. The merged twice-filter has a fixed greatest size (8 MB) and is broadcast.  A line that it doesn't hold is certainly
   in one document only.  Past the filter's capacity more lines are suspected; results stay exact.
3. Suspected lines alone shuffle, by their full key, once per task and key; least and greatest doc_id confirm a repeat
   and choose the first document.
4. What each document loses returns as a list of 128-bit digests, by doc_id, and the text is put together anew.

Edge cases: a null or empty text is one empty line and stays as it is; keys under ``SHORTEST`` code points never go;
documents without doc_id pass unchanged and aren't counted; rows repeated under one doc_id are one document; columns
other than text and n_chars pass through whatever their names; n_chars, where present, follows the text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.llm import bloom
from bitnear.llm.common import BLANKS, slices, stage

SHORTEST = 10
#: Expected lines per document, for the filter's size only.
LINES_PER_DOC = 16
_STRIP = BLANKS.encode()


def line_keys(text: bytes) -> list[bytes]:
    """Keys of all lines of a text; too short ones are empty."""
    out = []
    for line in text.lower().split(b"\n"):
        key = line.strip(_STRIP)
        out.append(key if len(key) >= SHORTEST and (len(key) >= 4 * SHORTEST or len(key.decode("utf-8", "replace")) >= SHORTEST) else b"")
    return out


def _line_hashes(batch: pa.RecordBatch) -> np.ndarray:
    """Hashes of the distinct keys of each text."""
    hashes: list[int] = []
    for text in batch.column(0).to_pylist():
        if text:
            hashes.extend(map(xxhash.xxh3_64_intdigest, set(line_keys(text)) - {b""}))
    return np.array(hashes, np.uint64)


def _suspects(shared, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 2048):
            where: dict[bytes, list[int]] = {}
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if text:
                    for key in set(line_keys(text)):
                        where.setdefault(key, []).append(doc_id)
            where.pop(b"", None)
            keys = list(where)
            if not keys:
                continue
            held = bloom.holds(shared.value, np.fromiter(map(xxhash.xxh3_64_intdigest, keys), np.uint64, len(keys)), bits)
            keys = [keys[i] for i in np.flatnonzero(held).tolist()]
            docs = [where[k] for k in keys]
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(keys, pa.binary()),
                    pa.array(list(map(xxhash.xxh3_128_digest, keys)), pa.binary()),
                    pa.array(docs, pa.list_(pa.int64())),
                    pa.array(list(map(min, docs)), pa.int64()),
                    pa.array(list(map(max, docs)), pa.int64()),
                ],
                ["key", "digest", "docs", "least", "most"],
            )

    return run


def repeated_lines(docs: DataFrame) -> DataFrame:
    """``doc_id, drops``: digests of the keys whose lines each document loses (documents that lose none are absent)."""
    spark = docs.sparkSession
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text")).where("doc_id is not null")
    bits = bloom.size_for(LINES_PER_DOC * docs.count())
    shared = spark.sparkContext.broadcast(bloom.build(picked.select("text"), bits, _line_hashes))
    suspects, _ = stage(picked.mapInArrow(_suspects(shared, bits), "key binary, digest binary, docs array<long>, least long, most long"), "suspect-lines")
    firsts = suspects.groupBy("key").agg(F.min("least").alias("first"), F.max("most").alias("last")).where("first < last").select("key", "first")
    lost = suspects.join(firsts, "key").select("digest", "first", F.explode("docs").alias("doc_id")).where("doc_id != first")
    return lost.groupBy("doc_id").agg(F.collect_set("digest").alias("drops"))


def _rewritten(text_at: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            texts, lines, dropped = [], [], []
            for text, drops in zip(batch.column(text_at).to_pylist(), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
                n, gone = (text or b"").count(b"\n") + 1, 0
                if drops:
                    bad = set(drops)
                    keep = [line for line, key in zip(text.split(b"\n"), line_keys(text), strict=True) if not key or xxhash.xxh3_128_digest(key) not in bad]
                    gone = n - len(keep)
                    text = b"\n".join(keep)
                texts.append(text)
                lines.append(n)
                dropped.append(gone)
            columns = batch.columns[:-1]
            columns[text_at] = pa.array(texts, pa.binary())
            arrays = [*columns, pa.array(lines, pa.int64()), pa.array(dropped, pa.int64())]
            yield pa.RecordBatch.from_arrays(arrays, names=[f"c{k}" for k in range(len(arrays))])

    return run


def dedup_lines(docs: DataFrame) -> DataFrame:
    """The columns of ``docs`` with each text's kept lines, then ``n_lines`` (before) and ``n_dropped``."""
    names = docs.columns
    text_at, id_at = names.index("text"), names.index("doc_id")
    plain = docs.toDF(*[f"c{k}" for k in range(len(names))])  # names of the caller's columns can't clash with ours
    plain = plain.withColumn(f"c{text_at}", F.col(f"c{text_at}").cast("string").cast("binary"))
    drops = repeated_lines(docs).select(F.col("doc_id").alias("drop_id"), "drops")
    with_id = plain.where(F.col(f"c{id_at}").isNotNull())
    joined = with_id.join(drops.hint("shuffle_hash"), F.col(f"c{id_at}").cast("long") == F.col("drop_id"), "left").drop("drop_id")
    rows = joined.unionByName(plain.where(F.col(f"c{id_at}").isNull()), allowMissingColumns=True)
    n = len(names)
    kinds = [f"c{k} {t}" for k, (_, t) in enumerate(plain.dtypes)] + [f"c{n} long", f"c{n + 1} long"]
    out = rows.mapInArrow(_rewritten(text_at), ", ".join(kinds)).withColumn(f"c{text_at}", F.col(f"c{text_at}").cast("string"))
    if "n_chars" in names:
        at = names.index("n_chars")
        out = out.withColumn(f"c{at}", F.when(F.col(f"c{n + 1}") > 0, F.length(f"c{text_at}").cast(plain.dtypes[at][1])).otherwise(F.col(f"c{at}")))
    return out.toDF(*names, "n_lines", "n_dropped")


def line_digest(docs: DataFrame) -> DataFrame:
    """``doc_id, n_lines, n_dropped, kept_sha256`` of every document."""
    kept = dedup_lines(docs.select("doc_id", "text"))
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


ORACLE = r"""
WITH lines AS (
    SELECT doc_id, unnest(parts) AS line, unnest(range(1, len(parts) + 1)) AS pos
    FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents)
), keyed AS (
    SELECT doc_id, pos, line,
        translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'),
                  'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
    FROM lines
), firsts AS (
    SELECT key, min(doc_id) AS first_doc FROM keyed WHERE length(key) >= 10 GROUP BY key HAVING min(doc_id) < max(doc_id)
), marked AS (
    SELECT k.doc_id, k.pos, k.line, f.key IS NOT NULL AND k.doc_id <> f.first_doc AS gone
    FROM keyed k LEFT JOIN firsts f ON k.key = f.key
)
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
    sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
