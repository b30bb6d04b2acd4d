"""Language identification by prediction by partial matching with frozen statistics.

Each language has a tree of byte contexts of up to ``ORDER`` bytes.  A context predicts the bytes seen after it from
their counts; the rest of its probability is the escape, number of distinct bytes over number of bytes plus distinct
ones, which goes to the bytes not seen there in the shares that the next shorter context gives them (seen bytes are
excluded, so every context's probabilities sum to one and code lengths are exact).  The shortest context escapes to
the uniform distribution.  A text's language is the one whose frozen tree codes it in the fewest bits.

All trees are laid over the union of their contexts, and each (context, byte) has its code length in every language
ready in a table: scoring walks contexts for all bytes of many texts at once.

The trees are fitted on a bounded sample: of the ``MOST_LANGUAGES`` languages with the most labels, the ``SAMPLE_DOCS``
different labelled documents with the smallest hashed id among those of at most ``SAMPLE_CHARS`` characters.  Repeated
rows count once, so never more than ``MOST_LANGUAGES * SAMPLE_DOCS`` texts reach the driver.  Contexts seen fewer than
``LEAST_SEEN`` times in every language are left out.  Scoring reads whole texts and nothing but texts.

Edge cases: a null text or one without any letter is ``und`` with score 0; so is every text if nothing was learned;
documents with a null doc_id count as held out (they have no remainder); ties go to the language that sorts first.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from bitnear.llm.common import slices

ORDER = 3
SAMPLE_DOCS = 200
SAMPLE_CHARS = 65_536
MOST_LANGUAGES = 32
LEAST_SEEN = 8
FOLDS = 5
UNKNOWN = "und"
_PAD = 0xFF  # no byte of UTF-8
_BLOCK = 1 << 19
_LETTER = re.compile(rb"[A-Za-z]").search


def _bytes(text: str) -> bytes:
    return text.encode().lower()


class ContextTrees:
    """The trees of all languages over shared contexts: ``child[context, symbol]`` and ``bits[context, symbol, language]``."""

    def __init__(self, samples: dict[str, list[str]], order: int = ORDER, least_seen: int = LEAST_SEEN):
        self.languages, self.order = sorted(samples), order
        blobs = {name: np.frombuffer(bytes([_PAD]) * order + b"".join(_bytes(t) + bytes([_PAD]) * order for t in texts), np.uint8) for name, texts in samples.items()}
        seen = np.zeros(256, np.int64)
        for blob in blobs.values():
            seen += np.bincount(blob, minlength=256)
        seen[_PAD] = 0
        known = np.flatnonzero(seen)
        self.symbol = np.full(256, len(known), np.uint8)  # bytes never seen share one symbol
        self.symbol[known] = np.arange(len(known))
        self.symbol[_PAD] = len(known) + 1
        n_sym = self.n_symbols = len(known) + 1
        base = n_sym + 1  # with the pad
        streams = {name: self.symbol[blob].astype(np.int64) for name, blob in blobs.items()}
        levels = [np.zeros(1, np.int64)]  # contexts of each length as numbers, nearest byte last
        for d in range(1, order + 1):
            kept = []
            for s in streams.values():
                code, n = np.zeros(max(0, len(s) - d), np.int64), max(0, len(s) - d)
                for k in range(d):
                    code = code * base + s[k : k + n]
                inside = s[d:] < n_sym
                for k in range(d):
                    inside &= s[k : k + n] < n_sym
                found, counts = np.unique(code[inside], return_counts=True)
                kept.append(found[counts >= least_seen])
            level = np.unique(np.concatenate(kept)) if kept else np.zeros(0, np.int64)
            levels.append(level[np.isin(level % base ** (d - 1), levels[-1])])  # the shorter context is there too
        begins = np.concatenate([[0], np.cumsum([len(x) for x in levels])])
        n_nodes = int(begins[-1])
        self.child = np.full((n_nodes + 1, n_sym + 1), n_nodes, np.int32)  # row n_nodes: nowhere
        parent = np.zeros(n_nodes, np.int64)
        for d in range(1, order + 1):
            shorter = begins[d - 1] + np.searchsorted(levels[d - 1], levels[d] % base ** (d - 1))
            parent[begins[d] : begins[d + 1]] = shorter
            self.child[shorter, levels[d] // base ** (d - 1)] = np.arange(begins[d], begins[d + 1])
        self.bits = np.zeros((n_nodes, n_sym + 1, len(self.languages)), np.float32)
        for k, name in enumerate(self.languages):
            counts = np.zeros((n_nodes, n_sym), np.int64)
            s = streams[name]
            for d in range(order + 1):
                n = max(0, len(s) - d)
                code = np.zeros(n, np.int64)
                for j in range(d):
                    code = code * base + s[j : j + n]
                at = np.minimum(np.searchsorted(levels[d], code), max(0, len(levels[d]) - 1))
                ok = (s[d:] < n_sym) & (levels[d][at] == code) if len(levels[d]) else np.zeros(n, bool)
                np.add.at(counts, (begins[d] + at[ok], s[d:][ok]), 1)
            prob = np.zeros((n_nodes, n_sym))
            for d in range(order + 1):
                lo, hi = begins[d], begins[d + 1]
                lower = prob[parent[lo:hi]] if d else np.full((1, n_sym), 1 / n_sym)
                c = counts[lo:hi]
                total, distinct = c.sum(axis=1, keepdims=True), (c > 0).sum(axis=1, keepdims=True)
                escape = np.where(total > 0, distinct / np.maximum(1, total + distinct), 1.0)
                left = np.where(c > 0, 0.0, lower)
                rest = left.sum(axis=1, keepdims=True)
                escape = np.where(rest > 0, escape, 0.0)
                prob[lo:hi] = (1 - escape) * c / np.maximum(1, total) + escape * left / np.where(rest > 0, rest, 1.0)
            self.bits[:, :n_sym, k] = -np.log2(np.maximum(prob, 1e-30))

    def code_lengths(self, texts: list[bytes]) -> np.ndarray:
        """Bits of each text in each language."""
        pad = bytes([_PAD]) * self.order
        symbols = self.symbol[np.frombuffer(pad + b"".join(t + pad for t in texts), np.uint8)]
        begins = self.order + np.concatenate([[0], np.cumsum([len(t) + self.order for t in texts])])[:-1].astype(np.int64)
        ends = begins + np.array([len(t) for t in texts], np.int64)
        out = np.zeros((len(texts), len(self.languages)))
        nowhere = len(self.child) - 1
        for lo in range(self.order, len(symbols), _BLOCK):
            hi = min(len(symbols), lo + _BLOCK)
            node = np.zeros(hi - lo, np.int32)
            walk = node
            for d in range(1, self.order + 1):
                walk = self.child[walk, symbols[lo - d : hi - d]]
                node = np.where(walk < nowhere, walk, node)
            running = np.zeros((hi - lo + 1, len(self.languages)))
            np.cumsum(self.bits[node, symbols[lo:hi]], axis=0, dtype=np.float64, out=running[1:])
            a, b = np.clip(begins, lo, hi) - lo, np.clip(ends, lo, hi) - lo
            out += running[b] - running[a]
        return out


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id as text, modulo the number of folds."""
    return F.crc32(doc_id.cast("string").cast("binary")) % folds


def sample(docs: DataFrame, sample_docs: int = SAMPLE_DOCS, sample_chars: int = SAMPLE_CHARS, most_languages: int = MOST_LANGUAGES) -> DataFrame:
    """``lang, text`` of the labelled documents outside the held-out fold to learn from, a bounded number."""
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    labelled = picked.where(F.col("lang").isNotNull() & (fold(F.col("doc_id"), FOLDS) != 0))
    common = labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(most_languages).select("lang")
    usable = labelled.join(F.broadcast(common), "lang", "left_semi").where(F.length("text") <= sample_chars).withColumn("print", F.xxhash64("text"))
    order = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id", "print")
    key = ["lang", "doc_id", "print"]
    chosen = usable.select(*key).withColumn("nth", F.dense_rank().over(order)).where(F.col("nth") <= sample_docs).select(*key).distinct()
    small = docs.sparkSession.createDataFrame(chosen.collect(), chosen.schema)  # sample_docs a language
    return usable.join(F.broadcast(small), key, "left_semi").groupBy(*key).agg(F.min("text").alias("text")).select("lang", "text")


def fit(docs: DataFrame, **bounds: int) -> ContextTrees:
    """Trees from the sample; ``bounds`` are those of :func:`sample`."""
    samples: dict[str, list[str]] = {}
    for row in sample(docs, **bounds).collect():
        samples.setdefault(row["lang"], []).append(row["text"])
    return ContextTrees({name: sorted(texts) for name, texts in samples.items()})


def _has_letter(text: str, raw: bytes) -> bool:
    return bool(_LETTER(raw)) or (not text.isascii() and any(map(str.isalpha, text)))


def predict(trees: ContextTrees, texts: list[str | None]) -> tuple[list[str], list[float]]:
    """Language and its share of the probability among the learned ones, of each text."""
    names, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
    if not trees.languages:
        return names, scores
    raw = [_bytes(t) if t else b"" for t in texts]
    at = [k for k, t in enumerate(texts) if t and _has_letter(t, raw[k])]
    if at:
        bits = trees.code_lengths([raw[k] for k in at])
        best = bits.argmin(axis=1)
        share = 1 / np.exp2(np.maximum(bits.min(axis=1, keepdims=True) - bits, -1000.0)).sum(axis=1)
        for k, b, s in zip(at, best.tolist(), share.tolist(), strict=True):
            names[k], scores[k] = trees.languages[b], s
    return names, scores


def identify(docs: DataFrame, trees: ContextTrees | None = None) -> DataFrame:
    """The columns of ``docs``, then ``lang_pred`` and ``score``."""
    trees = trees or fit(docs)
    shared = docs.sparkSession.sparkContext.broadcast(trees)
    names = docs.columns
    at, n = names.index("text"), len(names)
    plain = docs.toDF(*[f"c{k}" for k in range(n)])  # the caller's names can't clash with ours

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 128):
            found, scores = predict(shared.value, batch.column(at).to_pylist())
            arrays = [*batch.columns, pa.array(found, pa.string()), pa.array(scores, pa.float64())]
            yield pa.RecordBatch.from_arrays(arrays, names=[f"c{k}" for k in range(n + 2)])

    schema = T.StructType([*plain.schema.fields, T.StructField(f"c{n}", T.StringType()), T.StructField(f"c{n + 1}", T.DoubleType())])
    return plain.mapInArrow(run, schema).toDF(*names, "lang_pred", "score")


def language_digest(docs: DataFrame) -> DataFrame:
    """``doc_id, held_out, lang_pred, score`` of every document."""
    found = identify(docs.select("doc_id", F.col("text").cast("string").alias("text")), fit(docs))
    return found.select("doc_id", F.coalesce(fold(F.col("doc_id"), FOLDS) == 0, F.lit(True)).alias("held_out"), "lang_pred", "score")
