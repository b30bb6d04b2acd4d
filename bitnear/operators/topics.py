"""Topic mixtures of documents by variational inference over all documents, in arrays.

A topic is a Dirichlet over the vocabulary, a document's mixture one over the topics.  A pass updates the mixtures of
every document and adds up expected counts of words by topic; the driver makes the topics of the next pass from their
sum, whose size is vocabulary x topics.  A document's mixture begins flat in each pass, so results do not depend on
where a document lies.  The texts are read twice (vocabulary, counts); passes read the counts alone.

Rows of the word matrix and mixtures are only used up to a factor that cancels, so both are scaled to a largest entry
of 1 and fit in 32 bits.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.ml.clustering import LDA
from pyspark.ml.feature import StopWordsRemover
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from bitnear.sources.staging import staged

#: Updates of a mixture in a pass of the fit; mean change of a document's weights at which the last inference ends, and its most updates.
FIT_UPDATES, SETTLED, MOST_UPDATES = 10, 1e-3, 1000
#: Documents updated together, documents whose counts are added by one product, words a task counts before it sends them.
TOGETHER, ADDED, _WORDS_HELD = 8, 512, 200_000
_WORD = re.compile("[a-z0-9]+").findall


def exp_digamma(x: np.ndarray, scaled: bool = False) -> np.ndarray:
    """exp(digamma(x)) for x > 0: four steps up, then the series of exp(digamma) about x - 1/2.

    ``scaled`` divides each row by about its largest entry, before small weights could vanish.
    """
    y = x + x.dtype.type(3.5)
    inverse = 1 / (y * y)
    up = x * (x + 3)  # (x)(x+3); (x+1)(x+2) = up + 2
    steps = (2 * x + 3) * (1 / up + 1 / (up + 2))
    if scaled:
        steps -= steps.min(axis=1, keepdims=True)
        np.minimum(steps, 80, out=steps)
    return y * (1 + inverse * (1 / 24 - inverse * (37 / 5760))) * np.exp(-steps)


def word_matrix(weights: np.ndarray) -> np.ndarray:
    """Per word the exponents of expected log probabilities by topic, scaled to a largest entry of 1; weights are words x topics."""
    found = exp_digamma(weights) / exp_digamma(weights.sum(axis=0))
    return np.ascontiguousarray(found / np.maximum(found.max(axis=1, keepdims=True), 1e-300), np.float32)


def mixtures(matrix: np.ndarray, words: list[np.ndarray], counts: list[np.ndarray], alpha: float, updates: int, settled: float | None) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Dirichlet weights of the documents, their scaled exponents, and per document counts over the words' expectations.

    A document ends after ``updates``, or before when its weights change by at most ``settled`` in the mean.  A topic
    whose exponent has become 0 stays 0, so its column is not looked at again.
    """
    held = [matrix[w] for w in words]
    weights = np.ones((len(words), matrix.shape[1]), np.float32)
    theta, tiny, alpha = np.ones_like(weights), np.float32(1e-30), np.float32(alpha)
    ratios, live = [c / (b.sum(axis=1) + tiny) for b, c in zip(held, counts)], [slice(None)] * len(words)
    out, left = np.empty_like(weights), list(range(len(words)))
    for step in range(1, updates + 1):
        new = np.zeros_like(weights)
        for at, d in enumerate(left):
            new[at, live[d]] = ratios[d] @ held[d]
        new *= theta
        new += alpha
        done = np.abs(new - weights).mean(axis=1) <= settled if settled is not None else np.zeros(len(left), bool)
        weights, theta = new, exp_digamma(new, scaled=True)
        theta[theta < tiny] = 0  # lesser numbers of 32 bits are slow, and as good as none
        for at, d in enumerate(left):
            if step % 5 == 0 and np.count_nonzero(theta[at]) < 0.6 * held[d].shape[1]:
                live[d] = np.flatnonzero(theta[at])
                held[d] = matrix[words[d][:, None], live[d]]
            ratios[d] = counts[d] / (held[d] @ theta[at, live[d]] + tiny)
        if done.any():
            out[[d for d, x in zip(left, done) if x]] = weights[done]
            left, weights, theta = [d for d, x in zip(left, done) if not x], weights[~done], theta[~done]
            if not left:
                break
    out[left] = weights
    return out, theta, ratios


def _split(batch: pa.RecordBatch) -> tuple[list[np.ndarray], list[np.ndarray]]:
    words, counts = batch.column("words"), batch.column("counts")
    cuts = words.offsets.to_numpy()
    at, n = words.values.to_numpy(), counts.values.to_numpy().astype(np.float32)
    return [at[a:b] for a, b in zip(cuts, cuts[1:])], [n[a:b] for a, b in zip(cuts, cuts[1:])]


def _counted_words(stop: frozenset[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def sent(found: Counter) -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"word": pa.array(list(found), pa.string()), "n": pa.array(list(found.values()), pa.int64())})

        found: Counter = Counter()
        for batch in batches:
            for text in batch.column("text").to_pylist():
                found.update(_WORD(text.lower()))
                if len(found) >= _WORDS_HELD:
                    yield sent(Counter({w: n for w, n in found.items() if w not in stop}))
                    found = Counter()
        yield sent(Counter({w: n for w, n in found.items() if w not in stop}))

    return run


def _counted_texts(place: dict[str, int], schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words, counts = [], []
            for text in batch.column("text").to_pylist():
                found = sorted((place[w], n) for w, n in Counter(_WORD(text.lower())).items() if w in place)
                words.append([w for w, _ in found])
                counts.append([n for _, n in found])
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(words, pa.list_(pa.int32())), pa.array(counts, pa.list_(pa.int32()))], schema=schema)

    return run


def _expected_counts(matrix, alpha: float, block_words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = matrix.value
        total, seen = np.zeros(b.shape), False
        for batch in batches:
            words, counts = _split(batch)
            for lo in range(0, len(words), ADDED):
                some = [d for d in range(lo, min(lo + ADDED, len(words))) if len(words[d])]
                ratio, theta = np.zeros((len(some), len(b)), np.float32), np.zeros((len(some), b.shape[1]), np.float32)
                for at in range(0, len(some), TOGETHER):
                    of = some[at : at + TOGETHER]
                    _, theta[at : at + len(of)], ratios = mixtures(b, [words[d] for d in of], [counts[d] for d in of], alpha, FIT_UPDATES, None)
                    for k, d in enumerate(of):
                        ratio[at + k, words[d]] = ratios[k]
                total += ratio.T @ theta
                seen = seen or bool(some)
        if seen:
            total *= b
            lows = range(0, len(b), block_words)
            parts = [total[lo : lo + block_words].astype(np.float32).tobytes() for lo in lows]
            yield pa.RecordBatch.from_pydict({"block": pa.array(range(len(parts)), pa.int32()), "counts": pa.array(parts, pa.binary())})

    return run


def _added(table: pa.Table) -> pa.Table:
    total = np.sum([np.frombuffer(x, np.float32) for x in table.column("counts").to_pylist()], axis=0, dtype=np.float64)
    return pa.table({"block": table.column("block").slice(0, 1), "counts": pa.array([total.tobytes()], pa.binary())})


def _inferred(matrix, alpha: float, schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = matrix.value
        for batch in batches:
            words, counts = _split(batch)
            out = np.zeros((len(words), b.shape[1]))
            some = [d for d in range(len(words)) if len(words[d])]
            for lo in range(0, len(some), TOGETHER):
                of = some[lo : lo + TOGETHER]
                found = mixtures(b, [words[d] for d in of], [counts[d] for d in of], alpha, MOST_UPDATES, SETTLED)[0].astype(float)
                out[of] = found / found.sum(axis=1, keepdims=True)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(words) + 1, dtype=np.int32) * b.shape[1]), pa.array(out.reshape(-1)))
            yield pa.RecordBatch.from_arrays([batch.column("id"), lists], schema=schema)

    return run


class ArrayLDA(LDA):
    """The library's estimator and parameters with a fit of its own: every pass takes every row ``id, words, counts`` once.

    The library's fit draws rows with replacement and moves topics by a hundredth part of what it counted; here a pass
    replaces them.
    """

    def _fit(self, dataset: DataFrame) -> "ArrayModel":
        spark = dataset.sparkSession
        topics, size = self.getK(), dataset.agg(F.max(F.array_max("words"))).first()[0]
        if size is None:
            return ArrayModel(np.zeros((0, topics), np.float32), 1.0 / topics)
        alpha = eta = 1.0 / topics
        weights = np.random.default_rng(self.getSeed()).gamma(100.0, 0.01, (size + 1, topics))
        block_words = -(-len(weights) // 16)
        tasks = spark.sparkContext.defaultParallelism  # each sends words x topics numbers in a pass, so they do not grow with the table
        for _ in range(self.getMaxIter()):
            matrix = spark.sparkContext.broadcast(word_matrix(weights))
            sums = dataset.coalesce(tasks).mapInArrow(_expected_counts(matrix, alpha, block_words), "block int, counts binary")
            found = sums.groupBy("block").applyInArrow(_added, "block int, counts binary").collect()
            matrix.destroy()
            for row in found:
                lo = row["block"] * block_words
                part = np.frombuffer(row["counts"], np.float64).reshape(-1, topics)
                weights[lo : lo + len(part)] = eta + part
        return ArrayModel(word_matrix(weights), alpha)


@dataclass(frozen=True)
class ArrayModel:
    matrix: np.ndarray
    alpha: float

    def transform(self, counted: DataFrame) -> DataFrame:
        """``id, vec``: mixtures inferred until they are settled."""
        spark = counted.sparkSession
        schema = spark.createDataFrame([], f"id {counted.schema['id'].dataType.simpleString()}, vec array<double>").schema
        return counted.select("id", "words", "counts").mapInArrow(_inferred(spark.sparkContext.broadcast(self.matrix), self.alpha, to_arrow_schema(schema)), schema)


def topic_vectors(df: DataFrame, id_col: str, text_col: str, topics: int, vocabulary: int = 5000, iterations: int = 10, seed: int = 1) -> DataFrame:
    """``id, vec``: topic mixtures of documents after removal of stop words; each iteration fits on all documents.

    The vocabulary is the most frequent words (ties by word).  A null text gives no row, one without such words zeros.
    """
    spark = df.sparkSession
    stop = frozenset(StopWordsRemover.loadDefaultStopWords("english"))
    texts = df.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    heard = texts.select("text").mapInArrow(_counted_words(stop), "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    place = {row["word"]: k for k, row in enumerate(heard.orderBy(F.desc("n"), "word").limit(vocabulary).collect())}
    schema = spark.createDataFrame([], f"id {texts.schema['id'].dataType.simpleString()}, words array<int>, counts array<int>").schema
    counted = texts.mapInArrow(_counted_texts(place, to_arrow_schema(schema)), schema)
    counted = staged(counted.repartition(4 * spark.sparkContext.defaultParallelism), "word-counts")
    return ArrayLDA(k=topics, maxIter=iterations, seed=seed, optimizer="online", subsamplingRate=1.0).fit(counted).transform(counted)
