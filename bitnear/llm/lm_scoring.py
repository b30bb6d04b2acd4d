"""Language-model scores of whole texts, learned from all training documents.

Tokens are words with A-Z lower-cased, known by 64-bit hashes (two of a thousand million words share one with odds of
2 %), and one end per document.  A pair or triple is known by ``KEY_BITS`` bits of a hash of its words' hashes.

Every word counts, and every pair and triple seen ``LEAST`` times in training is kept, at any size: nothing of the model
is broadcast or collected.  Documents are staged in chunks of about ``CHUNK`` tokens.  A chunk asks the shards (ranges of
n-gram hashes, as many as the tokens need) for what its texts hold, in two rounds:

* its own training counts go out, the counts over all training documents come back;
* what follows a kept context is summed up; of the chunks that hold an n-gram, the one that its shard calls the owner
  reports it, so it counts once.

A key goes to its shard once per chunk, however often it occurs, so no hash is hot.  The trie of a chunk has the kept
n-grams of its texts with the counts and back-off weights of the whole model.

Score of a token: the n-gram model where it knows the context, else the smoothed unigram (count + 1) / (N + V + 1).

Edge cases: a null or empty text has the end token only; documents without doc_id train and count as not held out;
repeated rows are scored and counted each; with no training text every probability is that of V = N = 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bitnear.llm.common import release, rows_per_part, slices, stage
from bitnear.llm.ngram_trie import build

FOLDS, HELD_OUT = 7, 2
LEAST = 2
DISCOUNT = 0.75
CHUNK = 1_000_000
SHARD_TOKENS = 1_500_000
#: Bits of a pair's or triple's key; fewer would save shuffled bytes, and mix up more than one of 10^5 among 10^10.
KEY_BITS = 52
_MEMO_WORDS = 100_000


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > _MEMO_WORDS:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word) - (1 << 63)
        return h


_HASHES = _WordHashes()
#: Before each text; no word holds a blank.
START = xxhash.xxh3_64_intdigest(b" ") - (1 << 63)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == HELD_OUT, F.lit(False))


def token_hashes(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the tokens of all texts in a row, and where each text begins (one more entry than texts)."""
    words: list[bytes] = []
    begins = [0]
    for text in texts:
        if text:
            words += text.encode().lower().split()
        words.append(b"")
        begins.append(len(words))
    return np.fromiter(map(_HASHES.__getitem__, words), np.int64, len(words)), np.array(begins, np.int64)


def _packed(values: np.ndarray) -> bytes:
    """64-bit integers by byte planes, compressed."""
    raw = np.ascontiguousarray(values).view(np.uint8).reshape(-1, 8).T.tobytes()
    return len(raw).to_bytes(8, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def _unpacked(raw: bytes, kind=np.int64) -> np.ndarray:
    size = int.from_bytes(raw[:8], "little")
    if not size:
        return np.zeros(0, kind)
    planes = np.frombuffer(pa.decompress(raw[8:], size, codec="zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(planes.reshape(8, -1).T).reshape(-1).view(kind)


def _packed_keys(keys: np.ndarray) -> bytes:
    return _packed(np.diff(keys, prepend=np.uint64(0)))


def _unpacked_keys(raw: bytes) -> np.ndarray:
    return np.cumsum(_unpacked(raw, np.uint64), dtype=np.uint64)


_CHUNKS = "chunk long, n_train long, docs binary, trains binary, begins binary, words binary, tokens binary"


def _chunked(tokens: int):
    """Texts as numbers into the rising word hashes of their chunk, which has about so many tokens."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        number = (context.partitionId() if context else 0) << 32
        parts: list[tuple] = []

        def give() -> pa.RecordBatch:
            words, numbers = np.unique(np.concatenate([p[3] for p in parts]), return_inverse=True)
            lengths, trains = np.concatenate([p[2] for p in parts]), np.concatenate([p[1] for p in parts])
            docs = pa.concat_arrays([p[0] for p in parts])
            known = docs.is_valid().to_numpy(zero_copy_only=False).astype(np.int64)
            ids = np.concatenate([docs.fill_null(0).to_numpy(zero_copy_only=False), known])
            columns = [_packed(a.astype(np.int64)) for a in (ids, trains, np.concatenate([[0], np.cumsum(lengths)]), np.diff(words, prepend=0), numbers)]
            return pa.RecordBatch.from_pylist([dict(zip(("docs", "trains", "begins", "words", "tokens"), columns), chunk=number, n_train=int(lengths[trains].sum()))], pa.schema([("chunk", pa.int64()), ("n_train", pa.int64()), *((c, pa.binary()) for c in ("docs", "trains", "begins", "words", "tokens"))]))

        size = 0
        for batch in slices(batches, 64):
            found, begins = token_hashes(batch.column(1).to_pylist())
            parts.append((batch.column(0), batch.column(2).to_numpy(zero_copy_only=False).astype(bool), np.diff(begins), found))
            size += len(found)
            if size >= tokens:
                yield give()
                parts, size, number = [], 0, number + 1
        if parts:
            yield give()

    return run


def _mixed(a: np.ndarray, b: np.ndarray, order: int) -> np.ndarray:
    """Hashes of n-grams from those of their contexts and last words."""
    x = a.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) ^ (b.view(np.uint64) + np.uint64(0xD1B54A32D192ED03 * order & (1 << 64) - 1))
    for shift, factor in ((29, 0xBF58476D1CE4E5B9), (32, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def _numbered(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rising distinct values, and the number of each place's value among them.

    Places are sorted in the low bits of the values' own leading bits, which is much faster than an indirect sort; values
    that differ in the bits below only are told apart by a full sort, which hardly ever is needed.
    """
    n = len(values)
    if not n:
        return values, np.zeros(0, np.int64)
    mask = np.uint64((1 << max(1, n - 1).bit_length()) - 1)
    leading = values << np.uint64(64 - max(1, int(values.max()).bit_length()))
    at = (np.sort((leading & ~mask) | np.arange(n, dtype=np.uint64)) & mask).astype(np.int64)
    rising = values[at]
    if (rising[1:] < rising[:-1]).any():
        at = np.argsort(values)
        rising = values[at]
    fresh = np.ones(n, bool)
    np.not_equal(rising[1:], rising[:-1], out=fresh[1:])
    number = np.empty(n, np.int64)
    number[at] = np.cumsum(fresh) - 1
    return rising[fresh], number


class _Chunk:
    """The texts of a chunk and the n-grams in them.

    ``seq`` holds word numbers with a start before each text.  By order (1, 2, 3): ``ends``, the places in ``seq`` where
    an n-gram ends; ``keys``, its rising distinct hashes; ``of``, the key's number by place (-1: none).
    """

    def __init__(self, row: dict):
        ids = _unpacked(row["docs"])
        self.docs = pa.array(ids[: len(ids) // 2], mask=ids[len(ids) // 2 :] == 0)
        self.trains = _unpacked(row["trains"]).astype(bool)
        self.begins = _unpacked(row["begins"])
        words = np.concatenate([np.cumsum(_unpacked(row["words"])), [START]])
        self.starts = self.begins[:-1] + np.arange(len(self.trains))
        self.seq = np.insert(_unpacked(row["tokens"]), self.begins[:-1], len(words) - 1)
        self.is_start = np.zeros(len(self.seq), bool)
        self.is_start[self.starts] = True
        hashes = words[self.seq]
        one = _mixed(words, np.zeros(len(words), np.int64), 1)
        two = _mixed(hashes[:-1], hashes[1:], 2)
        three = _mixed(two[:-1].view(np.int64), hashes[2:], 3)
        rising, rank = _numbered(one)
        self.keys, self.of = [rising], [rank[self.seq]]
        for order, found in ((2, two), (3, three)):
            ends = np.arange(order - 1, len(self.seq))
            inside = np.ones(len(ends), bool)
            for back in range(order - 1):
                inside &= ~self.is_start[ends - back]
            keys, number = _numbered(found[inside] >> np.uint64(64 - KEY_BITS))
            of = np.full(len(self.seq), -1, np.int64)
            of[ends[inside]] = number
            self.keys.append(keys)
            self.of.append(of)

    def counts(self) -> list[np.ndarray]:
        """Occurrences of the keys in the chunk's training texts, by order."""
        counted = np.repeat(self.trains, np.diff(self.begins) + 1)
        out = []
        for keys, of in zip(self.keys, self.of, strict=True):
            at = counted & (of >= 0)
            out.append(np.bincount(of[at], minlength=len(keys)))
        return out

    def context_of(self, order: int) -> np.ndarray:
        """Number of the context (of the order below) by n-gram of this order."""
        at = np.flatnonzero(self.of[order - 1] >= 0)
        out = np.empty(len(self.keys[order - 1]), np.int64)
        out[self.of[order - 1][at]] = self.of[order - 2][at - 1]
        return out

    def last_of(self, order: int) -> np.ndarray:
        """Number of the n-gram without its first word."""
        at = np.flatnonzero(self.of[order - 1] >= 0)
        out = np.empty(len(self.keys[order - 1]), np.int64)
        out[self.of[order - 1][at]] = self.of[order - 2][at]
        return out


_ASKS = "shard long, chunk long, n int, keys binary, a binary, b binary, owned long"
_SAYS = "chunk long, round int, shard long, n int, a binary, b binary, owned long"
_LONG, _INT, _BYTES = pa.int64(), pa.int32(), pa.binary()


def _asks(chunk: int, order: int, keys: np.ndarray, a: np.ndarray, b: np.ndarray, shards: int, owned: int = 0) -> Iterator[tuple]:
    """One question per shard, that is a range of the order's keys; ``owned`` goes with the first."""
    top = keys >> np.uint64((64 if order == 1 else KEY_BITS) - 32)
    bounds = np.searchsorted(top * np.uint64(shards) >> np.uint64(32), np.arange(shards + 1, dtype=np.uint64))
    for s in np.flatnonzero(np.diff(bounds)).tolist():
        lo, hi = bounds[s], bounds[s + 1]
        yield s, chunk, order, _packed_keys(keys[lo:hi]), _packed(a[lo:hi]), _packed(b[lo:hi]), owned
        owned = 0
    if owned:
        nothing = _packed(np.zeros(0, np.int64))
        yield 0, chunk, order, nothing, nothing, nothing, owned


def _batch(rows: list[tuple], schema: str) -> pa.RecordBatch:
    names, kinds = zip(*[c.split() for c in schema.split(", ")], strict=True)
    columns = list(zip(*rows, strict=True)) if rows else [()] * len(names)
    types = {"long": _LONG, "int": _INT, "binary": _BYTES}
    return pa.RecordBatch.from_arrays([pa.array(c, types[k]) for c, k in zip(columns, kinds, strict=True)], list(names))


def _first_asks(shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        nothing = np.zeros(0, np.int64)
        for batch in slices(batches, 1):
            row = batch.to_pylist()[0]
            chunk = _Chunk(row)
            yield _batch([ask for k, (keys, n) in enumerate(zip(chunk.keys, chunk.counts(), strict=True)) for ask in _asks(row["chunk"], k + 1, keys, n, nothing, shards)], _ASKS)

    return run


def _answered(round_: int):
    """Sums of the asked keys over all chunks, in the order in which each chunk asked."""

    def run(asks: pa.Table) -> pa.Table:
        rows = sorted(asks.to_pylist(), key=lambda r: r["chunk"])
        lists = [_unpacked_keys(r["keys"]) for r in rows]
        found, number = _numbered(np.concatenate(lists))
        cuts = np.cumsum([len(k) for k in lists])[:-1]
        sums = [np.bincount(number, np.concatenate([_unpacked(r[c]) for r in rows]), len(found)).astype(np.int64) for c in ("a", "b")[:round_]]
        if round_ == 1:
            first = np.empty(len(found), np.int64)
            first[number[::-1]] = np.arange(len(number))[::-1]
            owner = np.zeros(len(number), np.int64)
            owner[first] = sums[0] >= LEAST
            sums = [sums[0][number], owner]
        else:
            sums = [x[number] for x in sums]
        said = [(r["chunk"], round_, r["shard"], r["n"], _packed(a), _packed(b), r["owned"]) for r, a, b in zip(rows, *(np.split(x, cuts) for x in sums), strict=True)]
        return pa.Table.from_batches([_batch(said, _SAYS)])

    return run


def _said(answers: pa.Table, round_: int) -> list[list[np.ndarray]]:
    """The two answers by order."""
    rows = sorted((r for r in answers.to_pylist() if r["round"] == round_), key=lambda r: r["shard"])
    return [[np.concatenate([np.zeros(0, np.int64), *(_unpacked(r[c]) for r in rows if r["n"] == order)]) for order in (1, 2, 3)] for c in ("a", "b")]


def _second_asks(shards: int):
    """What follows the words and pairs that can be a kept context, as far as this chunk has to report it."""

    def run(chunks: pa.Table, answers: pa.Table) -> pa.Table:
        row = chunks.to_pylist()[0]
        chunk = _Chunk(row)
        n, own = _said(answers, 1)
        start = _mixed(np.array([START]), np.zeros(1, np.int64), 1)[0]
        words = chunk.keys[0]
        owned = int((((own[0] > 0) | ((n[0] == 1) & (np.bincount(chunk.of[0][np.repeat(chunk.trains, np.diff(chunk.begins) + 1)], minlength=len(words)) == 1))) & (words != start)).sum())
        asks = []
        for order in (2, 3):
            mine = (n[order - 1] >= LEAST) & (own[order - 1] > 0)
            context, size = chunk.context_of(order)[mine], len(n[order - 2])
            wanted = n[order - 2] >= LEAST
            sums = np.bincount(context, n[order - 1][mine], size).astype(np.int64)[wanted]
            types = np.bincount(context, minlength=size)[wanted]
            asks += _asks(row["chunk"], order - 1, chunk.keys[order - 2][wanted], sums, types, shards, owned if order == 2 else 0)
        nothing = _packed(np.zeros(0, np.int64))
        return pa.Table.from_batches([_batch(asks or [(0, row["chunk"], 1, nothing, nothing, nothing, 0)], _ASKS)])

    return run


def _scored(n_tokens: int, n_words: int):
    names = ["doc_id", "n_tokens", "n_known", "base_score", "score"]

    def run(chunks: pa.Table, answers: pa.Table) -> pa.Table:
        chunk = _Chunk(chunks.to_pylist()[0])
        n, _ = _said(answers, 1)
        kept = [x >= LEAST for x in n]
        sums, types = _said(answers, 2)
        taken = [np.zeros(len(n[k])) for k in (0, 1)]
        for k in (0, 1):
            taken[k][kept[k]] = sums[k] - DISCOUNT * types[k]
        unigram = np.log10((n[0] + 1) / (n_tokens + n_words + 1))
        before, word, context, inner = chunk.context_of(2), chunk.last_of(2), chunk.context_of(3), chunk.last_of(3)
        kept[2] &= kept[1][context] & kept[1][inner]  # keys that two triples share may seem to occur more often than their pairs
        kept2, kept3 = np.flatnonzero(kept[1]), np.flatnonzero(kept[2])
        size = len(n[0])
        codes, rising = _sorted_places(before[kept2] * size + word[kept2])
        place = np.full(len(n[1]), -1, np.int64)
        place[kept2[rising]] = np.arange(len(kept2))
        trie = build(size, n[0], unigram, (codes, n[1][kept2[rising]]), (place[context[kept3]], place[inner[kept3]], n[2][kept3]), taken[0], taken[1][kept2[rising]], DISCOUNT)
        words = chunk.of[0][~chunk.is_start]
        pairs, triples = trie.score(before, word, unigram, context, inner, kept[1], kept[2])
        at, deep = chunk.of[1][~chunk.is_start], chunk.of[2][~chunk.is_start]
        scores = pairs[at]
        scores[deep >= 0] = triples[deep[deep >= 0]]
        sums_of = lambda v: pa.array(np.add.reduceat(v, chunk.begins[:-1]))
        columns = [chunk.docs, pa.array(np.diff(chunk.begins)), sums_of((n[0][words] > 0).astype(np.int64)), sums_of(unigram[words]), sums_of(scores)]
        return pa.Table.from_arrays(columns, names)

    return run


def _sorted_places(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values, rising, and the place of each."""
    rising, number = _numbered(values.astype(np.uint64))
    at = np.empty(len(values), np.int64)
    at[number] = np.arange(len(values))
    return rising.astype(np.int64), at


def score_documents(docs: DataFrame, trains: Column) -> DataFrame:
    """``doc_id, n_tokens, n_known, train_tokens, base_score, score`` of every whole text.

    ``score`` is the log10 probability under the model of the documents for which ``trains`` holds.
    """
    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), trains.alias("trains"))
    chunks, _ = stage(picked.mapInArrow(_chunked(CHUNK), _CHUNKS), "chunks")
    n_tokens = int(chunks.agg(F.coalesce(F.sum("n_train"), F.lit(0))).first()[0])
    shards = rows_per_part(n_tokens, SHARD_TOKENS)
    first, _ = stage(chunks.mapInArrow(_first_asks(shards), _ASKS).groupBy("shard", "n").applyInArrow(_answered(1), _SAYS), "counts")
    release(docs.sparkSession)  # the questions are the largest shuffle by far
    asks = chunks.groupBy("chunk").cogroup(first.groupBy("chunk")).applyInArrow(_second_asks(shards), _ASKS)
    second, _ = stage(asks.groupBy("shard", "n").applyInArrow(_answered(2), _SAYS), "contexts")
    del asks
    release(docs.sparkSession)
    n_words = int(second.agg(F.coalesce(F.sum("owned"), F.lit(0))).first()[0])
    said = first.unionByName(second).groupBy("chunk")
    scored = chunks.groupBy("chunk").cogroup(said).applyInArrow(_scored(n_tokens, n_words), "doc_id long, n_tokens long, n_known long, base_score double, score double")
    return scored.withColumn("train_tokens", F.lit(n_tokens).cast("long"))


def score_digest(docs: DataFrame) -> DataFrame:
    """Learns from documents outside the held-out fold and scores all."""
    scored = score_documents(docs, ~held_out(F.col("doc_id")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
