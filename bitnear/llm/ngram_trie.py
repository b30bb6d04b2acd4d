"""A back-off n-gram model in a trie of Elias-Fano levels.

Level 2 holds, per word, its kept successors; level 3, per kept word pair, its kept successors.  The successors of all
nodes of a level form one rising sequence (node number times span, plus word), coded by Elias and Fano: low bits
packed, high bits in unary.  Pointers from nodes to their ranges are a second such sequence.  A word of level 3 is
written relative to its context: as its rank among the successors of the word before it, which level 2 has in any case.
Probabilities and back-off weights are 16-bit codes on one fixed grid.
"""

from __future__ import annotations

import numpy as np

_ONE = np.uint64(1)


class EliasFano:
    """A rising sequence of integers below ``universe``; equal neighbours are allowed."""

    def __init__(self, arrays: dict[str, np.ndarray], n: int, low_bits: int):
        self.arrays, self.n, self.low_bits = arrays, n, low_bits
        words = arrays["high"]
        ones = np.bitwise_count(words).astype(np.int64)
        self.ones_before = np.concatenate([[0], np.cumsum(ones)])
        self.zeros_before = np.arange(len(words) + 1) * 64 - self.ones_before

    @classmethod
    def of(cls, values: np.ndarray, universe: int) -> "EliasFano":
        n = len(values)
        low_bits = max(0, int(np.floor(np.log2(max(1, universe) / max(1, n)))))
        values = values.astype(np.uint64)
        high = (values >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        size = n + (universe >> low_bits) + 2
        bits = np.zeros(-(-size // 64) * 64, np.uint8)
        bits[high] = 1
        packed = np.packbits(bits, bitorder="little").view(np.uint64)
        low = np.zeros(n * low_bits // 64 + 2, np.uint64)
        if low_bits:
            at = np.arange(n, dtype=np.uint64) * np.uint64(low_bits)
            part = values & ((_ONE << np.uint64(low_bits)) - _ONE)
            word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            np.bitwise_or.at(low, word, part << shift)
            over = shift + np.uint64(low_bits) > np.uint64(64)
            np.bitwise_or.at(low, word[over] + 1, part[over] >> (np.uint64(64) - shift[over]))
        return cls({"high": packed, "low": low}, n, low_bits)

    def _select(self, k: np.ndarray, zeros: bool) -> np.ndarray:
        """Place of the k-th (from 0) zero or one among the high bits."""
        before = self.zeros_before if zeros else self.ones_before
        word = np.searchsorted(before, k, side="right") - 1
        left = k - before[word]
        bits = self.arrays["high"][word]
        bits = ~bits if zeros else bits
        place = np.zeros(len(k), np.int64)
        for width in (32, 16, 8, 4, 2, 1):
            half = (bits >> place.astype(np.uint64)) & np.uint64((1 << width) - 1)
            count = np.bitwise_count(half).astype(np.int64)
            beyond = left >= count
            left = np.where(beyond, left - count, left)
            place = np.where(beyond, place + width, place)
        return word * 64 + place

    def _low(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        at = i.astype(np.uint64) * np.uint64(self.low_bits)
        word, shift = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
        low = self.arrays["low"]
        part = low[word] >> shift
        part |= np.where(shift > 0, low[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return part & ((_ONE << np.uint64(self.low_bits)) - _ONE)

    def access(self, i: np.ndarray) -> np.ndarray:
        """Values at the places i."""
        high = (self._select(i, zeros=False) - i).astype(np.uint64)
        return ((high << np.uint64(self.low_bits)) | self._low(i)).astype(np.int64)

    def find(self, values: np.ndarray) -> np.ndarray:
        """Place of each value, -1 where it doesn't occur: search of the successor in the value's bucket."""
        if not self.n or not len(values):
            return np.full(len(values), -1, np.int64)
        values = values.astype(np.uint64)
        bucket = (values >> np.uint64(self.low_bits)).astype(np.int64)
        low = values & ((_ONE << np.uint64(self.low_bits)) - _ONE)
        begin = np.where(bucket > 0, self._select(np.maximum(bucket - 1, 0), zeros=True) - bucket + 1, 0)
        end = self._select(bucket, zeros=True) - bucket
        lo, hi = begin.copy(), end.copy()
        open_ = np.flatnonzero(lo < hi)
        while len(open_):
            mid = (lo[open_] + hi[open_]) >> 1
            less = self._low(mid) < low[open_]
            lo[open_] = np.where(less, mid + 1, lo[open_])
            hi[open_] = np.where(less, hi[open_], mid)
            open_ = open_[lo[open_] < hi[open_]]
        hit = (lo < end) & (self._low(np.minimum(lo, self.n - 1)) == low)
        return np.where(hit, lo, -1)


#: log10 units in a step of the 16-bit codes; they reach down to -16.
_STEP = 16 / 65535


def _codes(values: np.ndarray) -> np.ndarray:
    """16-bit codes on one fixed grid: the same n-gram has the same code in every trie."""
    return np.rint(np.clip(-values / _STEP, 0, 65535)).astype(np.uint16)


class NgramTrie:
    """Levels of a model over n-gram words 0..n_words-1; see :func:`build` for the probabilities."""

    def __init__(self, meta: dict, arrays: dict[str, np.ndarray]):
        self.meta, self.arrays = meta, arrays

        def sequence(name: str) -> EliasFano:
            n, low_bits = meta["sequences"][name]
            return EliasFano({"high": arrays[f"{name}.high"], "low": arrays[f"{name}.low"]}, n, low_bits)

        self.words2, self.begin2, self.words3, self.begin3 = map(sequence, ("words2", "begin2", "words3", "begin3"))
        self.n_words, self.span3 = meta["n_words"], meta["span3"]

    def _value(self, name: str, at: np.ndarray) -> np.ndarray:
        return self.arrays[f"{name}.code"][at] * -_STEP

    def score(
        self, before: np.ndarray, word: np.ndarray, unigram: np.ndarray, context: np.ndarray, inner: np.ndarray,
        pairs_kept: np.ndarray | None = None, triples_kept: np.ndarray | None = None,
    ) -> tuple[np.ndarray, np.ndarray]:
        """log10 probabilities of the last words of pairs and of triples.

        ``before`` and ``word``: n-gram words of each pair; ``unigram``: log10 probability of each word without context;
        ``context`` and ``inner``: which pairs are the first two and the last two words of each triple.  ``pairs_kept``
        and ``triples_kept`` are false for n-grams known not to be in the trie, which are not searched for.
        """
        asked = np.arange(len(before)) if pairs_kept is None else np.flatnonzero(pairs_kept)
        place = np.full(len(before), -1, np.int64)
        place[asked] = self.words2.find(before[asked] * self.n_words + word[asked])
        two = self._value("backoff1", before) + unigram[word]
        known = asked[place[asked] >= 0]
        two[known] = self._value("prob2", place[known])
        rank = np.full(len(place), -1, np.int64)
        rank[known] = place[known] - self.begin2.access(np.arange(self.n_words))[before[known]]
        three = two[inner]
        deep = np.flatnonzero(place[context] >= 0)
        three[deep] += self._value("backoff2", place[context[deep]])
        deep = deep[rank[inner[deep]] >= 0]
        if triples_kept is not None:
            deep = deep[triples_kept[deep]]
        triple = self.words3.find(place[context[deep]] * self.span3 + rank[inner[deep]])
        hit = triple >= 0
        three[deep[hit]] = self._value("prob3", triple[hit])
        return two, three


def build(n_words: int, context_count: np.ndarray, unigram: np.ndarray, pairs: tuple[np.ndarray, np.ndarray], triples: tuple[np.ndarray, np.ndarray, np.ndarray], taken1: np.ndarray, taken2: np.ndarray, discount: float = 0.75) -> NgramTrie:
    """Interpolated absolute discounting over kept n-grams.

    ``context_count[w]``: tokens that follow word w in training; ``unigram[w]``: log10 probability without context.
    ``pairs``: rising codes ``before * n_words + word`` and counts.  ``triples``: places in ``pairs`` of the first two
    words and of the last two, and counts.  ``taken1`` and ``taken2``: discounted counts of all kept successors of each
    word and each pair in the whole model, of which the trie may hold a part.  A context's back-off weight is all that
    its kept successors leave, so n-grams that were not kept weigh as if unseen.
    """
    codes2, counts2 = pairs
    context, inner, counts3 = triples
    before, word = codes2 // n_words, codes2 % n_words
    share2 = np.maximum(counts2 - discount, 0) / np.maximum(1, context_count[before])
    backoff1 = np.clip(1 - taken1 / np.maximum(1, context_count), 1e-9, 1)
    prob2 = share2 + backoff1[before] * 10.0 ** unigram[word]
    begin2 = np.searchsorted(before, np.arange(n_words + 1))
    share3 = np.maximum(counts3 - discount, 0) / np.maximum(1, counts2[context])
    backoff2 = np.clip(1 - taken2 / np.maximum(1, counts2), 1e-9, 1)
    prob3 = share3 + backoff2[context] * prob2[inner]
    span3 = max(1, int(np.diff(begin2).max())) if n_words else 1
    codes3 = context * span3 + inner - begin2[before[inner]]
    rising = np.argsort(codes3)
    context, codes3, prob3 = context[rising], codes3[rising], prob3[rising]
    arrays, sequences = {}, {}
    for name, values, universe in (
        ("words2", codes2, n_words * n_words), ("begin2", begin2, len(codes2) + 1),
        ("words3", codes3, len(codes2) * span3), ("begin3", np.searchsorted(context, np.arange(len(codes2) + 1)), len(codes3) + 1),
    ):
        ef = EliasFano.of(values, max(1, universe))
        sequences[name] = [ef.n, ef.low_bits]
        arrays |= {f"{name}.{k}": a for k, a in ef.arrays.items()}
    for name, values in (("prob2", np.log10(prob2)), ("backoff1", np.log10(backoff1)), ("prob3", np.log10(prob3)), ("backoff2", np.log10(backoff2))):
        arrays[f"{name}.code"] = _codes(values)
    return NgramTrie({"n_words": n_words, "span3": span3, "sequences": sequences}, arrays)
