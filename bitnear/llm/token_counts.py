"""Token counts of whole texts under a unigram tokenizer, by dynamic programming shared in a trie of pre-tokens.

A text's pre-tokens are its white-space words, each with the word mark in front.  The best segmentation of a pre-token
is found by forward scores: the score of a prefix is the best score of a shorter prefix plus that of a piece which
leads from one to the other.  Distinct pre-tokens are put in a trie; forward scores belong to its nodes, so a
prefix that many pre-tokens share is scored once.  The trie is walked in sorted order and only the current path is kept;
at terminals the number of pieces is stored, and texts add up stored counts.

Pieces come from a public vocabulary file; their probabilities follow Zipf's law over its order.  A character that no
piece covers is spelled in bytes, one token each, ``UNKNOWN_SCORE`` a byte.  Ties go to the longer last piece.

Stored counts are bounded by two generations of ``MEMO_ENTRIES``.  Nothing shuffles.

Edge cases: a null, empty or blank text has no tokens; null doc_ids and repeated rows are counted each; further columns
are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.llm.common import slices

MARK = "▁"
UNKNOWN_SCORE = -20.0
MEMO_ENTRIES = 150_000
LONGEST_STORED = 64
_COUNTERS: dict[str, "TokenCounter"] = {}


def vocabulary(path: str) -> list[str]:
    """Pieces of a public piece file in its order, without control, unknown and byte pieces."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    ids = range(model.get_piece_size())
    return [model.id_to_piece(i) for i in ids if not (model.is_control(i) or model.is_unknown(i) or model.is_byte(i))]


class TokenCounter:
    """Piece scores in a trie of reversed pieces, and stored counts of pre-tokens."""

    def __init__(self, pieces: list[str]):
        total = math.log(sum(1 / r for r in range(1, len(pieces) + 1)) or 1.0)
        self.step: dict[tuple[int, str], int] = {}
        self.score: dict[int, float] = {}
        size = 1
        for rank, piece in enumerate(pieces, 1):
            node = 0
            for ch in reversed(piece):
                nxt = self.step.get((node, ch))
                if nxt is None:
                    nxt = self.step[node, ch] = size
                    size += 1
                node = nxt
            self.score.setdefault(node, -math.log(rank) - total)
        self.counts: dict[str, int] = {}
        self.older: dict[str, int] = {}

    def segment_counts(self, words: list[str]) -> list[int]:
        """Pieces in the best segmentation of each of the words, which are distinct and sorted."""
        step, score = self.step, self.score
        out = []
        text = MARK
        best, pieces = [0.0], [0]
        self._extend(text, 0, best, pieces, step, score)
        for word in words:
            word = MARK + word
            shared, most = 1, min(len(word), len(text))
            while shared < most and word[shared] == text[shared]:
                shared += 1
            del best[shared + 1 :], pieces[shared + 1 :]
            self._extend(word, shared, best, pieces, step, score)
            text = word
            out.append(pieces[-1])
        return out

    @staticmethod
    def _extend(text: str, begin: int, best: list[float], pieces: list[int], step: dict, score: dict) -> None:
        """Forward scores of the prefixes longer than ``begin``."""
        for end in range(begin + 1, len(text) + 1):
            n_bytes = len(text[end - 1].encode("utf-8", "replace"))
            top, count = best[end - 1] + UNKNOWN_SCORE * n_bytes, pieces[end - 1] + n_bytes
            node, at = 0, end
            while at:
                at -= 1
                node = step.get((node, text[at]))
                if node is None:
                    break
                own = score.get(node)
                if own is not None and best[at] + own >= top:
                    top, count = best[at] + own, pieces[at] + 1
            best.append(top)
            pieces.append(count)

    def count(self, texts: list[str | None]) -> tuple[list[int], list[int]]:
        """Pre-tokens and tokens of each text."""
        if len(self.counts) > MEMO_ENTRIES:
            self.older, self.counts = self.counts, {}
        counts, older = self.counts, self.older
        words = [text.split() if text else [] for text in texts]
        missing = set().union(*words).difference(counts)
        for word in [w for w in missing if w in older]:
            counts[word] = older[word]
            missing.discard(word)
        long_ones = {}
        fresh = sorted(missing)
        for word, n in zip(fresh, self.segment_counts(fresh), strict=True):
            (counts if len(word) <= LONGEST_STORED else long_ones)[word] = n
        if long_ones:
            return list(map(len, words)), [sum(counts[w] if w in counts else long_ones[w] for w in ws) for ws in words]
        return list(map(len, words)), [sum(map(counts.__getitem__, ws)) for ws in words]


def _counter(path: str | None) -> TokenCounter:
    if path is None:
        from bitnear import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    if path not in _COUNTERS:
        _COUNTERS[path] = TokenCounter(vocabulary(path))
    return _COUNTERS[path]


def count_tokens(docs: DataFrame, vocabulary_path: str | None = None) -> DataFrame:
    """``doc_id, n_pretokens, n_tokens`` of every whole text; the default vocabulary is located on the workers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(vocabulary_path)
        for batch in slices(batches, 512):
            pre, tokens = counter.count(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(pre, pa.int64()), pa.array(tokens, pa.int64())], ["doc_id", "n_pretokens", "n_tokens"])

    picked = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return picked.mapInArrow(run, "doc_id long, n_pretokens long, n_tokens long")
