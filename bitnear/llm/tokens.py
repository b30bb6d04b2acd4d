"""Encoding whole texts with a public tokenizer file, in blocks, memoised by pre-token.

The word-level tokenizer normalises and lower-cases a text, cuts it into pre-tokens by a pattern, drops the white space
between them and merges inside each.  Here a block of texts is cut at once: every character has a class (blank, letter,
number, other), a pre-token begins where the class changes, and a dictionary finds the distinct pre-tokens of the block.
Only those are looked up in the memo, or go to the merge model; their ids are dealt back to all places with array
operations.  The memo is bounded: past ``MEMO_ENTRIES`` a new generation begins, which takes over from the one before
it what is still in use.  The classes of characters beyond ASCII are asked from the tokenizer itself.

Texts whose normalisation or folding depends on more than single characters, texts that may hold special tokens, and the
separators 0x1C-0x1F, on which libraries disagree whether they are white space, take the tokenizer's own path.  So do all
texts if the file's steps are not the ones this module knows.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
from array import array

import numpy as np
import pyarrow as pa

MEMO_ENTRIES = 250_000
LONGEST_KEPT = 64
#: Letters whose lower case depends on their place or is more than one letter.
_FOLDS_ODDLY = re.compile("[\u03a3\u0130]").search
_SEPARATORS = re.compile("[\x1c-\x1f]").search
_NEXT_BLANK = re.compile(r"\s").search
#: The steps of the word-level tokenizer that the block path follows (fixed values).
_NORMAL = [("NFC", None), ("Replace", " "), ("Lowercase", None)]
_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
#: Characters of a block; a longer text is cut at a blank.
BLOCK_CHARS = 1 << 20
_BLANK, _LETTER, _NUMBER, _OTHER, _UNKNOWN = range(5)
_CODECS: dict[str, "ChunkCodec"] = {}


def default_tokenizer() -> str:
    """Path of the public word tokenizer on this machine (the library is installed on every worker)."""
    from bitnear import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def codec(path: str | None = None) -> "ChunkCodec":
    """The worker-wide codec of a tokenizer file; None means the default one, located on the worker."""
    path = path or default_tokenizer()
    if path not in _CODECS:
        _CODECS[path] = ChunkCodec(path)
    return _CODECS[path]


def _byte_letters() -> list[str]:
    """The printable stand-in of each byte: itself if printable in Latin-1, else the next free code point from 256."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


def _packed(ids: list[int]) -> bytes:
    return array("I", ids).tobytes()


class _Memo(dict):
    """Ids of pre-tokens (as UTF-8); one that isn't there is encoded on the way."""

    def __init__(self, model, older: dict[bytes, bytes]):
        super().__init__()
        self.model, self.older, self.shown = model, older, _byte_letters()

    def __missing__(self, piece: bytes) -> bytes:
        ids = self.older.get(piece)
        if ids is None:
            seq = piece.decode() if piece.isalnum() else "".join(map(self.shown.__getitem__, piece))
            ids = _packed([t.id for t in self.model.tokenize(seq)])
        if len(piece) <= LONGEST_KEPT:
            self[piece] = ids
        return ids


def _strings(found: pa.StringArray) -> list[bytes]:
    """The UTF-8 bytes of strings without nulls, from their buffers: much faster than one scalar each."""
    _, offsets, data = found.buffers()
    at = np.frombuffer(offsets, np.int32, len(found) + 1, 4 * found.offset).tolist()
    raw = data.to_pybytes() if data is not None else b""
    return [raw[a:b] for a, b in zip(at, at[1:], strict=False)]


def _known_steps(path: str) -> bool:
    with open(path, encoding="utf-8") as f:  # on the worker's own disk, with the library
        file = json.load(f)
    normal = (file.get("normalizer") or {}).get("normalizers") or []
    cuts = (file.get("pre_tokenizer") or {}).get("pretokenizers") or []
    return (
        [(x["type"], x.get("content")) for x in normal] == _NORMAL and [x["type"] for x in cuts] == ["Split", "ByteLevel"] and file["model"]["type"] == "BPE"
        and cuts[0]["pattern"].get("Regex") == _PATTERN and not cuts[1]["add_prefix_space"] and not cuts[1]["use_regex"] and not file["post_processor"]
    )


class ChunkCodec:
    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.in_blocks = _known_steps(path)
        self.memo = _Memo(self.tokenizer.model, {})
        self.classes = np.full(0x110000, _UNKNOWN, np.uint8)
        for k in range(128):
            c = chr(k)
            self.classes[k] = _BLANK if c.isspace() else _LETTER if c.isalpha() else _NUMBER if c.isdigit() else _OTHER

    def _plain(self, text: str) -> bool:
        if not self.in_blocks or "<|" in text or _SEPARATORS(text):
            return False
        return text.isascii() or (unicodedata.is_normalized("NFC", text) and not _FOLDS_ODDLY(text))

    def _class(self, c: str) -> int:
        """Class of a character, by what the tokenizer makes of it between letters and beside itself."""
        cut = [p[1] for p in self.tokenizer.pre_tokenizer.pre_tokenize_str(f"a{c}a")]
        if len(cut) == 1:
            return _LETTER
        if len(cut) == 2:
            return _BLANK
        return _NUMBER if len(self.tokenizer.pre_tokenizer.pre_tokenize_str(c + c)) == 2 else _OTHER

    def _block(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of plain texts in a row, and how many each has."""
        joined = "\n".join(texts).lower()
        narrow = joined.isascii()
        chars = np.frombuffer(joined.encode(), np.uint8) if narrow else np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        kinds = self.classes[chars]
        if not narrow and (kinds == _UNKNOWN).any():
            for k in np.unique(chars[kinds == _UNKNOWN]).tolist():
                self.classes[k] = self._class(chr(k))
            kinds = self.classes[chars]
        begin = np.empty(len(kinds), bool)
        if len(kinds):
            begin[0] = True
            np.not_equal(kinds[1:], kinds[:-1], out=begin[1:])
            begin |= kinds == _NUMBER
            self._cut_endings(chars, kinds, begin)
        shown = kinds != _BLANK
        begin &= shown
        at = np.flatnonzero(begin)
        if narrow:
            size, body = shown.astype(np.int32), chars[shown].tobytes()
        else:
            size = ((1 + (chars >= 0x80) + (chars >= 0x800) + (chars >= 0x10000)) * shown).astype(np.int32)
            body = chars[shown].tobytes().decode("utf-32-le").encode()
        offsets = np.empty(len(at) + 1, np.int32)
        offsets[:-1] = (np.cumsum(size, dtype=np.int32) - size)[at]
        offsets[-1] = len(body)
        found = pa.StringArray.from_buffers(len(at), pa.py_buffer(offsets), pa.py_buffer(body)).dictionary_encode()
        which = found.indices.to_numpy(zero_copy_only=False)
        ids = list(map(self.memo.__getitem__, _strings(found.dictionary)))
        length = np.fromiter(map(len, ids), np.int64, len(ids)) >> 2
        table, first = np.frombuffer(b"".join(ids), np.uint32), np.cumsum(length) - length
        n = length[which]
        ends = np.cumsum(n)
        flat = table[np.repeat(first[which] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)]
        text_ends = np.cumsum([len(t) + 1 for t in texts])
        upto = np.concatenate([[0], ends])[np.searchsorted(at, text_ends)]
        return flat, np.diff(upto, prepend=0)

    @staticmethod
    def _cut_endings(chars: np.ndarray, kinds: np.ndarray, begin: np.ndarray) -> None:
        """An apostrophe that begins a pre-token and one of the endings are a pre-token of their own."""
        marks = np.flatnonzero(chars == ord("'"))
        marks = marks[(marks + 1 < len(chars)) & begin[marks]]
        for ending in _ENDINGS:
            n = len(ending)
            here = marks[marks + n < len(chars)]
            for k, c in enumerate(ending):
                here = here[chars[here + 1 + k] == ord(c)]
            begin[here + 1] = False
            after = here + 1 + n
            after = after[after < len(chars)]
            begin[after[kinds[after] == _LETTER]] = True

    def _segments(self, text: str) -> list[str]:
        """A text of plain characters in pieces that no pre-token crosses."""
        out, lo = [], 0
        while len(text) - lo > BLOCK_CHARS:
            cut = _NEXT_BLANK(text, lo + BLOCK_CHARS)
            if not cut:
                break
            out.append(text[lo : cut.start()])
            lo = cut.start()
        return [*out, text[lo:]]

    def encode_flat(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts in a row (unsigned 32-bit), and how many each has; a null text has none."""
        if len(self.memo) > MEMO_ENTRIES:
            self.memo.older.clear()
            self.memo = _Memo(self.tokenizer.model, dict(self.memo))
        out: list[np.ndarray] = []
        counts = np.zeros(len(texts), np.int64)
        waiting: list[tuple[int, str]] = []
        size = 0

        def flush() -> None:
            nonlocal size
            if waiting:
                flat, n = self._block([t for _, t in waiting])
                out.append(flat)
                np.add.at(counts, [k for k, _ in waiting], n)
            waiting.clear()
            size = 0

        for k, text in enumerate(texts):
            if not text:
                continue
            if not self._plain(text):
                flush()
                ids = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.uint32)
                out.append(ids)
                counts[k] = len(ids)
                continue
            for part in self._segments(text):
                if size + len(part) > BLOCK_CHARS:
                    flush()
                waiting.append((k, part))
                size += len(part) + 1
        flush()
        return np.concatenate(out) if out else np.zeros(0, np.uint32), counts

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers; a null text has none."""
        flat, counts = self.encode_flat(texts)
        raw, ends = flat.astype("<u4").tobytes(), (4 * np.cumsum(counts)).tolist()
        return [raw[a:b] for a, b in zip([0, *ends], ends, strict=False)]
