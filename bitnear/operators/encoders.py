"""Encoders: vectors, texts and relational rows to binary codes.

All arithmetic is on integers - components are quantised as floor(x * 2^20 + 0.5) - so a code does not depend on the
order of additions and equals that of any other engine which follows the same formula.  Encoding is a projection in the
scan: no shuffle, no Python.  A null vector or text gives a null code, which never matches.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bitnear.functions.codes import col, lit, signed

QUANTUM = 1 << 20


def quantised(vec: Column | str) -> Column:
    return F.transform(col(vec), lambda x: F.floor(x.cast("double") * F.lit(QUANTUM) + F.lit(0.5)).cast("long"))


def _md5_number(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:15], 16)


def projection_weights(dims: int, bits: int, seed: int) -> list[list[int]]:
    """Integer weights in [-64, 64] from the md5 of seed, bit and dimension."""
    return [[_md5_number(f"{seed}:{b}:{d}") % 129 - 64 for d in range(dims)] for b in range(bits)]


def _dot(q: str, weights: list[int]) -> Column:
    """Inner product of a quantised column with constants; one parsed expression, as building it node by node is slow."""
    w = ",".join(f"{x}L" for x in weights)
    return F.expr(f"aggregate(zip_with(`{q}`, array({w}), (x, y) -> x * y), 0L, (s, x) -> s + coalesce(x, 0L))")


def _assembled(bits: list[Column]) -> Column:
    """A code from its bits, first bit leftmost."""
    n = len(bits)
    code = F.lit(0).cast("long")
    for k, bit in enumerate(bits):
        code = code.bitwiseOR(F.when(bit, lit(1 << (n - 1 - k))).otherwise(F.lit(0).cast("long")))
    return code


def encode_projection(df: DataFrame, vec_col: str, bits: int, dims: int, seed: int = 1, out: str = "code") -> DataFrame:
    """Signs of ``bits`` random integer hyperplanes: independent of the data."""
    q = "__quantised"
    code = _assembled([_dot(q, w) > 0 for w in projection_weights(dims, bits, seed)])
    return df.withColumn(q, quantised(vec_col)).withColumn(out, F.when(F.col(q).isNotNull(), code)).drop(q)


def _signs(bits: int, dims: int, seed: int) -> Callable[[np.ndarray], np.ndarray]:
    """The codes of quantised vectors, the rows of a matrix."""
    weights = np.array(projection_weights(dims, bits, seed), np.int64).T
    places = np.array([1 << (bits - 1 - b) for b in range(bits)], np.uint64)
    safe = (1 << 53) // (64 * dims)  # below this, sums of products are exact in doubles

    def codes(q: np.ndarray) -> np.ndarray:
        exact = not q.size or max(-int(q.min()), int(q.max())) < safe
        kind = float if exact else object  # objects are whole numbers of any size
        won = (q.astype(kind) @ weights.astype(kind)) > 0
        return (won * places).sum(axis=1, dtype=np.uint64).view(np.int64)

    return codes


def _projected_codes(bits: int, dims: int, seed: int) -> Callable[[pd.Series], pd.Series]:
    signs = _signs(bits, dims, seed)

    def codes(vectors: pd.Series) -> pd.Series:
        known = [v is not None for v in vectors]
        q = np.zeros((sum(known), dims), np.int64)
        for row, v in zip(q, vectors[known]):
            v = v[:dims]  # further components meet no weight, missing or null ones count 0
            row[: len(v)] = np.where(np.isnan(v), 0, v) if v.dtype.kind == "f" else v
        out = pd.Series([None] * len(vectors), dtype="Int64")
        out[known] = signs(q)
        return out

    return codes


def encode_projection_batched(df: DataFrame, vec_col: str, bits: int, dims: int, seed: int = 1, out: str = "code") -> DataFrame:
    """The codes of :func:`encode_projection` by one matrix product per Arrow batch; for tables or dims that make the scan slow."""
    codes = F.pandas_udf(_projected_codes(bits, dims, seed), "long")
    return df.withColumn(out, codes(quantised(vec_col)))


def _whole(x: np.ndarray) -> np.ndarray:
    """Components as :func:`quantised` gives them: beyond 64 bits the last number there is, no number is 0."""
    with np.errstate(over="ignore", invalid="ignore"):
        y = np.nan_to_num(np.floor(x * QUANTUM + 0.5), nan=0.0, posinf=np.inf, neginf=-np.inf)
        inside = np.abs(y) < 2.0**63
        return np.where(inside, np.where(inside, y, 0).astype(np.int64), np.where(y > 0, np.iinfo(np.int64).max, np.iinfo(np.int64).min))


def encode_quantised(df: DataFrame, bits: int, dims: int, seed: int = 1) -> DataFrame:
    """``id, code, q`` of ``id, vec``, no vector null: quantised vectors and the codes of :func:`encode_projection`, in arrays."""
    signs = _signs(bits, dims, seed)

    def encoded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("vec")
            flat, cuts = lists.flatten(), lists.offsets.to_numpy()
            q, sizes = _whole(flat.fill_null(0).to_numpy()), np.diff(cuts)
            matrix = np.zeros((len(sizes), dims), np.int64)
            at = np.arange(len(q)) - np.repeat(cuts[:-1] - cuts[0], sizes)
            used = at < dims  # further components meet no weight, missing or null ones count 0
            matrix[np.repeat(np.arange(len(sizes)), sizes)[used], at[used]] = q[used]
            values = pa.array(q, mask=flat.is_null().to_numpy(zero_copy_only=False))
            rows = pa.ListArray.from_arrays((cuts - cuts[0]).astype(np.int32), values)
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(signs(matrix)), rows], ["id", "code", "q"])

    return df.select("id", F.col("vec").cast("array<double>")).mapInArrow(encoded, "id long, code long, q array<long>")


@dataclass(frozen=True)
class SpectralModel:
    """Learned codes: per bit an integer direction, its range and the number of half waves over it."""

    bits: int
    directions: tuple[tuple[int, ...], ...]
    lows: tuple[int, ...]
    ranges: tuple[int, ...]
    modes: tuple[int, ...]
    fitted_on: int

    def bit(self, y: Column, k: int) -> Column:
        """Sign of the half waves at projection y: the parity of floor((2 m (y - low) + range) / (2 range))."""
        top = F.lit(2 * self.modes[k]).cast("long") * (y - F.lit(self.lows[k]).cast("long")) + F.lit(self.ranges[k]).cast("long")
        span = F.lit(2 * self.ranges[k]).cast("long")
        return F.pmod((top - F.pmod(top, span)) / span, F.lit(2)).cast("long") == 0

    def encode(self, df: DataFrame, vec_col: str, out: str = "code") -> DataFrame:
        q, ys = "__quantised", "__projected"
        distinct = list(dict.fromkeys(self.directions))
        projected = df.withColumn(q, quantised(vec_col)).withColumn(ys, F.array(*[_dot(q, list(w)) for w in distinct]))
        code = _assembled([self.bit(F.col(ys)[distinct.index(w)], k) for k, w in enumerate(self.directions)])
        return projected.withColumn(out, F.when(F.col(q).isNotNull(), code)).drop(q, ys)


def fit_spectral(sample: DataFrame, vec_col: str, bits: int, scale: int = 64) -> SpectralModel:
    """Principal directions of a sample, then the ``bits`` (direction, mode) pairs of lowest frequency.

    ``sample`` is bounded by its caller (see :mod:`bitnear.plans.partition`).  Only moments and ranges, whose size is
    that of a dims x dims matrix, reach the driver.
    """
    vectors = sample.where(F.col(vec_col).isNotNull()).select(F.transform(vec_col, lambda x: x.cast("double")).alias("v"))
    dims = vectors.select(F.size("v").alias("n")).first()["n"]
    sums = [F.sum(F.col("v")[i]).alias(f"s{i}") for i in range(dims)]
    first = vectors.agg(F.count(F.lit(1)).alias("n"), *sums).first()
    mean = np.array(first[1:], float) / first["n"]
    pairs = [(i, j) for i in range(dims) for j in range(i, dims)]
    products = F.array(*[F.col("v")[i] * F.col("v")[j] for i, j in pairs])
    moment = vectors.select(products.alias("p")).select(F.posexplode("p").alias("at", "x")).groupBy("at").agg(F.sum("x").alias("x")).collect()
    second = np.zeros((dims, dims))
    for row in moment:
        i, j = pairs[row["at"]]
        second[i, j] = second[j, i] = row["x"] / first["n"]
    values, axes = np.linalg.eigh(second - np.outer(mean, mean))
    axes = axes[:, np.argsort(-values)][:, : min(dims, bits)]
    axes = axes * np.sign(axes[np.abs(axes).argmax(axis=0), np.arange(axes.shape[1])])
    directions = [tuple(int(x) for x in np.floor(axes[:, k] * scale + 0.5)) for k in range(axes.shape[1])]
    q = sample.where(F.col(vec_col).isNotNull()).withColumn("__q", quantised(vec_col))
    spans = q.agg(*[f(_dot("__q", list(w))).alias(f"{name}{k}") for k, w in enumerate(directions) for name, f in (("low", F.min), ("high", F.max))]).first()
    lows = [spans[f"low{k}"] for k in range(len(directions))]
    ranges = [max(1, spans[f"high{k}"] - spans[f"low{k}"]) for k in range(len(directions))]
    chosen = sorted((m / ranges[k], m, k) for k in range(len(directions)) for m in range(1, bits + 1))[:bits]
    return SpectralModel(
        bits, tuple(directions[k] for _, _, k in chosen), tuple(lows[k] for _, _, k in chosen), tuple(ranges[k] for _, _, k in chosen), tuple(m for _, m, _ in chosen), first["n"]
    )


def needs_refit(model: SpectralModel, n_new: int, ratio: float = 0.2) -> bool:
    """Whether so much has come in since the fit that the code should be learned anew."""
    return n_new > ratio * model.fitted_on


def shingles(text: Column | str, size: int = 1) -> Column:
    """Lower-case words (letters and digits), or runs of ``size`` of them, as an array."""
    words = F.filter(F.split(F.lower(col(text)), "[^a-z0-9]+"), lambda w: w != "")
    if size == 1:
        return words
    starts = F.sequence(F.lit(1), F.greatest(F.size(words) - size + 1, F.lit(1)))
    return F.when(F.size(words) > 0, F.transform(starts, lambda i: F.array_join(F.slice(words, i, size), " "))).otherwise(words)


_WORDS_KEPT = 200_000
_WORD = re.compile("[a-z0-9]+").findall


def _text_codes(bits: int, shingle: int) -> Callable[[pd.Series], pd.Series]:
    """Codes of texts by counting the bits of all unit hashes at once; a unit is hashed once per worker."""
    salts = ["", *[f"{lo}:" for lo in range(60, bits, 60)]]  # 15 hexadecimal digits of an md5 are 60 bits
    memo: dict[str, bytes] = {}

    def hashed(unit: str) -> bytes:
        found = memo.get(unit)
        if found is None:
            if len(memo) >= _WORDS_KEPT:
                memo.clear()
            found = memo[unit] = b"".join((_md5_number(salt + unit) << 4).to_bytes(8, "big") for salt in salts)
        return found

    def code(text: str | None) -> int | None:
        units = _WORD(text.lower()) if text else []
        if shingle > 1 and units:
            units = [" ".join(units[k : k + shingle]) for k in range(max(1, len(units) - shingle + 1))]
        if not units:
            return None
        votes = np.zeros(64 * len(salts), np.int64)
        for lo in range(0, len(units), 1 << 16):
            raw = np.frombuffer(b"".join(map(hashed, units[lo : lo + (1 << 16)])), np.uint8).reshape(-1, 8 * len(salts))
            votes += np.unpackbits(raw, axis=1).sum(axis=0, dtype=np.int64)
        won = np.concatenate([(2 * votes[64 * k : 64 * k + 60] > len(units)) for k in range(len(salts))])[:bits]
        return signed(int("".join("1" if w else "0" for w in won), 2))

    return lambda texts: pd.Series([code(t) for t in texts], dtype="Int64")


def encode_text(df: DataFrame, text_col: str, bits: int, shingle: int = 1, out: str = "code") -> DataFrame:
    """Majority vote of the hash bits of all shingles: near copies get near codes.

    Votes are counted inside the row, so texts neither explode nor shuffle: 60 counters over all words of a text have no
    built-in form that walks the words once, so this is an Arrow-batched function.  Words are runs of a-z and 0-9 after
    lower-casing.  A null text or one without words gives null.
    """
    if not 1 <= bits <= 64:
        raise ValueError("a code in one word has 1 to 64 bits")
    votes = F.pandas_udf(_text_codes(bits, shingle), "long")
    return df.withColumn(out, votes(F.col(text_col).cast("string")))


def encode_features(df: DataFrame, cols: dict[str, float], bits: int, seed: int = 1, out: str = "code") -> DataFrame:
    """Numeric columns divided by a scale each, centred at one half, then signs of random hyperplanes."""
    vec = F.array(*[(F.col(c).cast("double") / F.lit(float(s)) - F.lit(0.5)) for c, s in cols.items()])
    some = F.greatest(*[F.col(c).isNull().cast("int") for c in cols]) if len(cols) > 1 else F.col(next(iter(cols))).isNull().cast("int")
    return encode_projection(df.withColumn("__vec", F.when(some == 0, vec)), "__vec", bits, len(cols), seed, out).drop("__vec")


def encode_features_batched(df: DataFrame, cols: dict[str, float], bits: int, seed: int = 1, out: str = "code") -> DataFrame:
    """The codes of :func:`encode_features` by one matrix product per Arrow batch; sums too long for a long are exact here.

    Functions on arrays run outside of generated code, and 32 sums of four products as plain columns make a method too long
    for the JVM to compile.
    """
    signs = _signs(bits, len(cols), seed)
    codes = F.pandas_udf(lambda *q: pd.Series(signs(np.column_stack(q))), "long")
    q = [F.floor((F.col(c).cast("double") / F.lit(float(s)) - F.lit(0.5)) * F.lit(QUANTUM) + F.lit(0.5)).cast("long") for c, s in cols.items()]
    known = reduce(Column.__and__, [F.col(c).isNotNull() for c in cols])
    return df.withColumn(out, F.when(known, codes(*[F.coalesce(x, lit(0)) for x in q])))


def split_units(df: DataFrame, id_col: str, text_col: str, min_words: int = 6) -> DataFrame:
    """``id, unit_no, text``: sentences and lines of at least ``min_words`` words, so that embedded passages can meet."""
    parts = F.split(F.col(text_col), r"[.!?]\s+|\n")
    units = df.select(F.col(id_col).alias("id"), F.posexplode(parts).alias("unit_no", "text"))
    return units.where(F.size(F.filter(F.split(F.trim("text"), r"\s+"), lambda w: w != "")) >= min_words)
