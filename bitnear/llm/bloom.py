"""Pairs of Bloom filters, once-seen and twice-seen, built in tasks and merged without their keys.

Two pairs merge: the twice-filter of the union is what either has twice or both have once.  Merging goes in two levels
by segment, so no task reads more than about a square root of all pairs of its segment.  A filter has a fixed greatest
size whatever the number of keys, so it may be broadcast; past its capacity it only lets more keys through.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.llm.common import slices

SEGMENTS = 64
LEAST_BITS, MOST_BITS = 1 << 16, 1 << 26
PROBES = 4
_SCHEMA = "segment int, slot int, once binary, twice binary"


def size_for(keys: int) -> int:
    """Bits for about so many distinct keys: eight a key, a power of two within the bounds."""
    return min(MOST_BITS, max(LEAST_BITS, 1 << (8 * max(1, keys) - 1).bit_length()))


def places(hashes: np.ndarray, bits: int) -> np.ndarray:
    """PROBES places in the filter for each unsigned 64-bit hash."""
    step = (hashes >> np.uint64(32)) | np.uint64(1)
    return ((hashes[None, :] + np.arange(PROBES, dtype=np.uint64)[:, None] * step[None, :]) & np.uint64(bits - 1)).astype(np.int64)


def holds(packed: bytes, hashes: np.ndarray, bits: int) -> np.ndarray:
    """Which hashes the packed filter has, or seems to have."""
    at = places(hashes, bits)
    return ((np.frombuffer(packed, np.uint8)[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1).astype(bool).all(axis=0)


def _fill(bits: int, hashes_of: Callable[[pa.RecordBatch], np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        once, twice, seen = np.zeros(bits, bool), np.zeros(bits, bool), False
        for batch in slices(batches, 512):
            hashes = hashes_of(batch)
            if not len(hashes):
                continue
            seen = True
            found, counts = np.unique(hashes, return_counts=True)
            at = places(found, bits)
            again = once[at].all(axis=0) | (counts > 1)
            twice[at[:, again]] = True
            once[at] = True
        if seen:
            slot = TaskContext.get().partitionId()
            rows = []
            for k in range(SEGMENTS):
                a, b = k * bits // SEGMENTS, (k + 1) * bits // SEGMENTS
                rows.append((k, slot, *(zlib.compress(np.packbits(x[a:b]).tobytes(), 1) for x in (once, twice))))
            kinds = [pa.int32(), pa.int32(), pa.binary(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], ["segment", "slot", "once", "twice"])

    return run


def _merged(key, pdf):
    import pandas as pd

    once = twice = None
    for o, t in zip(pdf["once"], pdf["twice"], strict=True):
        o, t = (np.frombuffer(zlib.decompress(x), np.uint8) for x in (o, t))
        if once is None:
            once, twice = o.copy(), t.copy()
        else:
            twice |= t | (once & o)
            once |= o
    return pd.DataFrame({"segment": [key[0]], "slot": [0], "once": [zlib.compress(once.tobytes(), 1)], "twice": [zlib.compress(twice.tobytes(), 1)]})


def build(df: DataFrame, bits: int, hashes_of: Callable[[pa.RecordBatch], np.ndarray], which: str = "twice") -> bytes:
    """The once- or twice-filter, packed, over the hashes that ``hashes_of`` finds in record batches of ``df``."""
    fan = max(2, math.isqrt(df.sparkSession.sparkContext.defaultParallelism * 16))
    level = df.mapInArrow(_fill(bits, hashes_of), _SCHEMA).groupBy("segment", F.pmod("slot", F.lit(fan)).alias("slot")).applyInPandas(_merged, _SCHEMA)
    rows = level.groupBy("segment").applyInPandas(_merged, _SCHEMA).select("segment", F.col(which).alias("x")).collect()  # SEGMENTS rows
    found = {r["segment"]: zlib.decompress(r["x"]) for r in rows}
    return b"".join(found.get(k, bytes(bits // SEGMENTS // 8)) for k in range(SEGMENTS))
