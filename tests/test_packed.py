"""Searches by walks: answers of brute force, also where joined layers would hold far more walks than codes."""

import random

import numpy as np
import pytest

from bitnear.operators import index, join, knn, packed
from bitnear.operators.packed import select_packed, walks_of
from tests.samples import brute, rows_of, signed


def test_packed_search_of_all_kinds(spark):
    rng = random.Random(8)
    rows = [(i, signed(rng.getrandbits(64))) for i in range(300)] + [(300, None), (301, -1), (302, -1)]
    asked = [(q, c) for q, c in rows[::20]] + [(7, None)]
    table, queries = spark.createDataFrame(rows, "id long, code long"), spark.createDataFrame(asked, "query_id long, code long")
    built = [index.build_segment(table, 64, 8), index.build_index(table, 64)]
    for one in built:
        for h in (3, 26):
            found = select_packed(walks_of(one), queries, h)
            assert rows_of(found.select("query_id", "code", "dist")) == sorted({(q, rows[i][1], d) for q, i, d in brute(rows, asked, h)})


def test_joins_and_neighbours_search_by_walks(spark, monkeypatch):
    calls = []
    for module in (knn, join):
        monkeypatch.setattr(module, "select_packed", lambda *a: calls.append(a[2]) or select_packed(*a))
    rows = [(i, (i * 2654435761) % 65536) for i in range(150)]
    table = spark.createDataFrame(rows, "id long, code long")
    assert rows_of(join.pattern_join(table, table, 16, 2).select("s_id", "r_id", "dist")) == brute(rows, rows, 2)
    assert calls == [2]


@pytest.mark.parametrize("bits, size", [(9, 400), (32, 300), (64, 300), (64, 0)])
def test_walks_built_in_arrays_are_those_of_the_index(spark, monkeypatch, bits, size):
    monkeypatch.setattr(index, "CODES_PER_PART", 128)  # several ranges
    rng = random.Random(bits)
    codes = [signed(rng.getrandbits(bits)) for _ in range(size)] + ([signed((1 << bits) - 1)] * 5 if size else [])
    rows = spark.createDataFrame([*enumerate(codes), (-1, None)], "id long, code long")
    pairs = (packed.pattern_walks(rows, bits), index.build_index(rows, bits)), (packed.segment_walks(rows, bits, 8), index.build_segment(rows, bits, 8))
    for own, built in pairs:
        found = sorted((r["code"], r["n"], tuple(r["masks"])) for r in own.rows.collect())
        assert [(c, m) for c, _, m in found] == sorted((r["code"], tuple(r["masks"])) for r in walks_of(built).rows.collect())
        assert [(c, n) for c, n, _ in found] == sorted((c, codes.count(c)) for c in set(codes))
        assert own.rows.select("part").distinct().count() <= own.shares
        asked = spark.createDataFrame(list(enumerate(codes))[::37], "query_id long, code long")
        same = [rows_of(select_packed(w, asked, bits // 4).select("query_id", "code", "dist")) for w in (own, walks_of(built))]
        assert same[0] == same[1] and (same[0] or not size)


@pytest.mark.parametrize("few", [0, 8, 10**9])
def test_descent_by_whole_levels_and_by_nodes(monkeypatch, few):
    monkeypatch.setattr(packed, "FEW", few)
    rng = np.random.default_rng(4)
    codes = np.unique(rng.integers(0, 1 << 20, 3000, dtype=np.uint64))
    order, levels = packed._tree(codes, packed.pattern_masks(codes, 20, 8, 3)[0])
    asked = codes[::50] ^ np.uint64(5)
    for h in (0, 2, 6, 20):
        who, at, dist = packed._descended(levels, asked, h)
        near = np.bitwise_count(asked[:, None] ^ codes[None, :])
        assert sorted(zip(who, order[at], dist)) == [(q, c, near[q, c]) for q, c in zip(*np.nonzero(near <= h))]
