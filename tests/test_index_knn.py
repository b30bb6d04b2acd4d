"""Nearest neighbours by searches of an index: few searches, the rows of the least sufficient radius, copies."""

import random

import pytest

from bitnear.operators import index, knn, packed


def expected(rows, k, bits):
    ladder = [x for x in knn.RADII if x < bits] + [bits]
    out = []
    for q_id, q_code, q in (r for r in rows if r[0] % 50 == 0):
        near = [(sum((x - y) ** 2 for x, y in zip(q, v) if x is not None and y is not None), i, (c ^ q_code).bit_count()) for i, c, v in rows]
        h = next((h for h in ladder if sum(d <= h for _, _, d in near) > k), bits)
        out += [(q_id, i, d2, rank + 1) for rank, (d2, i) in enumerate(sorted((d2, i) for d2, i, d in near if d <= h and i != q_id)[:k])]
    return sorted(out)


@pytest.mark.parametrize("copies", [0, 150])
def test_search_begins_where_queries_stop(spark, monkeypatch, copies):
    rng = random.Random(3)
    vectors = [[rng.gauss(0, 1) for _ in range(64)] for _ in range(400)]
    vectors += [vectors[7]] * copies
    table = spark.createDataFrame(list(enumerate(vectors)), "vec_id long, embedding array<float>")
    coded = knn.staged(knn.with_codes(table, "vec_id", "embedding", 63, 64), "coded")
    radii, search = [], knn.select_packed
    monkeypatch.setattr(knn, "select_packed", lambda walks, left, h: radii.append(h) or search(walks, left, h))
    if hasattr(knn, "HOT_ROWS"):
        monkeypatch.setattr(knn, "HOT_ROWS", 40)
    found = knn.index_knn(index.build_index(coded.select("id", "code"), 63), coded, coded.where("id % 50 = 0"), 20)
    rows = [(r["id"], r["code"], r["q"]) for r in coded.collect()]
    assert sorted(map(tuple, found.select("query_id", "id", "d2", "rank").collect())) == expected(rows, 20, 63)
    assert len(radii) <= 2  # not one search for each rung from 3


def test_batched_codes_equal_those_of_the_scan(spark):
    from bitnear.operators import encoders

    rng = random.Random(5)
    rows = [(i, [rng.gauss(0, 10.0 ** (i % 9)) for _ in range(8)]) for i in range(200)]
    rows += [(200, None), (201, []), (202, [None] * 8), (203, [1.0, None, -2.0]), (204, [0.5] * 11), (205, [-1e9] * 8), (206, [0.0] * 8)]
    df = spark.createDataFrame(rows, "id long, v array<double>")
    for bits in (16, 64):
        same = [[(r["id"], r["code"]) for r in f(df, "v", bits, 8).orderBy("id").collect()] for f in (encoders.encode_projection, encoders.encode_projection_batched)]
        assert same[0] == same[1]


@pytest.mark.parametrize("walks", [lambda c: packed.pattern_walks(c, 63), lambda c: packed.segment_walks(c, 63, 8)])
def test_search_of_walks_without_an_index(spark, monkeypatch, walks):
    monkeypatch.setattr(index, "CODES_PER_PART", 100)  # several ranges
    monkeypatch.setattr(knn, "HOT_ROWS", 40)
    rng = random.Random(4)
    vectors = [[rng.gauss(0, 1) for _ in range(64)] for _ in range(300)]
    vectors += [vectors[7]] * 90 + [vectors[50]] * 30 + [[1.0], [], [None] * 64, [*vectors[3][:40], None, 0.5]]
    table = spark.createDataFrame([*enumerate(vectors), (1000, None)], "vec_id long, embedding array<double>")
    coded = knn.staged(knn.with_codes(table, "vec_id", "embedding", 63, 64), "coded")
    found = knn.index_knn(walks(coded.select("id", "code")), coded, coded.where("id % 50 = 0"), 20)
    rows = [(r["id"], r["code"], r["q"]) for r in coded.collect()]
    assert sorted(map(tuple, found.select("query_id", "id", "d2", "rank").collect())) == expected(rows, 20, 63)


def test_codes_and_quantised_vectors_of_one_pass(spark):
    from bitnear.operators import encoders

    rng = random.Random(5)
    rows = [(i, [rng.gauss(0, 10.0 ** (i % 9)) for _ in range(8)]) for i in range(200)]
    rows += [(200, None), (201, []), (202, [None] * 8), (203, [1.0, None, -2.0]), (204, [0.5] * 11), (205, [-1e9] * 8), (206, [0.0] * 8)]
    odd = [(i, [x, 0.25]) for i, x in enumerate((float("nan"), float("inf"), float("-inf"), 1e13, -1e13, 0.4999999999999 / 2**20))]
    for kind in ("double", "float"):
        df = spark.createDataFrame(rows, f"id long, v array<{kind}>")
        for bits in (16, 64):
            want = encoders.encode_projection(df, "v", bits, 8).where("v is not null").select("id", "code", encoders.quantised("v").alias("q"))
            got = knn.with_codes(df, "id", "v", bits, 8)
            assert [tuple(r) for r in got.orderBy("id").collect()] == [tuple(r) for r in want.orderBy("id").collect()]
        df = spark.createDataFrame(odd, f"id long, v array<{kind}>")
        want = df.select("id", encoders.quantised("v").alias("q"))
        assert rows_as(knn.with_codes(df, "id", "v", 16, 2).select("id", "q")) == rows_as(want)


def rows_as(df):
    return sorted((r["id"], tuple(r["q"])) for r in df.collect())
