import random

import pytest
from pyspark.sql import functions as F

from bitnear.functions import codes as C
from bitnear.operators import baselines, index, join, search
from bitnear.plans import partition
from tests.samples import brute, queries, rows_of, signed


def draw(bits, n, seed, spread=None):
    rng = random.Random(seed)
    base = [rng.getrandbits(bits) for _ in range(max(1, n // 6))]
    out = []
    for i in range(n):
        code = rng.choice(base)
        for _ in range(rng.randint(0, spread or 4)):
            code ^= 1 << rng.randrange(bits)
        out.append((i, signed(code)))
    return out


@pytest.mark.parametrize(("bits", "h"), [(1, 0), (9, 2), (16, 3), (32, 3), (64, 5)])
def test_every_method_is_exact(spark, bits, h):
    rows = draw(bits, 60, bits)
    asked = [(100 + i, c) for i, c in draw(bits, 8, bits + 1)] + [(200, rows[0][1])]
    data = spark.createDataFrame([*rows, (999, None)], "id long, code long")
    ask = queries(spark, [*asked, (300, None)])
    expected = brute(rows, asked, h)
    assert rows_of(baselines.scan_select(data, ask, h)) == expected
    assert rows_of(search.select_batch(index.build_pattern(data, bits, window=4), ask, h)) == expected
    assert rows_of(search.select_batch(index.build_pattern(data, bits, window=4, step=2, layout="tree"), ask, h)) == expected
    assert rows_of(search.select_batch(index.build_segment(data, bits, min(bits, 8)), ask, h)) == expected
    assert rows_of(search.select_batch(index.build_trie(data, bits, stride=1 if bits <= 16 else 8), ask, h)) == expected
    if h + 2 <= bits:
        assert rows_of(baselines.block_select(data, ask, bits, h, h + 1)) == expected
        assert rows_of(baselines.block_select(data, ask, bits, h, h + 2)) == expected
        assert rows_of(baselines.one_flip_select(data, ask, bits, h)) == expected
    if baselines.ball_size(bits, h) <= 4096:
        assert rows_of(baselines.ball_select(data, ask, bits, h)) == expected


def test_partitioned_build_answers_alike(spark):
    rows = draw(16, 80, 5)
    data = spark.createDataFrame(rows, "id long, code long")
    pivots = partition.gray_pivots(data, 4)
    built = partition.build_partitioned(data, 16, pivots, window=4)
    ask = queries(spark, draw(16, 6, 6))
    assert rows_of(search.select_batch(built, ask, 3)) == brute(rows, draw(16, 6, 6), 3)
    assigned = partition.assign_partition(data, pivots)
    assert assigned.groupBy("code").agg(F.count_distinct("part_id").alias("n")).where("n > 1").count() == 0


def test_join_modes_and_symmetry(spark):
    r_rows, s_rows = draw(16, 40, 7), draw(16, 70, 8)
    r, s = (spark.createDataFrame(x, "id long, code long") for x in (r_rows, s_rows))
    expected = brute(s_rows, r_rows, 3)
    for method in ("scan", "block4", "block10", "one_flip", "pattern", "index", "auto"):
        assert rows_of(join.hamming_join(r, s, 16, 3, method)) == expected, method
    swapped = sorted((b, a, d) for a, b, d in rows_of(join.hamming_join(s, r, 16, 3, "block10")))
    assert swapped == expected
    own = rows_of(join.hamming_join(r, r, 16, 3, "block10", pairs="unordered"))
    assert own == sorted((a, b, d) for a, b, d in brute(r_rows, r_rows, 3) if a < b)
    partners = {a for a, _, _ in expected}
    assert {x["id"] for x in join.hamming_intersect(r, s, 16, 3).collect()} == partners
    assert {x["id"] for x in join.hamming_except(r, s, 16, 3).collect()} == {i for i, _ in r_rows} - partners


def test_edges_of_input(spark):
    empty = spark.createDataFrame([], "id long, code long")
    one = spark.createDataFrame([(1, 5)], "id long, code long")
    ask = queries(spark, [(1, 5)])
    for data, expected in ((empty, []), (one, [(1, 1, 0)])):
        assert rows_of(search.select_batch(index.build_pattern(data, 9), ask, 2)) == expected
        assert rows_of(search.select_batch(index.build_segment(data, 9, 3), ask, 2)) == expected
        assert rows_of(search.select_batch(index.build_trie(data, 9), ask, 2)) == expected
        assert rows_of(join.pattern_join(data, one, 9, 2, mode="leafy")) == expected
    with pytest.raises(ValueError):
        baselines.scan_select(one, ask, -1)
    with pytest.raises(ValueError):
        index.build_pattern(one, 9, window=1)
    with pytest.raises(ValueError):
        index.build_pattern(one, 9, window=2, step=3)
    assert rows_of(baselines.scan_select(one, queries(spark, [(1, 511 ^ 5)]), 9)) == [(1, 1, 9)]


def test_partial_distance_is_a_lower_bound(spark):
    rng = random.Random(3)
    rows = [tuple(signed(rng.getrandbits(64)) for _ in range(3)) for _ in range(200)]
    df = spark.createDataFrame(rows, "a long, b long, m long")
    assert df.where(C.pattern_distance("a", "m", F.col("b").bitwiseAND(F.col("m"))) > C.hamming("a", "b")).count() == 0


def test_text_form_and_gray(spark):
    texts = ["0", "1", "1" * 64, "0" * 63 + "1", "10" * 32]
    df = spark.createDataFrame([(t,) for t in texts], "t string").select("t", C.code_from_bits("t").alias("c"))
    assert [r["c"] for r in df.collect()] == [signed(int(t, 2)) for t in texts]
    assert df.where(F.length("t") == 64).where(C.code_to_bits("c", 64) != F.col("t")).count() == 0
    assert spark.createDataFrame([("012",), ("",), (None,)], "t string").where(C.code_from_bits("t").isNotNull()).count() == 0
    order = spark.range(512).select("id", C.gray_code("id").alias("g"))
    assert order.where(C.gray_rank("g") != F.col("id")).count() == 0


def test_order_quality(spark):
    rows = draw(16, 200, 9)
    data = spark.createDataFrame(rows, "id long, code long")
    mean = {o: C.order_quality(data, o).first()["mean_distance"] for o in C.ORDERS}
    assert mean["gray_rank"] <= mean["plain"]


def test_hot_code_is_searched_once(spark):
    data = spark.range(500).select("id", F.lit(3).cast("long").alias("code"))
    built = index.build_pattern(data, 9)
    assert built.codes.count() == 1
    assert search.select_batch(built, queries(spark, [(1, 3)]), 0).count() == 500
