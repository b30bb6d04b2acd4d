import pytest
from pyspark.sql import functions as F

from bitnear.functions import codes as C
from bitnear.operators import baselines, index, join, search
from tests.samples import BITS, R_CODES, S_CODES, queries, rows_of, table


def pattern_text(mask, value):
    return "".join(("1" if value >> b & 1 else "0") if mask >> b & 1 else "." for b in reversed(range(BITS)))


@pytest.fixture(scope="module")
def s(spark):
    return table(spark, S_CODES)


@pytest.fixture(scope="module")
def fig3(s):
    return index.build_pattern(s, BITS, window=2, max_depth=2)


def test_select_example(spark, s):
    asked = queries(spark, [(1, int("101100010", 2))])
    assert rows_of(baselines.scan_select(s, asked, 3)) == [(1, 0, 3), (1, 3, 2), (1, 4, 2), (1, 6, 1)]


def test_join_example(spark, s):
    r = table(spark, R_CODES)
    expected = [(0, 0, 3), (0, 3, 2), (0, 4, 2), (0, 6, 1), (1, 0, 3), (1, 3, 2), (1, 4, 2), (1, 6, 3), (2, 3, 3)]
    assert rows_of(baselines.scan_join(r, s, 3)) == expected
    for mode in ("leafy", "leafless", "sharded"):
        assert rows_of(join.pattern_join(r, s, BITS, 3, mode=mode, window=2)) == expected


def test_orders(s):
    ids = [r["id"] for r in s.orderBy(C.order_key("code", "gray_forward")).collect()]
    assert ids == [0, 1, 2, 7, 4, 6, 3, 5]
    ranked = s.select("id", C.gray_rank("code").alias("rank")).orderBy("rank").collect()
    assert [r["id"] for r in ranked] == [1, 0, 2, 7, 3, 5, 4, 6]
    assert [r["rank"] for r in ranked] == [105, 115, 136, 375, 396, 406, 420, 435]


@pytest.mark.parametrize(("pattern", "query", "far"), [("001......", "110010010", 3), (".11001100", "110110010", 6), ("1010.1...", "110100010", 4)])
def test_prune_cases(spark, pattern, query, far):
    mask = int("".join("0" if c == "." else "1" for c in pattern), 2)
    row = spark.range(1).select(C.pattern_distance(C.lit(int(query, 2)), C.lit(mask), C.lit(int(pattern.replace(".", "0"), 2))).alias("d")).first()
    assert row["d"] == far > 2


def test_pattern_index_of_the_figure(fig3):
    nodes = sorted((r["level"], pattern_text(r["mask"], r["value"]), r["freq"]) for r in fig3.nodes.collect())
    assert [(x, p) for x, p, _ in nodes if x == 2] == [(2, "..10.1..."), (2, "101......")]
    assert sorted(p for x, p, _ in nodes if x == 1) == sorted(["00.......", ".1..0.100", "...0.1...", "...1...10"])
    bottom = {p: n for x, p, n in nodes if x == 0}
    assert bottom == {"....0.010": 2, "....1.101": 2, "0........": 1, "1........": 1, "....101..": 1, "....010..": 1}
    assert len(nodes) == 12 and fig3.edges.count() == 12 and fig3.roots.count() == 2


def test_trace_of_the_table(spark, fig3):
    asked = queries(spark, [(1, int("010001011", 2))])
    steps = {}
    for r in search.trace(fig3, asked, 3).collect():
        steps.setdefault(r["step"], []).append((pattern_text(r["mask"], r["value"]), r["dist"]))
    assert sorted(steps[0]) == [("..10.1...", 1), ("101......", 3)]
    assert sorted(steps[1]) == [("0010.1...", 2), ("1010.1...", 3)]
    assert steps[2] == [("001001010", 3)]
    assert rows_of(search.select_batch(fig3, asked, 3)) == [(1, 0, 3)]
    stats = {r["step"]: r for r in search.search_stats(fig3, asked, 3).collect()}
    assert sum(r["distances"] for r in stats.values()) == 8


def test_segment_index(spark, s):
    seg = index.build_segment(s, BITS, 3)
    assert seg.nodes.count() == 12 and seg.edges.count() == 13
    everything = queries(spark, [(1, 0)])
    walks = {r["code"] for r in search.select_codes(seg, everything, BITS, verify=False).collect()}
    true = {int(v, 2) for v in S_CODES.values()}
    assert {format(w, "09b") for w in walks - true} == {"001001100", "011001010", "101001100", "111001010"}
    assert {r["code"] for r in search.select_codes(seg, everything, BITS).collect()} == true


def test_trie_prune(spark, s):
    trie = index.build_trie(s, BITS)
    assert trie.nodes.where("level > 1").select(C.is_contiguous("mask").alias("c")).where("not c").count() == 0
    top = pattern_distance = search.trace(trie, queries(spark, [(1, int("110010110", 2))]), 2).where(F.col("dist") > 2).count()
    assert top == pattern_distance == 0


@pytest.mark.parametrize("bits", [3, 4, 5])
def test_full_space(spark, bits):
    everything = spark.range(1 << bits).select("id", F.col("id").alias("code"))
    built = index.build_pattern(everything, bits, window=2, max_depth=bits)
    inner = built.nodes.where("mask != 0")
    assert inner.count() == 2 * bits and built.edges.where("mask != 0").count() == 4 * (bits - 1)
