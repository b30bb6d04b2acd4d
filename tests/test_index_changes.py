"""Walks, deletes and inserts of indexes, joins by every choice, builds of any size."""

import random

import pytest
from pyspark.sql import functions as F

from bitnear.operators import index, join, maintenance, search
from bitnear.plans import planner
from tests.samples import brute, rows_of, table

BITS = 16


def some(n, seed=1, bits=BITS, spread=6):
    """Ids and clustered codes, some of them equal."""
    rng = random.Random(seed)
    hubs = [rng.getrandbits(bits) for _ in range(max(1, n // 8))]
    return [(i, rng.choice(hubs) ^ sum(1 << rng.randrange(bits) for _ in range(rng.randrange(spread // 2)))) for i in range(n)]


def frame(spark, rows):
    return spark.createDataFrame(rows, "id long, code long")


def asks(spark, rows):
    return spark.createDataFrame(rows, "query_id long, code long")


def consistent(built):
    """Nodes, counts, edges and roots are exactly those of the walks."""
    walks = built.walks.select("code", "node_id", "parent_id").distinct()
    assert rows_of(built.nodes.select("node_id", "freq")) == rows_of(index.passing(walks).select("node_id", "freq"))
    links = walks.where("parent_id is not null").select("parent_id", F.col("node_id").alias("child_id")).distinct()
    assert rows_of(built.edges.select("parent_id", "child_id")) == rows_of(links)
    assert rows_of(built.roots.select("node_id")) == rows_of(walks.where("parent_id is null").select("node_id").distinct())
    assert rows_of(built.codes) == rows_of(walks.select("code").distinct())


@pytest.fixture(scope="module")
def rows():
    return some(160)


@pytest.mark.parametrize("kind", ["pattern", "deep", "segment", "trie"])
def test_deletes_follow_walks(spark, rows, kind):
    data = frame(spark, rows)
    build = {
        "pattern": lambda: index.build_pattern(data, BITS, window=4, step=2), "deep": lambda: index.build_index(data, BITS, window=3, max_depth=3),
        "segment": lambda: index.build_segment(data, BITS, 4), "trie": lambda: index.build_trie(data, BITS),
    }[kind]
    built = index.kept_apart(build())
    consistent(built)
    left = [r for r in rows if r[0] % 3]
    shrunk = maintenance.without_rows(built, data.where("id % 3 = 0").select("id"))
    shrunk = index.kept_apart(shrunk)
    consistent(shrunk)
    assert rows_of(shrunk.codes) == sorted({(c,) for _, c in left})
    ask = [(k, c) for k, c in rows[:12]]
    assert rows_of(search.select_batch(shrunk, asks(spark, ask), 3)) == brute(left, ask, 3)
    assert rows_of(search.select_codes(shrunk, asks(spark, ask), 3, verify=False).where("code is not null").join(frame(spark, left).select("code").distinct(), "code", "left_semi").select("query_id", "code")) == sorted(
        {(q, c) for q, x in ask for _, c in left if (x ^ c).bit_count() <= 3}
    )


def test_inserts_follow_walks(spark, rows):
    old, new = rows[:120], [(1000 + i, c) for i, c in some(60, 2)] + [(2000, rows[0][1]), (2001, rows[0][1])]
    built = index.build_index(frame(spark, old), BITS, window=4, max_depth=3)
    built = index.kept_apart(built)
    grown, rest = index.with_rows(built, frame(spark, new))
    grown = index.kept_apart(grown)
    consistent(grown)
    waiting = rows_of(rest)
    assert 0 < len(waiting) < len(new)
    now = old + [r for r in new if r not in waiting]
    ask = [(k, c) for k, c in rows[:12]]
    assert rows_of(search.select_batch(grown, asks(spark, ask), 3)) == brute(now, ask, 3)


def test_a_maintained_index_keeps_no_dead_codes(spark, rows, tmp_path):
    data = frame(spark, rows)
    kept = maintenance.MaintainedIndex.build(data, BITS, window=4)
    gone = kept.delete(data.where("id % 2 = 0").select("id")).insert(frame(spark, [(5000, 0), (5001, 65535)]))
    now = [r for r in rows if r[0] % 2] + [(5000, 0), (5001, 65535)]
    ask = [(k, c) for k, c in rows[:10]] + [(99, 1)]
    want = sorted({(q, c, (x ^ c).bit_count()) for q, x in ask for _, c in now if (x ^ c).bit_count() <= 3})
    assert rows_of(gone.select_codes(asks(spark, ask), 3)) == want
    flushed = maintenance.stored(gone.flush(), str(tmp_path / "index"))
    consistent(flushed.index)
    assert rows_of(flushed.index.codes) == sorted({(c,) for _, c in now})
    assert rows_of(search.select_codes(flushed.index, asks(spark, ask), 3)) == want
    assert rows_of(flushed.select(asks(spark, ask), 3)) == brute(now, ask, 3)


def test_merged_counts_count_a_code_once(spark, rows):
    halves = [frame(spark, rows[:100]), frame(spark, rows[60:])]
    merged = index.merge_indexes([index.build_pattern(h, BITS, window=4) for h in halves])
    merged = index.kept_apart(merged)
    consistent(merged)


def pairs(left, right, h):
    return sorted((a, b, (x ^ y).bit_count()) for a, x in left for b, y in right if (x ^ y).bit_count() <= h)


@pytest.mark.parametrize(
    ("n", "m", "h", "limits", "method"),
    [
        (60, 90, 3, {}, "scan"), (60, 90, 2, {"scan_comparisons": 0}, "ball"), (90, 60, 2, {"scan_comparisons": 0}, "ball"),
        (60, 90, 2, {"scan_comparisons": 0, "few_queries": 0}, "pattern"), (90, 60, 2, {"scan_comparisons": 0, "ball_codes": 0}, "pattern"),
        (60, 90, 4, {"scan_comparisons": 0, "ball_codes": 0}, "block10"), (60, 90, 15, {"scan_comparisons": 0, "ball_codes": 0}, "scan"),
    ],
)
def test_every_choice_of_the_planner_joins(spark, n, m, h, limits, method):
    left, right = some(n, 3), some(m, 4)
    assert planner.explain_choice(max(n, m), min(n, m), BITS, h, **limits)["method"] == method
    found = join.hamming_join(frame(spark, left), frame(spark, right), BITS, h, limits=limits)
    assert rows_of(found.select("r_id", "s_id", "dist")) == pairs(left, right, h)


def test_default_threshold_and_length_take_the_pattern_index():
    assert planner.explain_choice(1_000_000, 10_000, 32, 3)["method"] == "pattern"


def test_a_mode_that_sends_too_much_is_refused(spark, rows):
    data = frame(spark, rows)
    for mode in ("leafy", "leafless"):
        with pytest.raises(ValueError, match="sharded"):
            join.pattern_join(data, data, BITS, 2, mode=mode, cap=100)
    assert rows_of(join.pattern_join(data, data, BITS, 2, cap=100)) == pairs(rows, rows, 2)


def test_no_range_holds_all_codes_of_a_large_table(spark, monkeypatch):
    """Ranges, depth and roots follow the number of codes."""
    monkeypatch.setattr(index, "CODES_PER_PART", 50)
    rows = some(600, 5, 24, 14)
    built = index.build_index(frame(spark, rows), 24).ready()
    assert built.windows.where("level = 0").select("part").distinct().count() >= len({c for _, c in rows}) // 100
    assert index.depth_for(10**9, 8) == 8 and index.depth_for(100, 8) == 1
    ask = [(k, c) for k, c in rows[:10]]
    assert rows_of(search.select_batch(built, asks(spark, ask), 3)) == brute(rows, ask, 3)
    consistent(built)
