"""Joins of events in crowded slots, and what a join of calm slots costs: rows are coded once and copied for slots only."""

import random

import pytest
from pyspark.sql import functions as F

from bitnear import workloads
from bitnear.operators import encoders
from bitnear.streaming.select import EVENT_SCALES, near_in_time


def drawn(spark, rng, n, code):
    rows = [(i, rng.choice([5, 30, rng.randrange(-2000, 2000)]), code(rng)) for i in range(n)]
    return rows, spark.createDataFrame(rows, "event_id long, sec long, code long").select("event_id", F.timestamp_seconds("sec").alias("at"), "code")


def pairs(left, right, h, seconds):
    return sorted((a, b, (x ^ y).bit_count()) for a, s, x in left for b, t, y in right if a != b and x is not None and y is not None and abs(s - t) <= seconds and (x ^ y).bit_count() <= h)


@pytest.mark.parametrize("code", [lambda rng: rng.choice([0, 1, 3, 7, None]), lambda rng: rng.randrange(1 << 15), lambda rng: rng.choice([9, 9, 11, rng.randrange(1 << 15)]), lambda rng: rng.choice([9, *[rng.randrange(1 << 15)] * 3])], ids=["alike", "different", "most alike", "some alike"])
def test_crowded_slots_lose_no_pair(spark, code):
    rng = random.Random(5)
    (left, a), (right, b) = drawn(spark, rng, 150, code), drawn(spark, rng, 90, code)
    for x, y, p, q in ((a, a, left, left), (a, b, left, right), (b, a, right, left)):
        met = near_in_time(x, y, 15, 2, 100, crowd=8)
        assert met._jdf.queryExecution().analyzed().toString().count("left_piece")
        assert sorted(map(tuple, met.collect())) == pairs(p, q, 2, 100)


def test_calm_slots_copy_rows_for_slots_only(spark):
    _, events = drawn(spark, random.Random(7), 60, lambda rng: rng.randrange(256))
    assert near_in_time(events, events, 8, 2, 600)._jdf.queryExecution().optimizedPlan().toString().count("Generate ") == 1


def test_events_are_coded_once(spark):
    plan = workloads.events_near_in_time(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "zip_with" not in plan and "get_json_object" not in plan


def test_features_in_arrays_are_the_same_codes(spark):
    rng = random.Random(9)
    rows = [tuple(None if rng.random() < 0.05 else rng.choice([0.0, rng.gauss(0, 10.0 ** rng.randrange(6)), 100.0]) for _ in EVENT_SCALES) for _ in range(200)] + [(float("nan"), 1.0, 2.0, 3.0)]
    table = spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], ["id", *EVENT_SCALES])
    one, two = (sorted(map(tuple, f(table, EVENT_SCALES, 32, 3).select("id", "code").collect())) for f in (encoders.encode_features, encoders.encode_features_batched))
    assert one == two and {c is None for _, c in one} == {True, False}


def test_features_beyond_a_long_are_exact(spark):
    w = encoders.projection_weights(2, 8, 1)
    table = spark.createDataFrame([(8.0e12, -8.0e12), (8.0e12, 0.0)], ["x", "y"])
    found = [r["code"] for r in encoders.encode_features_batched(table, {"x": 1.0, "y": 1.0}, 8).collect()]
    q = [[int((v - 0.5) * encoders.QUANTUM + 0.5) for v in r] for r in table.collect()]
    assert found == [sum((sum(a * b for a, b in zip(r, p)) > 0) << (7 - k) for k, p in enumerate(w)) for r in q]


def test_streams_give_the_pairs_of_batches(spark, tmp_path):
    rows, events = drawn(spark, random.Random(11), 60, lambda rng: rng.choice([5, 4, None, rng.randrange(256)]))
    events.write.parquet(str(tmp_path / "events"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "events"))
    met = near_in_time(stream, stream, 8, 2, 600).writeStream.format("memory").queryName("near_streams").trigger(availableNow=True).start()
    met.awaitTermination(120)
    assert sorted(map(tuple, spark.table("near_streams").collect())) == pairs(rows, rows, 2, 600)
