"""Joins of events in time: slots lose no pair, and carry the join."""

import random
import re

from pyspark.sql import functions as F

from bitnear.streaming.select import near_in_time


def test_near_in_time_joins_by_slots(spark):
    rng = random.Random(3)
    rows = [(i, rng.choice([0, 600, 1200, rng.randrange(-4000, 4000)]), rng.choice([5, 4, 7, None, rng.randrange(256)])) for i in range(120)]
    events = spark.createDataFrame(rows, "event_id long, sec long, code long").select("event_id", F.timestamp_seconds("sec").alias("at"), "code")
    met = near_in_time(events, events, 8, 2, 600)
    found = sorted(map(tuple, met.collect()))
    assert found == sorted((a, b, (x ^ y).bit_count()) for a, s, x in rows for b, t, y in rows if a != b and x is not None and y is not None and abs(s - t) <= 600 and (x ^ y).bit_count() <= 2)
    joins = [x for x in met._jdf.queryExecution().executedPlan().toString().splitlines() if "Join [" in x]
    assert joins and all(re.search(r"left_slot", x) for x in joins)
