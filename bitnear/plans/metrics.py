"""Cost and accuracy measures: sizes, bounds, shuffle models, timers."""

from __future__ import annotations

import json
import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from pathlib import Path
from statistics import mean, pstdev

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bitnear.operators.index import CodeIndex

#: Bytes of a node (id, mask, value, count), an edge (two ids and a pattern), a code and a leaf entry, as joins send them.
NODE, EDGE, CODE, LEAF = 28, 32, 8, 8


def index_stats(index: CodeIndex) -> DataFrame:
    """``nodes, edges, roots, codes, search_bound``: the bound is nodes + edges."""
    counts = [frame.agg(F.count(F.lit(1)).alias(name)) for name, frame in (("nodes", index.nodes), ("edges", index.edges), ("roots", index.roots), ("codes", index.codes))]
    out = counts[0]
    for other in counts[1:]:
        out = out.crossJoin(other)  # one row each
    return out.withColumn("search_bound", F.col("nodes") + F.col("edges"))


def index_bytes(index: CodeIndex) -> DataFrame:
    """``leafy, leafless`` bytes by field widths."""
    stats = index_stats(index)
    inner = F.col("nodes") * NODE + F.col("edges") * EDGE
    if not index.leafy:
        return stats.select(F.lit(None).cast("long").alias("leafy"), inner.alias("leafless"))
    rows = index.leaves.agg(F.count(F.lit(1)).alias("rows"))
    return stats.crossJoin(rows).select((inner + F.col("codes") * CODE + F.col("rows") * LEAF).alias("leafy"), inner.alias("leafless"))


def block_table_bytes(rows: int, tables: int) -> int:
    """A copy of (key, code, id) per table."""
    return tables * rows * 24


def shuffle_model(m: int, n: int, dims: int, parts: int, index_size: int, tables: int = 10, replicas: float = 1.0, candidates: int = 0) -> dict[str, int]:
    """Bytes moved by each join: data sent to every part, exact pivot join, block tables, pattern index A and B."""
    row, coded = dims * 4 + 8, 16
    return {
        "send_data": m * row * parts + n * row,
        "pivot_join": int(n * replicas) * row + m * row,
        "block_tables": tables * (m + n) * coded,
        "pattern_leafy": (index_size + m * LEAF) * parts + n * coded,
        "pattern_leafless": index_size * parts + n * coded + candidates * coded + m * coded,
    }


def time_runs(run: Callable[[], DataFrame], runs: int = 8, timeout: float | None = None) -> dict[str, float | int | None]:
    """Seconds of ``runs`` runs into the noop sink, after a warm-up; None (did not finish) once past ``timeout``."""
    times = []
    for k in range(runs + 1):
        begin = time.monotonic()
        run().write.format("noop").mode("overwrite").save()
        took = time.monotonic() - begin
        if timeout is not None and took > timeout:
            return {"mean": None, "spread": None, "runs": k}
        if k:
            times.append(took)
    return {"mean": mean(times), "spread": pstdev(times), "runs": runs}


@contextmanager
def phase(times: dict[str, float], name: str) -> Iterator[None]:
    """Adds the seconds of a block to ``times[name]``."""
    begin = time.monotonic()
    try:
        yield
    finally:
        times[name] = times.get(name, 0.0) + time.monotonic() - begin


def shuffle_bytes(event_log: str) -> int:
    """Shuffle bytes written in an event log file of Spark."""
    total = 0
    with Path(event_log).open() as lines:
        for line in lines:
            event = json.loads(line)
            if event.get("Event") == "SparkListenerTaskEnd":
                total += (event.get("Task Metrics") or {}).get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    return total


def distance_histogram(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("dist").agg(F.count(F.lit(1)).alias("n"))
