"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Every query runs once to warm up and then BENCH_RUNS times (default 1) into the noop sink; the figure is the mean.
Index builds are measured apart from searches: searches run on a cached index, as the published ones do.
"""

from __future__ import annotations

import json
import os
import sys
import time
from collections.abc import Callable
from pathlib import Path

sys.path.insert(0, str(Path(__file__).parent))

from pyspark.sql import DataFrame, SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from bitnear import workloads as w  # noqa: E402
from bitnear.operators import baselines, index, join, knn, maintenance, search  # noqa: E402
from bitnear.plans import metrics, partition  # noqa: E402


#: Seconds past which a run counts as not finished; no query begins after BENCH_TOTAL seconds (default 240).
LIMIT = 60.0


def main() -> None:
    sf_dir, cpus, runs = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4"), int(os.environ.get("BENCH_RUNS", "1"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "6g")).config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    codes = w.v_codes(spark, sf_dir, 32).cache()
    rows = w.f_codes(spark, sf_dir, 32).cache()
    codes.count(), rows.count()
    many = partition.sample_rows(rows.dropDuplicates(["id"]), "id", 1000, "q").select(F.col("id").alias("query_id"), "code").cache()
    many.count()
    phases: dict[str, float] = {}
    built = {}
    for name, make in (("pattern", lambda: index.build_pattern(rows, 32)), ("segment", lambda: index.build_segment(rows, 32, 8)), ("trie", lambda: index.build_trie(rows, 32, stride=8))):
        with metrics.phase(phases, f"build_{name}"):
            built[name] = make().ready()
    rows_codes = built["pattern"].codes.select(F.col("code").alias("id"), "code").cache()
    rows_codes.count()
    kept = maintenance.MaintainedIndex(built["pattern"], spark.createDataFrame([], maintenance.DELTA))
    one_row = rows.limit(1)
    v = w.vectors(spark, sf_dir).cache()
    v.count()
    coded = knn.with_codes(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), "vec_id", "embedding", 32, 64).cache()
    coded.count()
    some = partition.sample_rows(coded, "id", 100, "q").cache()
    work: dict[str, Callable[[], DataFrame]] = {
        "encode_vectors_32": lambda: w.v_codes(spark, sf_dir, 32),
        "encode_features_32": lambda: w.f_codes(spark, sf_dir, 32),
        "encode_documents_60": lambda: w.d_codes(spark, sf_dir),
        "build_pattern": lambda: index.build_pattern(rows, 32).edges,
        "build_segment": lambda: index.build_segment(rows, 32, 8).edges,
        **{f"select1000_{k}_h3": (lambda i=i: search.select_codes(i, many, 3)) for k, i in built.items()},
        "select1000_scan_h3": lambda: baselines.scan_select(rows_codes, many, 3),
        "select1000_block10_h3": lambda: baselines.block_select(rows_codes, many, 32, 3, 5),
        "select1000_oneflip_h3": lambda: baselines.one_flip_select(rows_codes, many, 32, 3),
        "select1000_block4_h3": lambda: baselines.block_select(rows_codes, many, 32, 3, 4),
        "update_one_then_select": lambda: kept.update(one_row).select(many.limit(1), 3),
        "selfjoin_pattern_leafless_h8": lambda: join.pattern_join(codes, codes, 32, 8, mode="leafless"),
        "selfjoin_block10_h3": lambda: baselines.block_join(codes, codes, 32, 3),
        "selfjoin_scan_h8": lambda: baselines.scan_join(codes, codes, 8),
        "knn100_hamming_k50": lambda: knn.hamming_knn(coded, some, 50, 32),
        "knn100_scan_k50": lambda: knn.scan_knn(v, some.select("id", "q"), 50),
        "knn_join_pivot_k10": lambda: knn.pivot_knn_join(v, v, partition.sample_rows(v, "id", 32, "p"), 10),
        "dup_documents": lambda: w.dup_documents(spark, sf_dir),
    }
    seconds, total, begin = {}, float(os.environ.get("BENCH_TOTAL", "240")), time.monotonic()
    for name, run in work.items():
        if time.monotonic() - begin < total:
            seconds[name] = round(metrics.time_runs(run, runs, timeout=LIMIT)["mean"] or LIMIT, 3)
    sizes = {k: i.edges.count() + i.nodes.count() for k, i in built.items()}
    print(json.dumps({"metric": "bitnear_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(sf_dir).name, "index_nodes_and_edges": sizes, "distinct_codes": built["pattern"].codes.count(), "phases": {k: round(x, 3) for k, x in phases.items()}, "not_run": [k for k in work if k not in seconds], "cut_off": [k for k, x in seconds.items() if x >= LIMIT]}))
    spark.stop()


if __name__ == "__main__":
    main()
