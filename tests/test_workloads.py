"""Registered queries on small tables of their own."""

import random

import pytest

from bitnear import workloads


@pytest.fixture(scope="module")
def sf_dir(spark, tmp_path_factory):
    rng = random.Random(4)
    rows = [(i, [rng.gauss(0, 1) for _ in range(64)], i % 3) for i in range(1000)]
    path = str(tmp_path_factory.mktemp("sf"))
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{path}/embeddings.parquet")
    return path


def test_searches_ask_every_fiftieth_row(spark, sf_dir):
    found = workloads.knn_hamming(spark, sf_dir).groupBy("query_id").count().collect()
    assert sorted(map(tuple, found)) == [(i, 50) for i in range(0, 1000, 50)]
    measured = workloads.precision_recall(spark, sf_dir).first()
    assert (measured["found"], measured["wanted"]) == (1000, 1000)
    asked = workloads.search_trace(spark, sf_dir).where("step = 0").select("query_id").distinct().count()
    assert asked == 20


def test_topics_use_all_documents(spark, tmp_path, monkeypatch):
    from pyspark.ml import clustering

    spark.createDataFrame([(i, f"river stone w{i} w{i + 1} w{i + 2}") for i in range(30)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    made, fit = [], clustering.LDA.fit

    def recorded(lda, df):
        made.append((lda.getK(), lda.getMaxIter(), lda.getSubsamplingRate()))
        return fit(lda, df)

    monkeypatch.setattr(clustering.LDA, "fit", recorded)
    assert workloads.encode_topics(spark, str(tmp_path)).count() == 30
    assert made == [(250, 10, 1.0)]


def test_feature_answers_are_counted_without_rows(spark, tmp_path):
    rows = [(i // 4, i % 4, float(i % 3), 1000.0 * (i % 5), 0.01 * (i % 7), 0.02) for i in range(400)]
    spark.createDataFrame(rows, "l_orderkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double").write.parquet(f"{tmp_path}/lineitem.parquet")
    codes = [(r["id"], r["code"]) for r in workloads.f_codes(spark, str(tmp_path)).collect()]
    expected = {}
    for q, a in codes:
        for _, b in codes if q % 50 == 0 else ():
            if (d := (a ^ b).bit_count()) <= 1:
                expected[q, d] = expected.get((q, d), 0) + 1
    found = workloads.select_features_pattern(spark, str(tmp_path))
    assert {(r["query_id"], r["dist"]): r["n"] for r in found.collect()} == expected
    reads = [x for x in found._jdf.queryExecution().executedPlan().toString().splitlines() if "FileScan" in x and "l_extendedprice" in x]
    assert not reads  # rows were counted by code before, and queries encoded once
