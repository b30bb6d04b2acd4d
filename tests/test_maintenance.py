import pytest
from pyspark.sql import functions as F

from bitnear.functions import sqlapi
from bitnear.operators import encoders, index, knn, maintenance, scaleup, search
from bitnear.plans import metrics
from bitnear.sources import tables
from bitnear.streaming import select as streams
from tests.samples import BITS, S_CODES, brute, queries, rows_of, table


@pytest.fixture(scope="module")
def s(spark):
    return table(spark, S_CODES)


def test_changes(spark, s):
    rows = {int(k): int(v, 2) for k, v in S_CODES.items()}
    ask = [(1, int("101100010", 2))]
    kept = maintenance.MaintainedIndex.build(s, BITS, window=2)

    def answer(m):
        return rows_of(m.select(queries(spark, ask), 3))

    gone = kept.delete(spark.createDataFrame([(3,), (77,)], "id long"))
    assert answer(gone) == [x for x in brute(rows.items(), ask, 3) if x[1] != 3]
    assert rows_of(gone.deleted()) == [(3, 1), (77, 0)]
    back = gone.insert(s.where("id = 3"))
    assert answer(back) == answer(kept) == answer(back.flush()) == answer(back.compact())
    moved = kept.update(spark.createDataFrame([(6, 0)], "id long, code long"))
    assert answer(moved) == [x for x in brute(rows.items(), ask, 3) if x[1] != 6]
    assert moved.flush(10) is moved and moved.flush(0).version == 1
    assert answer(moved.flush()) == answer(moved)


def test_store(spark, s, tmp_path):
    built = index.build_pattern(s, BITS, window=2)
    again = tables.read_index(spark, tables.write_index(built, str(tmp_path), 1))
    ask = queries(spark, [(1, int("101100010", 2))])
    assert rows_of(search.select_batch(again, ask, 3)) == rows_of(search.select_batch(built, ask, 3))
    tables.write_codes(s, str(tmp_path / "codes"), 2)
    assert rows_of(spark.read.parquet(str(tmp_path / "codes")).select("id", "code")) == rows_of(s)


def test_scale_up(spark):
    df = spark.createDataFrame([(0, 1.0, 5.0), (1, 2.0, 5.0), (2, 4.0, 7.0)], "id long, a double, b double")
    assert rows_of(scaleup.scale_up(df, "id", ["a", "b"], 2)) == [(0, 0, 1.0, 5.0), (1, 0, 2.0, 5.0), (2, 0, 4.0, 7.0), (3, 1, 2.0, 7.0), (4, 1, 4.0, 7.0), (5, 1, 4.0, 7.0)]


def test_measures(spark, s):
    built = index.build_pattern(s, BITS, window=2)
    stats = metrics.index_stats(built).first()
    assert (stats["nodes"], stats["edges"], stats["search_bound"]) == (12, 12, 24)
    size = metrics.index_bytes(built).first()
    assert size["leafy"] > size["leafless"]
    model = metrics.shuffle_model(1000, 1000, 64, 16, 20_000)
    assert model["pattern_leafless"] < model["pattern_leafy"] < model["send_data"]


def test_sql_names(spark, s):
    sqlapi.register(spark)
    s.createOrReplaceTempView("codes_for_sql")
    found = spark.sql(f"SELECT id, hamming(code, {int('101100010', 2)}) AS d FROM codes_for_sql WHERE hamming(code, {int('101100010', 2)}) <= 3")
    assert rows_of(found) == [(0, 3), (3, 2), (4, 2), (6, 1)]
    assert "Python" not in found._jdf.queryExecution().toString()
    assert spark.sql("SELECT count(*) AS n FROM hamming_ball(5L, 2, 9)").first()["n"] == 1 + 9 + 36


def test_pivot_join_is_exact_and_recall_counts(spark):
    import random

    rng = random.Random(1)
    rows = [(i, [rng.gauss(0, 1) + 4 * (i % 3) for _ in range(4)]) for i in range(60)]
    v = knn.quantised_vectors(spark.createDataFrame(rows, "id long, v array<double>"), "id", "v")
    exact = knn.scan_knn(v, v, 4)
    assert rows_of(knn.pivot_knn_join(v, v, v.where("id < 5"), 4)) == rows_of(exact)
    full = knn.precision_recall(exact, exact).first()
    assert (full["precision"], full["recall"]) == (1.0, 1.0)
    assert knn.precision_recall(exact.where("false"), exact).first()["precision"] is None


def test_encoders_and_nulls(spark):
    df = spark.createDataFrame([(1, "Alpha beta gamma"), (2, "alpha, beta; GAMMA"), (3, ""), (4, None)], "id long, t string")
    codes = {r["id"]: r["code"] for r in encoders.encode_text(df, "t", 64).collect()}
    assert codes[1] == codes[2] and codes[3] is None and codes[4] is None
    vec = spark.createDataFrame([(i, [float((i * k) % 7 - 3) for k in range(1, 7)]) for i in range(50)] + [(50, None)], "id long, v array<double>")
    model = encoders.fit_spectral(vec, "v", 8)
    coded = model.encode(vec, "v")
    assert coded.where("code is null").count() == 1 and coded.select("code").distinct().count() > 5
    assert not encoders.needs_refit(model, 5) and encoders.needs_refit(model, 50)


def test_stream_equals_batch(spark, s, tmp_path):
    s.select(F.col("id").alias("query_id"), "code").write.parquet(str(tmp_path / "in"))
    built = index.build_pattern(s, BITS, window=2)
    stream = spark.readStream.schema("query_id long, code long").parquet(str(tmp_path / "in"))
    run = streams.stream_select(stream, built, 3)
    query = search.select_batch(built, spark.read.parquet(str(tmp_path / "in")), 3)
    out = stream.writeStream.foreachBatch(lambda batch, _: streams.stream_select(batch, built, 3).write.mode("append").parquet(str(tmp_path / "out"))).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    out.awaitTermination()
    assert run.isStreaming and rows_of(spark.read.parquet(str(tmp_path / "out"))) == rows_of(query)
