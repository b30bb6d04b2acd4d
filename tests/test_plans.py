"""What plans must and must not hold."""

import pytest

from bitnear.operators import baselines, encoders, index, join, search
from tests.samples import BITS, S_CODES, queries, table


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def s(spark):
    return table(spark, S_CODES)


def test_equalities_carry_the_joins(s):
    for df in (baselines.block_join(s, s, BITS, 2), baselines.one_flip_join(s, s, BITS, 2), baselines.exact_select(s, s.withColumnRenamed("id", "query_id"))):
        text = plan(df)
        assert "NestedLoop" not in text and "Cartesian" not in text and "Python" not in text


def test_search_stays_in_the_jvm(spark, s):
    built = index.build_pattern(s, BITS, window=2)
    text = plan(search.select_batch(built.ready(), queries(spark, [(1, 3)]), 2))
    assert "Python" not in text and "Pandas" not in text and "CartesianProduct" not in text


def test_broadcast_modes(s):
    built = index.build_pattern(s, BITS, window=2)
    assert "BroadcastHashJoin" in plan(join.pattern_join(s, s, BITS, 2, mode="leafy", index=built))
    spilling = plan(join.pattern_join(s, s, BITS, 2, mode="leafless", attach="shuffle", index=built))
    assert "SortMergeJoin" in spilling and "ShuffledHashJoin" not in spilling
    assert join.choose_mode(10, 10, 10, 10) == "leafy"
    assert join.choose_mode(10, 10, 10, 2_000_000) == "leafless"
    assert join.choose_mode(10**8, 10**8, 10, 10) == "sharded"


def test_encoding_is_a_projection_of_the_scan(spark, tmp_path):
    spark.createDataFrame([(1, [0.5, -0.25], "unused")], "vec_id long, v array<float>, other string").write.parquet(str(tmp_path / "v"))
    text = plan(encoders.encode_projection(spark.read.parquet(str(tmp_path / "v")), "v", 8, 2).select("vec_id", "code"))
    assert "Exchange" not in text and "Python" not in text and "other" not in text
