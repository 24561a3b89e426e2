import duckdb
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from netcorr.functions import accuracy
from netcorr.functions.draws import mix_numpy, mix_sql, with_mix
from netcorr.plans.planner import Sizes, choose


def test_draws_agree_in_spark_duckdb_and_numpy(spark):
    df = with_mix(spark.range(2000).select(F.col("id").alias("a"), (F.col("id") % 17).alias("b")), "x", "a", "b", 5, seed=9)
    own = [r["x"] for r in df.orderBy("a").collect()]
    other = [r[0] for r in duckdb.sql(f"SELECT {mix_sql('a', 'b', '5', 9)} FROM (SELECT range AS a, range % 17 AS b FROM range(2000)) ORDER BY a").fetchall()]
    assert own == other == mix_numpy(np.arange(2000), np.arange(2000) % 17, 5, 9).tolist()
    assert 0.45 < np.mean(own) / 2**32 < 0.55


def test_a_filter_on_a_draw_is_not_expanded(spark):
    plan = with_mix(spark.range(10), "x", "id", 1, 2).where("x < 5")._jdf.queryExecution().optimizedPlan().toString()
    assert len(plan) < 20_000


def test_sample_sizes():
    assert [accuracy.walks_needed(0.05, 0.05), accuracy.walks_needed(0.02, 0.05)] == [738, 4612]
    assert accuracy.walk_error(600, 0.05) == pytest.approx(0.0554, abs=1e-4)
    got = [accuracy.starts_needed(*x) for x in ((0.1, 1e-4, 0.05), (0.1, 1e-5, 0.05), (0.1, 1e-3, 0.05), (0.2, 1e-3, 0.1), (0.05, 1e-5, 0.05))]
    assert got == [211, 187, None, 44, 770]
    assert accuracy.starts_needed_iterative(0.1, 0.05) == 185


@given(st.integers(3, 10_000), st.data())
@settings(max_examples=50, deadline=None)
def test_heuristic_grows_with_the_set(n, data):
    m = data.draw(st.integers(1, n - 1))
    assert 0 <= accuracy.null_heuristic(n, m) <= accuracy.null_heuristic(n, m + 1) <= 1 + 1e-12
    assert accuracy.null_heuristic(n, n) == pytest.approx(1)


def test_sql_functions(spark):
    accuracy.register_sql(spark)
    row = spark.sql("SELECT decay_weight(1), null_mean(9, 9), walks_needed(0.05D, 0.05D), z_score(1D, 0D, 4D), z_score(1D, 0D, 0D)").first()
    assert list(row) == pytest.approx([1.0, 1.0, 738, 0.5, None])


def test_planner():
    assert choose(Sizes(25, 148, 3, 3, 3, largest_component=25), exact=True).method == "dense"
    assert choose(Sizes(10**6, 10**7, 100, 100, 1)).method == "all_starts"
    assert choose(Sizes(10**6, 10**6, 1000, 1000, 50)).method == "local_walks"
    assert choose(Sizes(10**6, 10**7, 1000, 100, 50)).method == "walk_index"
    assert choose(Sizes(10**9, 10**9, 1000, 1000, 50), iterations=3).method == "iterative"
    assert choose(Sizes(10**9, 10**11, 1000, 1000, 50)).method == "walks"
