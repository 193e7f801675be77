"""Totals of joins that have far more results than any run could list: every lifespan meets every other."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__  # noqa: F401  registers the queries
from chronofrag.registry import QUERIES

N = 300_000  # orders and lines
TYPED = 3_000  # events of a type, of one user each


@pytest.fixture(scope="module")
def crowd(spark, tmp_path_factory):
    """Orders from tick 10 on, lines in [790, 840), events from the last day on."""
    at = str(tmp_path_factory.mktemp("crowd"))

    def day(text):
        return F.lit(text).cast("timestamp_ntz")

    key = F.col("id")
    spark.range(N).select(
        key.alias("o_orderkey"), key.alias("o_custkey"), F.lit("O").alias("o_orderstatus"), F.lit(1.0).alias("o_totalprice"),
        day("1995-01-11").alias("o_orderdate"), F.lit("1-URGENT").alias("o_orderpriority"),
    ).write.parquet(f"{at}/orders.parquet")
    spark.range(N).select(
        key.alias("l_orderkey"), key.alias("l_partkey"), key.alias("l_suppkey"), F.lit(1).alias("l_linenumber"), F.lit(50.0).alias("l_quantity"),
        F.date_add(F.lit("1995-01-01").cast("date"), 790).cast("timestamp_ntz").alias("l_shipdate"),
    ).write.parquet(f"{at}/lineitem.parquet")
    kinds = F.array(*[F.lit(k) for k in ("purchase", "error", "signup")])
    spark.range(3 * TYPED).select(
        key.alias("event_id"), day("2024-01-30").alias("ts"), key.alias("user_id"), F.element_at(kinds, (key % 3 + 1).cast("int")).alias("event_type"), F.lit(1.0).alias("value"),
    ).write.parquet(f"{at}/events.parquet")
    return at


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_auto_w05(spark, crowd):
    assert rows(QUERIES["auto_w05"](spark, crowd)) == [("1-URGENT", N * N, 50 * N * N)]


def test_baseline_matrix_w14(spark, crowd):
    assert rows(QUERIES["baseline_matrix_w14"](spark, crowd)) == [(N * N, 50 * N * N)]


def test_join_intersection(spark, crowd):
    assert rows(QUERIES["join_intersection"](spark, crowd)) == [(790, N * N, 50 * N * N, 840 * N * N)]


def test_layout_heterogeneous_ranged_anew_w05(spark, crowd):
    assert rows(QUERIES["layout_heterogeneous_ranged_anew_w05"](spark, crowd)) == [("1-URGENT", N * N, 50 * N * N)]


def test_w11b_three_way_pattern(spark, crowd):
    each = TYPED * TYPED, TYPED * TYPED * 86_400_000_000
    assert rows(QUERIES["w11b_three_way_pattern"](spark, crowd)) == [(user, *each) for user in range(0, 3 * TYPED, 3)]


def test_baseline_single_w01(spark, crowd):
    assert rows(QUERIES["baseline_single_w01"](spark, crowd)) == [(supp, 1, 50) for supp in range(N)]


def test_grid_w11b(spark, crowd):
    each = TYPED * TYPED, TYPED * TYPED * 86_400_000_000
    assert rows(QUERIES["grid_w11b"](spark, crowd)) == [(user, *each) for user in range(0, 3 * TYPED, 3)]


def test_layout_levels_w14(spark, crowd):
    assert rows(QUERIES["layout_levels_w14"](spark, crowd)) == [(N * N, 50 * N * N)]


def test_w14_inequality_count(spark, crowd):
    assert rows(QUERIES["w14_inequality_count"](spark, crowd)) == [(N * N, 50 * N * N)]
