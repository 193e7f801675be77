"""Queries run over whole tables."""

import pytest

import __spark_entry__  # noqa: F401  registers the queries
from chronofrag.registry import ORACLES, QUERIES
from tests.conftest import SMALL

WHOLE = ["join_natural_time", "join_intersection", "op_sweep_pairs_udtf", "w11b_three_way_pattern", "baseline_nested_loop_w01", "baseline_single_w01"]


@pytest.mark.parametrize("name", WHOLE)
def test_sql_has_no_subset(name):
    assert not any(x in ORACLES[name] for x in ("supp <=", "ts < 100)", "172800000000", "1036800000000"))


def test_all_suppliers_are_joined(spark):
    assert QUERIES["join_natural_time"](spark, SMALL).select("x_supp").distinct().count() == 10
