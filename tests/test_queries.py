"""Every registered query against its SQL on the smallest tables."""

import math

import pytest

import __spark_entry__ as entry_module
from chronofrag.registry import ORACLES, QUERIES
from tests.conftest import SMALL


def plain(value):
    if value is None or isinstance(value, float) and math.isnan(value):
        return None
    return f"{value:.6g}" if isinstance(value, float) else str(value)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, duck, name):
    df = QUERIES[name](spark, SMALL)
    columns = sorted(df.columns)
    got = sorted([tuple(plain(r[c]) for c in columns) for r in df.collect()], key=str)
    out = duck.execute(ORACLES[name])
    names = [d[0] for d in out.description]
    assert sorted(names) == columns
    rows = [dict(zip(names, r, strict=True)) for r in out.fetchall()]
    assert got == sorted([tuple(plain(r[c]) for c in columns) for r in rows], key=str)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_query_runs(spark, name):
    assert QUERIES[name](spark, SMALL).count() > 0


def test_entry(spark):
    assert entry_module.entry(spark).count() > 0
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())
