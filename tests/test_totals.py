"""Totals without results against the results themselves."""

import random

import pytest

from chronofrag.operators import algebra, baselines
from chronofrag.operators.execute import Other, temporal_join, theta_join
from chronofrag.operators.totals import Unsummable, condense, level_totals, matrix_totals, single_totals, temporal_totals, weighted_totals
from chronofrag.plans.predicates import Compare, Conj, Equal, Residual, times
from chronofrag.sources.fragments import equal_width, explicit, fragment
from chronofrag.sources.relations import TemporalRelation
from chronofrag.workloads import totals

NOW = 40
X, Y = times("x"), times("y")


def rel(spark, seed, n=60, shortest=0, now=NOW):
    """Ties, repeats, lifespans of no tick, some on the edges, and null keys."""
    rng, rows = random.Random(seed), []
    for i in range(n):
        ts = rng.choice([0, 10, 20, now - 1, rng.randrange(now)])
        te = min(now, ts + rng.choice([shortest, shortest, 1, 5, 10, now]))
        rows.append((i, rng.choice(["a", "b", None]), ts, max(te, ts)))
    rows += rows[:5]
    return TemporalRelation(spark.createDataFrame(rows, "id bigint, k string, ts bigint, te bigint"), ("id",), now)


def rows(df):
    columns = sorted(df.columns)
    return sorted([tuple(r[c] for c in columns) for r in df.collect()], key=str)


def clique(names, *more):
    return Conj.of(algebra.clique(list(names)), *more)


@pytest.mark.parametrize("options", [{}, {"n": 4}, {"n": 40}, {"bounds": explicit([0, 1, 10, 11, 39], NOW)}, {"n": 4, "cell_rows": 3}, {"n": 4, "layout": {"x": "te", "y": "other"}}], ids=str)
@pytest.mark.parametrize("names", ["xy", "xyz"])
def test_swept_totals(spark, options, names):
    rels = {a: rel(spark, i) for i, a in enumerate(names)}
    conj = clique(names, Compare("y", "id", "<", 40))
    for keys in ([], ["y.k"]):
        assert rows(temporal_totals(rels, conj, *keys, **options)) == rows(totals(theta_join(rels, conj), rels, *keys))


def test_fine_ticks_pass_64_bits(spark):
    """Products of three operands' numbers and of microseconds stay exact."""
    now = 30 * 86_400_000_000
    one = TemporalRelation(spark.range(3_000_000).selectExpr("id", "0L AS ts", f"{now}L AS te"), ("id",), now)
    few = TemporalRelation(spark.range(1).selectExpr("id", f"{now - 2}L AS ts", f"{now}L AS te"), ("id",), now)
    out = temporal_totals({"x": few, "y": one, "z": one}, clique("xyz"), n=3)
    assert rows(out) == [(9 * 10**12, 18 * 10**12)]


def test_grids_levels_and_one_task(spark):
    rels = {"x": rel(spark, 3), "y": rel(spark, 4)}
    same = Equal("x", "k", "y", "k")
    for keys in ([], ["y.k"]):
        want = rows(totals(theta_join(rels, clique("xy")), rels, *keys))
        assert rows(matrix_totals(rels, clique("xy"), 3, 4, *keys)) == want
        assert rows(totals(baselines.matrix(rels, clique("xy"), 3, 4), rels, *keys)) == want
        assert rows(single_totals(rels, clique("xy", same), *keys)) == rows(totals(theta_join(rels, clique("xy", same)), rels, *keys))
        for widths in ([2, 7, NOW], [3], [1, 4]):
            assert rows(level_totals(rels, clique("xy"), widths, *keys)) == want


def test_one_task_holds_the_sweep(spark):
    rels = {"x": rel(spark, 3), "y": rel(spark, 4)}
    plan = single_totals(rels, clique("xy", Equal("x", "k", "y", "k")), "x.k")._jdf.queryExecution().executedPlan().toString()
    assert "RoundRobinPartitioning(1)" in plan or "SinglePartition" in plan


@pytest.mark.parametrize("strategy", ["fragments", "auto"])
def test_condensed_operands(spark, strategy):
    rels = {"x": rel(spark, 5, shortest=1), "y": rel(spark, 6, shortest=1)}
    for atoms in (algebra.contain(), algebra.BASIC["meets"], (*algebra.intersect(), Equal("x", "k", "y", "k"))):
        conj = Conj.of(atoms, Compare("y", "id", ">", 9))
        for keys in ([], ["x.k", "y.k"]):
            few = condense(rels, conj, keys)
            assert rows(weighted_totals(temporal_join(few, conj, strategy=strategy), few, *keys)) == rows(totals(theta_join(rels, conj), rels, *keys))
    assert condense(rels, Conj.of(algebra.contain()))["x"].df.count() < rels["x"].df.count()


def test_condensed_operand_of_an_own_layout(spark):
    own = explicit([0, 7, 21], NOW)
    rels = {"x": rel(spark, 5, shortest=1), "y": rel(spark, 6, shortest=1)}
    conj = Conj.of(algebra.contain(), Y.ts < 25)
    few = condense(rels, conj, ["x.k"])
    stored = TemporalRelation(fragment(few["y"].df, own), few["y"].row_id, NOW)
    out = temporal_join({"x": few["x"], "y": stored}, conj, layout={"y": Other(own, "ts", "pid")}, bounds=equal_width(5, NOW))
    assert rows(weighted_totals(out, few, "x.k")) == rows(totals(theta_join(rels, conj), rels, "x.k"))


def test_no_results(spark):
    rels = {"x": rel(spark, 1), "y": rel(spark, 2)}
    for conj in (clique("xy", Compare("x", "id", "<", 0)), clique("xy", X.ts < 0)):
        assert rows(temporal_totals(rels, conj)) == [(0, None)]
        assert rows(temporal_totals(rels, conj, "x.k")) == []


def test_what_a_sweep_cannot_count_is_refused(spark):
    rels = {"x": rel(spark, 1), "y": rel(spark, 2)}
    for conj in (Conj.of(algebra.contain()), clique("xy", Residual("{x}.id <> {y}.id", ("x", "y"))), clique("xy", X.te < Y.te), clique("xy", X.ts < 3, Y.ts < 3)):
        with pytest.raises(Unsummable):
            temporal_totals(rels, conj)
    with pytest.raises(Unsummable):
        temporal_totals(rels, clique("xy"), "x.k", "y.k")
    with pytest.raises(Unsummable):
        condense(rels, clique("xy", Residual("{x}.id <> {y}.id", ("x", "y"))))
