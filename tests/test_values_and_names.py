"""Literals, names and nulls that a text-built condition would corrupt; every path against the plain join."""

from datetime import date
from decimal import Decimal

import pytest

from chronofrag.operators import algebra, baselines
from chronofrag.operators.chain import chain_join
from chronofrag.operators.execute import Other, gridded, plan_join, run_plan, temporal_anti, temporal_join, temporal_outer, temporal_semi, tighten
from chronofrag.plans.predicates import Compare, Conj, Equal, Residual, times
from chronofrag.sources.fragments import Bounds, explicit, fragment
from chronofrag.sources.relations import TemporalRelation

NOW = 30
BOUNDS = explicit([0, 10, 20], NOW)
X, Y = times("x"), times("y")
SHARED = Conj.of(algebra.intersect())
VALUES = ["fax.com", "x.y", "it's", "{x}.v", 'a "b"', "back\\slash", "", "`tick`", "y.x.x.", "100%"]


def rel(spark, rows, schema="id bigint, ts bigint, te bigint, v string"):
    return TemporalRelation(spark.createDataFrame(rows, schema), ("id",), NOW)


def pairs(df):
    return sorted((r["x_id"], r["y_id"]) for r in df.select("x_id", "y_id").collect())


def every_path(rels, conj):
    yield pairs(temporal_join(rels, conj, strategy="theta"))
    for layout in ({}, {"x": "te", "y": "te"}, {"y": "other"}):
        yield pairs(temporal_join(rels, conj, bounds=BOUNDS, layout=layout))
    yield pairs(temporal_join(rels, conj, strategy="auto"))
    yield pairs(baselines.nested_loop(rels, conj))


@pytest.mark.parametrize("value", VALUES)
def test_literals_stay_whole(spark, duck, value):
    rows = [(i, i, i + 12, v) for i, v in enumerate(VALUES)]
    rels = {"x": rel(spark, rows), "y": rel(spark, rows)}
    quoted = value.replace("\\", "\\\\").replace("'", "\\'")
    for conj in (
        Conj.of(SHARED, Compare("x", "v", "=", value)),
        Conj.of(SHARED, Compare("x", "v", "=", value), Equal("x", "v", "y", "v")),
        Conj.of(SHARED, Residual("{x}.v = '" + quoted + "'", ("x",))),
    ):
        keyed = bool(conj.kind(Equal))
        expected = sorted((p[0], q[0]) for p in rows for q in rows if p[3] == value and p[1] < q[2] and q[1] < p[2] and (not keyed or p[3] == q[3]))
        for got in every_path(rels, conj):
            assert got == expected
    text = Conj.of(SHARED, Compare("x", "v", "=", value)).to_sql()
    duck.execute("CREATE OR REPLACE TABLE lit (id BIGINT, ts BIGINT, te BIGINT, v VARCHAR)")
    duck.executemany("INSERT INTO lit VALUES (?, ?, ?, ?)", rows)
    n = duck.execute(f"SELECT count(*) FROM lit x, lit y WHERE {text}").fetchone()[0]
    assert n == sum(p[3] == value and p[1] < q[2] and q[1] < p[2] for p in rows for q in rows)


@pytest.mark.parametrize(
    "kind, values, op, value",
    [
        ("date", [date(2024, 1, 2), date(2024, 1, 3), None], "=", date(2024, 1, 3)),
        ("decimal(10,2)", [Decimal("1.10"), Decimal("2.00"), None], ">=", Decimal("1.5")),
        ("boolean", [True, False, None], "=", False),
        ("string", ["a", None, "b"], "=", None),
        ("string", ["a", None, "b"], "<>", None),
        ("double", [0.1, 0.2, None], "<", 0.2),
    ],
)
def test_kinds_of_values(spark, kind, values, op, value):
    rows = [(i, i, i + 5, v) for i, v in enumerate(values)]
    schema = f"id bigint, ts bigint, te bigint, v {kind}"
    rels = {"x": rel(spark, rows, schema), "y": rel(spark, rows, schema)}
    test = {"=": lambda v: v == value, "<>": lambda v: v != value, "<": lambda v: v is not None and v < value, ">=": lambda v: v is not None and v >= value}[op]
    expected = sorted((p[0], q[0]) for p in rows for q in rows if test(p[3]) and p[1] < q[2] and q[1] < p[2])
    for got in every_path(rels, Conj.of(SHARED, Compare("x", "v", op, value))):
        assert got == expected


def test_refused_comparisons():
    with pytest.raises(ValueError):
        Compare("x", "v", "<", None)
    with pytest.raises(ValueError):
        Compare("x", "v", "LIKE", "a")


def test_own_columns_named_like_marks_survive(spark):
    names = "pid foreign is_state _own _low _high own low high axis0 turn row stattsmin met here".split()
    schema = "id bigint, ts bigint, te bigint, " + ", ".join(f"`{n}` string" for n in [*names, "odd name", "a.b"])
    rows = [(i, i, i + 15, *[f"{n}{i}" for n in [*names, "odd name", "a.b"]]) for i in range(0, 15, 5)]
    rels = {"x": rel(spark, rows, schema), "y": rel(spark, rows, schema)}
    conj = Conj.of(SHARED, Compare("x", "pid", "=", "pid5"), Equal("x", "odd name", "y", "odd name"), Compare("y", "a.b", "=", "a.b5"))
    plain = temporal_join(rels, conj, strategy="theta")
    expected = sorted(map(tuple, plain.collect()))
    assert len(expected) == 1 and expected[0][plain.columns.index("x_pid")] == "pid5"
    for df in (
        temporal_join(rels, conj, bounds=BOUNDS), temporal_join(rels, conj, bounds=BOUNDS, stats_pruning=True), temporal_join(rels, conj, bounds=BOUNDS, cell_rows=1),
        baselines.round_robin(rels, conj, 3), baselines.matrix(rels, conj, 2, 2), baselines.hash_join(rels, conj), baselines.full_replication(rels, conj, "y"),
        chain_join(rels, conj, BOUNDS),
    ):
        assert sorted(tuple(r) for r in df.select(*[f"`{c}`" for c in plain.columns]).collect()) == expected
    assert temporal_semi(rels, conj, "x", bounds=BOUNDS).collect() == rels["x"].df.where("id = 5").collect()
    with pytest.raises(ValueError):
        fragment(rels["x"].df, BOUNDS)


def test_aliases_must_tell_columns_apart(spark):
    a = rel(spark, [(1, 0, 5, "v")], "id bigint, ts bigint, te bigint, y_ts string")
    with pytest.raises(ValueError):
        temporal_join({"x": a, "x_y": rel(spark, [(1, 0, 5, "v")])}, Conj.of(algebra.intersect("x", "x_y")), bounds=BOUNDS)


@pytest.mark.parametrize("how", ["fragments", "theta"])
def test_null_and_repeated_ids(spark, how):
    x = [(None, 0, 12, "a"), (None, 25, 30, "b"), (1, 3, 28, "c"), (1, 3, 28, "c"), (2, 29, 30, "d")]
    y = [(None, 5, 22, "e"), (7, 11, 13, "e")]
    rels = {"x": rel(spark, x), "y": rel(spark, y)}
    options = {"bounds": BOUNDS} if how == "fragments" else {"strategy": "theta"}
    semi = sorted(map(str, map(tuple, temporal_semi(rels, SHARED, "x", **options).collect())))
    anti = sorted(map(str, map(tuple, temporal_anti(rels, SHARED, "x", **options).collect())))
    assert semi == sorted(map(str, [x[0], x[2], x[3]])) and anti == sorted(map(str, [x[1], x[4]]))
    assert temporal_outer(rels, SHARED, "x", **options).count() == 6 + 2
    assert temporal_outer(rels, SHARED, "x", True, **options).count() == 6 + 2


def test_semi_join_makes_no_pairs(spark):
    rows = [(i, i, i + 3, "v") for i in range(20)]
    rels = {"x": rel(spark, rows), "y": rel(spark, rows)}
    plan = temporal_semi(rels, Conj.of(SHARED, Equal("x", "v", "y", "v")), "x", bounds=BOUNDS)._jdf.queryExecution().executedPlan().toString()
    assert "LeftSemi" in plan and "Inner" not in plan


@pytest.mark.parametrize("relation", ["meets", "met_by", "starts", "finishes", "equals"])
def test_time_equality_is_a_key(spark, relation):
    rels = {"x": rel(spark, [(1, 0, 5, "v")]), "y": rel(spark, [(2, 5, 9, "v")])}
    df = algebra.algebra_join(rels["x"], rels["y"], relation, strategy="theta")
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    physical = df._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in physical and "Cartesian" not in physical, plan
    assert " = " in Conj.of(algebra.BASIC[relation]).to_sql()


def test_shifted_time_equality(spark):
    rows = [(i, i, i + 4, "v") for i in range(10)]
    rels = {"x": rel(spark, rows), "y": rel(spark, rows)}
    out = temporal_join(rels, Conj.of((X.ts + 2 == Y.ts)), strategy="theta")
    assert pairs(out) == [(i, i + 2) for i in range(8)]
    assert "y.ts - 2" in Conj.of((X.ts + 2 == Y.ts)).to_sql() or "x.ts + 2" in Conj.of((X.ts + 2 == Y.ts)).to_sql()


def spans(n, step=1):
    return [(i, (7 * i) % 28, min(NOW, (7 * i) % 28 + 1 + (5 * i) % 11), "ab"[i % 2]) for i in range(0, n * step, step)]


def test_hot_partitions_become_grids(spark):
    rels = {"x": rel(spark, spans(60)), "y": rel(spark, spans(40))}
    conj = Conj.of(SHARED)
    expected = pairs(temporal_join(rels, conj, strategy="theta"))
    for cells in (1000, 9, 4):
        assert pairs(temporal_join(rels, conj, bounds=BOUNDS, cell_rows=cells)) == expected
    plan = plan_join(rels, conj, BOUNDS)
    pieces, keys = gridded(plan, {a: plan.fragment_of(a).drop("foreign") for a in rels}, 9)
    assert keys == ["pid", "axis0", "axis1"]
    assert max(r["count"] for r in pieces["x"].groupBy(*keys).count().collect()) < 25
    three = {a: rel(spark, spans(20)) for a in "xyz"}
    clique = Conj.of(algebra.clique(["x", "y", "z"]))
    want = sorted(map(tuple, temporal_join(three, clique, strategy="theta").select("x_id", "y_id", "z_id").collect()))
    got = temporal_join(three, clique, bounds=BOUNDS, cell_rows=5).select("x_id", "y_id", "z_id")
    assert sorted(map(tuple, got.collect())) == want


@pytest.mark.parametrize("by", ["ts", "te"])
@pytest.mark.parametrize("atoms", ["intersect", "contain", "overlap"])
def test_operands_of_different_partition_functions(spark, by, atoms):
    conj = Conj.of(getattr(algebra, atoms)(), (X.ts >= 4))
    x, y = rel(spark, spans(40)), rel(spark, spans(50))
    expected = pairs(temporal_join({"x": x, "y": y}, conj, strategy="theta"))
    mine = explicit([0, 3, 11, 12, 26], NOW)
    stored = TemporalRelation(fragment(y.df, mine, by), ("id",), NOW)
    plan = plan_join({"x": x, "y": stored}, conj, BOUNDS, {"y": Other(mine, by, "pid")})
    assert plan.layout["y"] == ("ts" if by == "ts" and atoms in ("contain", "overlap") else "te" if by == "te" and atoms == "contain" else "other")
    assert pairs(run_plan(plan)) == expected
    same = plan_join({"x": x, "y": stored}, conj, BOUNDS, {"y": Other(BOUNDS, by)})
    assert same.layout["y"] == by


def test_bounds_from_the_data_only_narrow(spark):
    rels = {"x": rel(spark, [(1, 2, 6, "v"), (2, 3, 5, "v")]), "y": rel(spark, spans(50))}
    conj = Conj.of(SHARED)
    plan = plan_join(rels, conj, explicit(range(0, 30, 2), NOW))
    narrow = tighten(plan)
    assert len(narrow.parts.join_pids(narrow.bounds)) < len(plan.parts.join_pids(plan.bounds))
    assert pairs(run_plan(narrow)) == pairs(run_plan(plan))
    assert tighten(plan_join({"x": rels["x"].where("false"), "y": rels["y"]}, conj, BOUNDS)).parts.join is None


def test_too_large_to_replicate(spark):
    rels = {"x": rel(spark, spans(10)), "y": rel(spark, spans(10))}
    with pytest.raises(baselines.TooLarge):
        baselines.full_replication(rels, SHARED, "x", most=100)


def test_too_many_partitions():
    with pytest.raises(ValueError):
        Bounds(tuple(range(1_000_001)), 2_000_000)
