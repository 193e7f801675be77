"""Fragment joins against brute force on random and edge relations, and plan shapes."""

import random

import pytest

from chronofrag.operators import algebra, baselines, sweep
from chronofrag.operators.chain import chain_join, hybrid_join, level_join
from chronofrag.operators.execute import plan_join, run_plan, temporal_anti, temporal_join, temporal_semi
from chronofrag.operators.replicate import state_predicate
from chronofrag.plans.closure import close
from chronofrag.plans.predicates import Compare, Conj, Equal, times
from chronofrag.sources.fragments import equal_width, explicit, read_fragments, split_current, write_fragments
from chronofrag.sources.relations import TemporalRelation, validate

NOW = 30
BOUNDS = explicit([0, 10, 20], NOW)
EDGES = [(1, 5, 10), (2, 10, 12), (3, 0, 30), (4, 12, 18), (5, 25, 30), (6, 9, 10), (7, 20, 21), (7, 20, 21)]


def rel(spark, rows):
    return TemporalRelation(spark.createDataFrame([(*r, r[0] % 2) for r in rows], "id bigint, ts bigint, te bigint, k bigint"), ("id",), NOW)


def random_rows(seed, n=40):
    r = random.Random(seed)
    return [(i, a, r.randint(a + 1, min(NOW, a + r.choice([1, 3, 30])))) for i, a in enumerate(r.choices(range(NOW), k=n))]



TESTS = {
    "contain": lambda x, y: x[1] < y[1] and y[2] < x[2],
    "overlap": lambda x, y: x[1] < y[1] < x[2] < y[2],
    "intersect": lambda x, y: x[1] < y[2] and y[1] < x[2],
    "meets": lambda x, y: x[2] == y[1],
    "starts": lambda x, y: x[1] == y[1] and x[2] < y[2],
    "finishes": lambda x, y: x[2] == y[2] and x[1] > y[1],
}
ATOMS = {"contain": algebra.contain(), "overlap": algebra.overlap(), "intersect": algebra.intersect()} | {k: algebra.BASIC[k] for k in ("meets", "starts", "finishes")}


def pairs(df):
    return sorted((r["x_id"], r["y_id"]) for r in df.select("x_id", "y_id").collect())


@pytest.mark.parametrize("name", list(TESTS))
def test_all_layouts_give_the_bag(spark, name):
    a, b = random_rows(1) + EDGES, random_rows(2) + EDGES
    rels = {"x": rel(spark, a), "y": rel(spark, b)}
    expected = sorted((x[0], y[0]) for x in a for y in b if TESTS[name](x, y))
    conj = Conj.of(ATOMS[name])
    for layout in ({}, {"x": "te", "y": "te"}, {"x": "te", "y": "ts"}, {"x": "ts", "y": "te"}, {"y": "other"}):
        assert pairs(temporal_join(rels, conj, bounds=BOUNDS, layout=layout)) == expected, layout
    assert pairs(temporal_join(rels, conj, bounds=BOUNDS, redundancy=False)) == expected
    assert pairs(temporal_join(rels, conj, bounds=equal_width(1, NOW))) == expected
    assert pairs(temporal_join(rels, conj, bounds=BOUNDS, stats_pruning=True)) == expected


def test_participation_and_bounds(spark):
    a, b = random_rows(3), random_rows(4)
    x, y = times("x"), times("y")
    rels = {"x": rel(spark, a), "y": rel(spark, b)}
    conj = Conj.of(algebra.intersect(), (x.ts >= 12), (x.ts < 22), (y.ts < 15), Equal("x", "k", "y", "k"))
    expected = sorted((p[0], q[0]) for p in a for q in b if TESTS["intersect"](p, q) and 12 <= p[1] < 22 and q[1] < 15 and p[0] % 2 == q[0] % 2)
    for layout in ({}, {"x": "te", "y": "te"}, {"x": "te", "y": "ts"}, {"x": "ts", "y": "te"}):
        for participate in (True, False):
            assert pairs(temporal_join(rels, conj, bounds=BOUNDS, layout=layout, participate=participate)) == expected


def test_strategies_agree(spark):
    a, b = random_rows(5), random_rows(6)
    rels = {"x": rel(spark, a), "y": rel(spark, b)}
    conj = Conj.of(algebra.intersect(), Equal("x", "k", "y", "k"))
    expected = pairs(temporal_join(rels, conj, strategy="theta"))
    for run in (
        lambda: baselines.full_replication(rels, conj, "x"), lambda: baselines.hash_join(rels, conj), lambda: baselines.round_robin(rels, conj, 3),
        lambda: baselines.matrix(rels, conj, 2, 3), lambda: baselines.nested_loop(rels, conj), lambda: baselines.no_predicate(rels, conj, bounds=BOUNDS),
        lambda: sweep.sweep_join(rels, conj, BOUNDS, [Equal("x", "k", "y", "k")]), lambda: baselines.single_processor(rels, conj, []),
        lambda: level_join(rels, conj, [3, 10, 30]), lambda: hybrid_join(rels, conj, ["x", "y"], bounds=BOUNDS),
        lambda: temporal_join(rels, conj, bounds=BOUNDS, strict=True),
    ):
        assert pairs(run()) == expected


def test_chain_of_three(spark):
    rows = {a: random_rows(k, 15) for k, a in enumerate("xyz", 7)}
    rels = {a: rel(spark, r) for a, r in rows.items()}
    conj = Conj.of(algebra.intersect("x", "y"), algebra.intersect("y", "z"), (times("x").ts <= times("z").ts + 5))
    meet = TESTS["intersect"]
    expected = sorted((x[0], y[0], z[0]) for x in rows["x"] for y in rows["y"] for z in rows["z"] if meet(x, y) and meet(y, z) and x[1] <= z[1] + 5)
    got = sorted(tuple(r) for r in chain_join(rels, conj, BOUNDS).select("x_id", "y_id", "z_id").collect())
    assert got == expected
    clique = Conj.of(algebra.clique(["x", "y", "z"]))
    expected = sorted((x[0], y[0], z[0]) for x in rows["x"] for y in rows["y"] for z in rows["z"] if meet(x, y) and meet(y, z) and meet(x, z))
    got = sorted(tuple(r) for r in temporal_join(rels, clique, bounds=BOUNDS).select("x_id", "y_id", "z_id").collect())
    assert got == expected


def test_bag_is_kept_by_the_owner_rule_only(spark):
    rels = {"x": rel(spark, [(1, 0, 25)] * 3), "y": rel(spark, [(2, 5, 30)])}
    conj = Conj.of(algebra.intersect())
    assert temporal_join(rels, conj, bounds=BOUNDS).count() == 3
    assert temporal_join(rels, conj, bounds=BOUNDS, merge="distinct").count() == 1
    assert run_plan(plan_join(rels, conj, BOUNDS), "none").count() > 3


def test_semi_anti_and_empty(spark):
    a, b = random_rows(8), random_rows(9, 5)
    rels = {"x": rel(spark, a), "y": rel(spark, b)}
    conj = Conj.of(algebra.intersect())
    semi = temporal_semi(rels, conj, "x", bounds=BOUNDS).count()
    assert semi == sum(any(TESTS["intersect"](p, q) for q in b) for p in a)
    assert semi + temporal_anti(rels, conj, "x", bounds=BOUNDS).count() == len(a)
    none = {"x": rels["x"].where("false"), "y": rels["y"]}
    assert temporal_join(none, conj, bounds=BOUNDS).count() == 0
    x, y = times("x"), times("y")
    out = temporal_join(rels, Conj.of((x.te < y.ts), (y.te < x.ts)))
    assert out.count() == 0 and "x_id" in out.columns


def test_refusals(spark):
    rels = {"x": rel(spark, EDGES), "y": rel(spark, EDGES)}
    conj = Conj.of(algebra.intersect())
    with pytest.raises(ValueError):
        plan_join(rels, conj, BOUNDS, stats_pruning=True, layout={"x": "te"})
    with pytest.raises(ValueError):
        plan_join(rels, conj, BOUNDS, drop={"x"})
    with pytest.raises(ValueError):
        plan_join(rels, Conj.of(algebra.BASIC["meets"]), BOUNDS, strict=True)


def test_state_predicates():
    conj = Conj.of(algebra.intersect(), Equal("x", "s", "y", "s"), Compare("x", "s", "=", 7), (times("x").ts < 9))
    closure = close(conj, ["x", "y"], NOW)
    assert state_predicate(conj, "y", closure, "local") == []
    assert state_predicate(conj, "y", closure, "values") == ["s = 7"]
    assert "s = 7" in state_predicate(conj, "x", closure, "local") and "ts <= 8" in state_predicate(conj, "x", closure, "local")


def test_plan_shapes(spark, tmp_path):
    rels = {"x": rel(spark, EDGES), "y": rel(spark, EDGES)}
    conj = Conj.of(algebra.intersect(), Equal("x", "k", "y", "k"))
    text = temporal_join(rels, conj, bounds=BOUNDS)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in text and "Cartesian" not in text
    write_fragments(rels["x"].df, str(tmp_path / "f"), BOUNDS)
    pruned = read_fragments(spark, str(tmp_path / "f"), [1])
    assert "PartitionFilters: [pid" in pruned._jdf.queryExecution().executedPlan().toString().replace("isnotnull(pid", "pid")
    assert {r["pid"] for r in pruned.collect()} == {1}


def test_validation_and_split(spark):
    bad = [(1, 5, 5), (2, 6, 5), (3, None, 4), (4, 3, None), (5, 3, 31), (6, 3, 4), (7, -1, 4)]
    df = spark.createDataFrame(bad, "id bigint, ts bigint, te bigint")
    good, rejected = validate(df, NOW)
    assert [r["id"] for r in good.collect()] == [6] and rejected.count() == 6
    current, past = split_current(rel(spark, EDGES).df, NOW)
    assert current.count() == 2 and past.count() == len(EDGES) - 2


def test_checkpoint_splits_any_run(spark):
    rels = {"x": rel(spark, random_rows(10)), "y": rel(spark, random_rows(11))}
    conj = Conj.of(algebra.intersect())
    whole = pairs(temporal_join(rels, conj, bounds=BOUNDS))
    for t in (0, 7, 10, 29):
        both = sweep.run_until(rels, conj, t).unionByName(sweep.resume(sweep.checkpoint_at(rels, conj, t), rels, conj))
        assert pairs(both) == whole


def test_stored_checkpoints(spark, tmp_path):
    rels = {"x": rel(spark, random_rows(12)), "y": rel(spark, random_rows(13))}
    conj = Conj.of(algebra.intersect())
    whole = pairs(temporal_join(rels, conj, bounds=BOUNDS))
    sweep.save_checkpoint(sweep.checkpoint_at(rels, conj, 9), str(tmp_path / "a"))
    first = sweep.load_checkpoint(spark, str(tmp_path / "a"))
    assert first.pointers == {"x": 9, "y": 9}
    later = sweep.advance(first, rels, conj, 20)
    direct = sweep.checkpoint_at(rels, conj, 20)
    for a in rels:
        assert sorted(map(tuple, later.state[a].collect())) == sorted(map(tuple, direct.state[a].collect()))
    sweep.save_checkpoint(later, str(tmp_path / "b"))
    parts = [sweep.run_until(rels, conj, 9), sweep.resume(first, rels, conj, 20), sweep.resume(sweep.load_checkpoint(spark, str(tmp_path / "b")), rels, conj)]
    assert sorted(sum((pairs(p) for p in parts), [])) == whole
    with pytest.raises(ValueError):
        sweep.advance(first, rels, conj, 3)


def test_sweep_in_pieces():
    import pandas as pd

    x, y = random_rows(14, 80), random_rows(15, 80)
    frames = [pd.DataFrame([r[:3] for r in rows], columns=[f"{a}_id", f"{a}_ts", f"{a}_te"]) for a, rows in (("x", x), ("y", y))]
    expected = sorted((p[0], q[0]) for p in x for q in y if TESTS["intersect"](p, q))
    for most in (1, 10, 10_000):
        parts = list(sweep._swept(*frames, "x", "y", most))
        assert sorted((r.x_id, r.y_id) for p in parts for r in p.itertuples()) == expected
