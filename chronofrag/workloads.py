"""The experiment workloads on the given tables, every operator, layout, merge,
reduction, baseline and measure, as queries with their SQL."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import algebra, baselines, sweep
from .operators.chain import chain_join, hybrid_join
from .operators.execute import Other, plan_join, run_plan, temporal_anti, temporal_join, temporal_outer, temporal_semi, tighten
from .operators.replicate import state_info
from .operators.totals import condense, level_totals, many, matrix_totals, single_totals, temporal_totals, weighted_totals
from .plans import cost
from .plans.planner import choose_strategy, explain_temporal, moved_tuples
from .plans.predicates import Compare, Conj, Equal, Residual, column_name, times
from .registry import query, register
from .sources import relations as R
from .sources.fragments import equal_depth, equal_width, explicit, fragment, fragment_stats, read_fragments, write_fragments
from .sources.tables import work_path

SUPP = Equal("x", "supp", "y", "supp")
ORDER = Equal("x", "order_id", "y", "order_id")
X, Y = times("x"), times("y")
SHARED = Conj.of(algebra.intersect(), SUPP)


def rels_of(spark: SparkSession, sf_dir: str, names: dict[str, str]) -> dict[str, R.TemporalRelation]:
    return {a: getattr(R, n)(spark, sf_dir) for a, n in names.items()}


def theta_sql(names: dict[str, str], conj: Conj, select: str, tail: str = "") -> str:
    ctes = ", ".join(R.SQL[n] for n in dict.fromkeys(names.values()))
    tables = ", ".join(f"{n} {a}" for a, n in names.items())
    return f"WITH {ctes} SELECT {select} FROM {tables} WHERE {conj.to_sql()} {tail}"


def totals(joined: DataFrame, aliases, *keys: str) -> DataFrame:
    """Results and shared ticks for each key."""
    span = F.least(*[F.col(f"{a}_te") for a in aliases]) - F.greatest(*[F.col(f"{a}_ts") for a in aliases])
    named = [F.col(column_name(*k.split("."))).alias(k.replace(".", "_")) for k in keys]
    return joined.groupBy(*named).agg(F.count(F.lit(1)).alias("n"), F.sum(span).cast("bigint").alias("shared"))


def totals_sql(names: dict[str, str], conj: Conj, *keys: str) -> str:
    span = f"least({', '.join(f'{a}.te' for a in names)}) - greatest({', '.join(f'{a}.ts' for a in names)})"
    picked = "".join(f"{k} AS {k.replace('.', '_')}, " for k in keys)
    counted = f"{picked}count(*)::BIGINT AS n, sum({span})::BIGINT AS shared"
    return theta_sql(names, conj, counted, f"GROUP BY {', '.join(keys)}" if keys else "")


def workload(name: str, names: dict[str, str], conj: Conj, *keys: str, run=None, summed=None, bags: bool = False, **options) -> None:
    """Register a join that is summed by key before it leaves the cluster.

    ``bags``: its operands are condensed first; ``summed``: the totals without the join's rows.
    """

    def go(spark: SparkSession, sf_dir: str) -> DataFrame:
        rels = rels_of(spark, sf_dir, names)
        if summed:
            return summed(rels, conj, *keys)
        rels = condense(rels, conj, keys) if bags else rels
        joined = run(rels, conj) if run else temporal_join(rels, conj, **options)
        return (weighted_totals if bags else totals)(joined, names, *keys)

    register(name, go, totals_sql(names, conj, *keys))


W01 = {"x": "sup_lead", "y": "line_hold"}
W02 = {"x": "sup_lead", "y": "line_hold", "z": "order_hist"}
HISTORY = {"x": "order_hist", "y": "line_hold"}
VERSIONS = {"x": "order_hist", "y": "order_hist"}
EVENTS = {"x": "event_hist", "y": "event_hist"}
CLIQUE = Conj.of(algebra.clique(["x", "y", "z"]), SUPP, Equal("y", "order_id", "z", "order_id"))
CHAIN = Conj.of(algebra.intersect("x", "y"), algebra.intersect("y", "z"), SUPP, Equal("y", "order_id", "z", "order_id"))
HELD = Conj.of(algebra.contain(), (Y.ts < 800), (Y.te > 830))
PERIODS = Conj.of(SHARED, (Y.ts >= 730), (Y.ts < 760), (X.ts >= 760), (X.ts < 790))
KINDS = Conj.of(algebra.intersect(), Compare("x", "event_type", "=", "purchase"), Compare("y", "event_type", "=", "error"))
URGENT = Conj.of(algebra.intersect(), Compare("x", "priority", "=", "1-URGENT"), Compare("y", "qty", ">=", 49))
OTHERS = Residual("{x}.cust <> {y}.cust", ("x", "y"))

workload("w01_same_supplier", W01, SHARED, "x.supp")
workload("w02_three_way_clique", W02, CLIQUE, "x.supp")
workload("w03a_one_order", W01, Conj.of(SHARED, Compare("y", "order_id", "=", 7124)), "x.supp", "y.part")
workload("w03b_one_supplier", W01, Conj.of(SHARED, Compare("x", "supp", "=", 7)), "y.part")
workload("w04_held_throughout", HISTORY, HELD, "x.priority")
workload("w04k_held_same_order", HISTORY, Conj.of(algebra.contain(), ORDER), "x.cust")
workload("w05_contained_not_copied", HISTORY, HELD, "x.priority", run=lambda r, c: run_plan(plan_join(r, c, drop={"y"})))
workload("w06_participants", W01, PERIODS, "x.supp", bounds=equal_width(255, R.DAY_NOW))
workload("w07_overlap", HISTORY, Conj.of(algebra.overlap(), ORDER), "x.cust")
workload("w08_meet_versions", VERSIONS, Conj.of(algebra.BASIC["meets"], Equal("x", "cust", "y", "cust")), "x.status", strategy="theta")
workload(
    "w08b_meet_other_customer", VERSIONS,
    Conj.of(algebra.BASIC["meets"], Compare("x", "priority", "=", "1-URGENT"), Compare("y", "priority", "=", "5-LOW"), OTHERS), "x.status", strategy="theta",
)
workload("w08c_meet_hold", {"x": "line_hold", "y": "order_hist"}, Conj.of(algebra.BASIC["meets"], ORDER), "y.status", strategy="theta")
workload("w08_meet_fragments", VERSIONS, Conj.of(algebra.BASIC["meets"], Equal("x", "cust", "y", "cust")), "x.status", layout={"x": "te", "y": "ts"})
workload("w09_equal_start", HISTORY, Conj.of((X.ts == Y.ts), ORDER), "x.status", strategy="theta")
workload("w11_event_pattern", EVENTS, KINDS, "x.user_id", n=64)
workload("w12_chain_pattern", W02, CHAIN, "x.supp", run=lambda r, c: chain_join(r, c))
workload("w14_inequality_count", HISTORY, URGENT, summed=lambda r, c: temporal_totals(r, c, n=30))
workload("w16_non_homogeneous", W01, SHARED, "x.supp", layout={"y": "other"})
workload("w17_current_history", W02, CLIQUE, "x.supp", run=lambda r, c: hybrid_join(r, c, ["z"]))
workload("w19_same_user", EVENTS, Conj.of(algebra.intersect(), Equal("x", "user_id", "y", "user_id"), Residual("{x}.event_id <> {y}.event_id", ("x", "y"))), "x.user_id")


PATTERN3 = Conj.of(
    algebra.clique(["x", "y", "z"]), Compare("x", "event_type", "=", "purchase"), Compare("y", "event_type", "=", "error"), Compare("z", "event_type", "=", "signup"),
)
workload("w11b_three_way_pattern", {a: "event_hist" for a in "xyz"}, PATTERN3, "x.user_id", summed=lambda r, c, *k: temporal_totals(r, c, *k, n=240))


@query(f"WITH {R.SQL['order_hist']} SELECT cust, order_id, ts, te FROM order_hist WHERE ts <= 1000 AND te > 1000")
def w10_snapshot(spark, sf_dir):
    return algebra.snapshot(R.order_hist(spark, sf_dir), 1000).select("cust", "order_id", "ts", "te")


_AT = Conj.of(algebra.intersect(), [a for n in (X, Y) for a in (*(n.ts <= 1000), *(n.te > 1000))], SUPP)
workload("w10_snapshot_join", W01, _AT, "x.supp", run=lambda r, c: algebra.snapshot_join(r, 1000, [SUPP], bounds=equal_width(255, R.DAY_NOW)))
_SEMI = Conj.of(algebra.intersect(), ORDER)


@query(f"""WITH {R.SQL['order_hist']}, {R.SQL['line_hold']} SELECT cust, order_id, ts FROM order_hist x
WHERE EXISTS (SELECT 1 FROM line_hold y WHERE {_SEMI.to_sql()})""")
def w13_semijoin(spark, sf_dir):
    return temporal_semi(rels_of(spark, sf_dir, HISTORY), _SEMI, "x").select("cust", "order_id", "ts")


@query(f"""WITH {R.SQL['order_hist']}, {R.SQL['line_hold']} SELECT cust, order_id, ts FROM order_hist x
WHERE NOT EXISTS (SELECT 1 FROM line_hold y WHERE {_SEMI.to_sql()})""")
def w13_antijoin(spark, sf_dir):
    return temporal_anti(rels_of(spark, sf_dir, HISTORY), _SEMI, "x").select("cust", "order_id", "ts")


def _outer_sql(kind: str) -> str:
    return f"""WITH {R.SQL['order_hist']}, {R.SQL['line_hold']} SELECT x.status AS x_status, count(*)::BIGINT AS n, count(x.order_id)::BIGINT AS n_left, count(y.order_id)::BIGINT AS n_right
FROM order_hist x {kind} JOIN line_hold y ON {_SEMI.to_sql()} GROUP BY 1"""


def _outer(full: bool):
    def run(spark, sf_dir):
        out = temporal_outer(rels_of(spark, sf_dir, HISTORY), _SEMI, "x", full)
        return out.groupBy("x_status").agg(F.count(F.lit(1)).alias("n"), F.count("x_order_id").alias("n_left"), F.count("y_order_id").alias("n_right"))

    return run


register("join_left_outer", _outer(False), _outer_sql("LEFT"))
register("join_full_outer", _outer(True), _outer_sql("FULL"))

# join operators
workload("join_contain", HISTORY, Conj.of(algebra.contain(), ORDER), "x.cust", run=lambda r, c: algebra.contain_join(r["x"], r["y"], [("order_id", "order_id")]))
workload("join_overlap", HISTORY, Conj.of(algebra.overlap(), ORDER), "x.cust", run=lambda r, c: algebra.overlap_join(r["x"], r["y"], [("order_id", "order_id")]))
workload("join_intersect", HISTORY, Conj.of(algebra.intersect(), ORDER), "x.cust", run=lambda r, c: algebra.intersect_join(r["x"], r["y"], [("order_id", "order_id")]))
workload("join_equal_end", HISTORY, Conj.of((X.te == Y.te), ORDER), "x.cust", run=lambda r, c: algebra.equal_end_join(r["x"], r["y"], [("order_id", "order_id")]))
workload("join_common_point", W02, CLIQUE, "x.supp", run=lambda r, c: algebra.common_point_join(r, [SUPP, Equal("y", "order_id", "z", "order_id")]))
workload("join_pattern_chain", W02, CHAIN, "x.supp", run=lambda r, c: algebra.pattern(r, "chain", [SUPP, Equal("y", "order_id", "z", "order_id")]))
for _name, _atoms in algebra.BASIC.items():
    workload(f"join_algebra_{_name}", HISTORY, Conj.of(_atoms, ORDER), "x.status", run=lambda r, c, n=_name: algebra.algebra_join(r["x"], r["y"], n, [("order_id", "order_id")]))
_IN = Conj.of(SHARED, (X.ts < 900), (X.te > 870), (Y.ts < 900), (Y.te > 870))
workload("join_interval", W01, _IN, "x.supp", run=lambda r, c: algebra.interval_join(r, 870, 900, [SUPP]))


_PART = "count(*)::BIGINT AS n, sum(least(x.te, y.te) - greatest(x.ts, y.ts))::BIGINT AS shared, sum(least(x.te, y.te))::BIGINT AS ends"


def _parts(out: DataFrame, key: str, times: Column | int = 1) -> DataFrame:
    """Results, shared ticks and ends of the results' own lifespans for each key; a row stands for ``times`` results."""
    n, shared, ends = (F.sum((c * times).cast("bigint")) for c in (F.lit(1), F.col("te") - F.col("ts"), F.col("te")))
    return out.groupBy(key).agg(n.alias("n"), shared.cast("bigint").alias("shared"), ends.cast("bigint").alias("ends"))


@query(f"WITH {R.SQL['sup_lead']}, {R.SQL['line_hold']} SELECT x.supp AS x_supp, {_PART} FROM sup_lead x, line_hold y WHERE {SHARED.to_sql()} GROUP BY 1")
def join_natural_time(spark, sf_dir):
    r = rels_of(spark, sf_dir, W01)
    return _parts(algebra.natural_time_join(r["x"], r["y"], [("supp", "supp")]), "x_supp")


@query(f"WITH {R.SQL['order_hist']}, {R.SQL['line_hold']} SELECT greatest(x.ts, y.ts) AS ts, {_PART} FROM order_hist x, line_hold y WHERE {URGENT.to_sql()} GROUP BY 1")
def join_intersection(spark, sf_dir):
    r = condense(rels_of(spark, sf_dir, HISTORY), URGENT)
    return _parts(algebra.intersection_join(r["x"], r["y"], where=URGENT.atoms), "ts", many(r))


for _mode, _test in (("any", "ts < 1030 AND te > 1000"), ("throughout", "ts <= 1000 AND te >= 1030")):
    register(
        f"join_during_{_mode}",
        lambda spark, sf_dir, m=_mode: algebra.during(R.order_hist(spark, sf_dir), 1000, 1030, m).select("order_id", "ts", "te"),
        f"WITH {R.SQL['order_hist']} SELECT order_id, ts, te FROM order_hist WHERE {_test}",
    )

# layouts, merges, reductions: all give the rows of the plain join
for _name, _layout in {"ts": {}, "te": {"x": "te", "y": "te"}, "mixed": {"x": "ts", "y": "te"}, "mixed_te_ts": {"x": "te", "y": "ts"}, "other": {"x": "other"}}.items():
    workload(f"layout_{_name}_w01", W01, SHARED, "x.supp", layout=_layout)
workload("layout_other_loose_w01", W01, SHARED, "x.supp", layout={"y": "other"}, loose=True)
workload("layout_strict_w01", W01, SHARED, "x.supp", strict=True)
workload("layout_irregular_w01", W01, SHARED, "x.supp", bounds=explicit([0, 3, 50, 400, 1111, 1112, 2000, 2549], R.DAY_NOW))
workload("layout_many_bounds_w01", W01, SHARED, "x.supp", bounds=explicit([0, *range(7, 2550, 8)], R.DAY_NOW))
workload("layout_equal_depth_w01", W01, SHARED, "x.supp", run=lambda r, c: temporal_join(r, c, bounds=equal_depth(r["y"].df, 12, R.DAY_NOW, grid=10)))
workload("layout_levels_w14", HISTORY, URGENT, summed=lambda r, c: level_totals(r, c, [60, 400, 2550]))
for _name in ("owner", "distinct"):
    workload(f"merge_{_name}_w02", W02, CLIQUE, "x.supp", merge=_name)
for _gone, (_lay, _drop) in {"line_hold": ({}, {"y"}), "line_hold_te": ({"x": "te", "y": "te"}, {"y"}), "none": ({}, set())}.items():
    workload(f"drop_{_gone}_w05", HISTORY, HELD, "x.priority", run=lambda r, c, lay=_lay, d=_drop: run_plan(plan_join(r, c, layout=lay, drop=d)))
for _name, _atoms in {"overlap": algebra.overlap(), "contain": algebra.contain(), "meet": algebra.BASIC["meets"], "intersect": algebra.intersect()}.items():
    workload(f"prune_{_name}", HISTORY, Conj.of(_atoms, ORDER), "x.cust", stats_pruning=True)
for _level in ("local", "values", "bounds", "none"):
    workload(f"state_{_level}_w03b", W01, Conj.of(SHARED, Compare("x", "supp", "=", 7)), "y.part", level=_level)

# choices made from counts, hot partitions as grids, bounds from the data, operands ranged by functions of their own
workload("auto_w01", W01, SHARED, "x.supp", strategy="auto")
workload("auto_w05", HISTORY, HELD, "x.priority", bags=True, strategy="auto", fragmented=True)
workload("auto_w08", VERSIONS, Conj.of(algebra.BASIC["meets"]), "x.status", strategy="auto")
workload("auto_w14", HISTORY, URGENT, strategy="auto", cell_rows=2000)
workload("grid_w14", HISTORY, URGENT, run=lambda r, c: temporal_join(r, c, n=30, cell_rows=200))
workload("grid_w11b", {a: "event_hist" for a in "xyz"}, PATTERN3, "x.user_id", summed=lambda r, c, *k: temporal_totals(r, c, *k, n=120, cell_rows=100))
workload("meet_by_time_only", VERSIONS, Conj.of(algebra.BASIC["meets"], Compare("y", "priority", "=", "5-LOW")), "x.status", run=lambda r, c: algebra.meet_join(r["x"], r["y"], where=c.kind(Compare)))
workload("tighten_w06", W01, PERIODS, "x.supp", run=lambda r, c: run_plan(tighten(plan_join(r, c, equal_width(255, R.DAY_NOW)))))
_OWN = explicit([0, 31, 59, 400, 401, 999, 1500, 2300], R.DAY_NOW)


def _heterogeneous(names, conj, by, *keys, bags=False):
    """The second operand lies in files, ranged by a partition function of its own; ``bags``: both are condensed first."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rels = rels_of(spark, sf_dir, names)
        path = work_path(spark, "own-fragments")
        rels = condense(rels, conj, keys) if bags else rels
        write_fragments(rels["y"].df, path, _OWN, by)
        rels["y"] = replace(rels["y"], df=read_fragments(spark, path))
        return (weighted_totals if bags else totals)(temporal_join(rels, conj, layout={"y": Other(_OWN, by, "pid")}), names, *keys)

    return run


register("layout_heterogeneous_w01", _heterogeneous(W01, SHARED, "ts", "x.supp"), totals_sql(W01, SHARED, "x.supp"))
register("layout_heterogeneous_te_w06", _heterogeneous(W01, PERIODS, "te", "x.supp"), totals_sql(W01, PERIODS, "x.supp"))
register("layout_heterogeneous_ranged_anew_w05", _heterogeneous(HISTORY, HELD, "ts", "x.priority", bags=True), totals_sql(HISTORY, HELD, "x.priority"))

# baselines on the same question
workload("baseline_full_replication_w01", W01, SHARED, "x.supp", run=lambda r, c: baselines.full_replication(r, c, "x"))
workload("baseline_hash_w01", W01, SHARED, "x.supp", run=baselines.hash_join)
workload("baseline_sort_merge_w01", W01, SHARED, "x.supp", run=baselines.sort_merge)
workload("baseline_round_robin_w01", W01, SHARED, "x.supp", run=lambda r, c: baselines.round_robin(r, c, 8))
workload("baseline_matrix_w14", HISTORY, URGENT, summed=lambda r, c: matrix_totals(r, c, 3, 4))
workload("baseline_no_predicate_w01", W01, SHARED, "x.supp", run=baselines.no_predicate)
workload("baseline_all_participate_w06", W01, PERIODS, "x.supp", run=baselines.all_participate)
workload("baseline_no_redundancy_w05", HISTORY, HELD, "x.priority", run=baselines.no_redundancy)


workload("baseline_nested_loop_w01", W01, SHARED, "x.supp", run=baselines.nested_loop)
workload("baseline_single_w01", W01, SHARED, "x.supp", summed=single_totals)
workload("stream_unsorted_reread_w01", W01, SHARED, "x.supp", run=lambda r, c: sweep.unsorted_join(r, c, "reread"))
workload("stream_unsorted_hold_w01", W01, SHARED, "x.supp", run=lambda r, c: sweep.unsorted_join(r, c, "hold"))
workload("stream_sweep_w01", W01, SHARED, "x.supp", run=lambda r, c: sweep.sweep_join(r, c, equal_width(4, R.DAY_NOW), [SUPP]))


def _checkpointed(rels, conj):
    mid = R.EVENT_NOW // 2
    early = sweep.run_until(rels, conj, mid)
    return early.unionByName(sweep.resume(sweep.checkpoint_at(rels, conj, mid), rels, conj))


workload("w18_checkpoint_resume", EVENTS, KINDS, "x.user_id", run=_checkpointed)


def _stored_checkpoints(rels, conj):
    """Three legs; each starts from a stored checkpoint and reads on from its pointers only."""
    spark = rels["x"].df.sparkSession
    first, second = R.EVENT_NOW // 3, 2 * R.EVENT_NOW // 3
    out = sweep.run_until(rels, conj, first)
    path = sweep.save_checkpoint(sweep.checkpoint_at(rels, conj, first), work_path(spark, "stream-checkpoint"))
    check = sweep.load_checkpoint(spark, path)
    out = out.unionByName(sweep.resume(check, rels, conj, second))
    path = sweep.save_checkpoint(sweep.advance(check, rels, conj, second), work_path(spark, "stream-checkpoint"))
    return out.unionByName(sweep.resume(sweep.load_checkpoint(spark, path), rels, conj))


workload("w18_stored_checkpoints", EVENTS, KINDS, "x.user_id", run=_stored_checkpoints)


@query(f"""WITH {R.SQL['order_hist']}, b AS (SELECT unnest(range(1, 15)) AS pid)
SELECT pid::INTEGER AS pid, count(*)::BIGINT AS n FROM order_hist, b WHERE ts < 170 * pid AND te >= 170 * pid GROUP BY pid""")
def stream_boundary_checkpoints(spark, sf_dir):
    rows = state_info(R.order_hist(spark, sf_dir).df, equal_width(15, R.DAY_NOW))
    return rows.groupBy("pid").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT c_mktsegment, count(*)::BIGINT AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def stream_merge_join(spark, sf_dir):
    a = R.load(spark, sf_dir, "orders").withColumnRenamed("o_custkey", "k")
    b = R.load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), "c_mktsegment")
    return sweep.merge_join(a, b, "k").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


# fragments and measures
@query(f"""WITH {R.SQL['line_hold']} SELECT least(ts // 170, 14)::INTEGER AS pid, min(ts) AS ts_min, max(ts) AS ts_max, min(te) AS te_min, max(te) AS te_max, count(*)::BIGINT AS n
FROM line_hold GROUP BY 1""")
def stats_fragments(spark, sf_dir):
    return fragment_stats(fragment(R.line_hold(spark, sf_dir).df, equal_width(15, R.DAY_NOW)))


_FIVE = ("order_hist", "line_hold", "ship_window", "sup_lead", "event_hist")


def _now(name: str) -> int:
    return R.EVENT_NOW if name == "event_hist" else R.DAY_NOW


def _measured_sql(name: str, n: int) -> str:
    b = equal_width(n, _now(name))
    cell = lambda c: f"least({c} // {b.width}, {b.n - 1})"
    return f"SELECT '{name}' AS relation, {n} AS partitions, count(*)::BIGINT AS n, sum({cell('te')} - {cell('ts')})::BIGINT AS copies, round(count(*) * avg(te - ts) / {_now(name)} * {b.n - 1} / count(*), 6) AS predicted FROM {name}"


@query("WITH " + ", ".join(R.SQL[n] for n in _FIVE) + " " + " UNION ALL ".join(_measured_sql(n, k) for n in _FIVE for k in (8, 16, 64)))
def w15_overhead(spark, sf_dir):
    """Measured copies and the model's overhead for five relations and three numbers of partitions."""
    out = None
    for name in _FIVE:
        rel = getattr(R, name)(spark, sf_dir)
        for k in (8, 16, 64):
            b = equal_width(k, rel.now)
            model = F.round(F.col("n") * F.col("life") / F.lit(rel.now) * F.lit(b.n - 1) / F.col("n"), 6)
            row = rel.df.agg(
                F.count(F.lit(1)).alias("n"), F.sum(b.column(F.col("te")) - b.column(F.col("ts"))).cast("bigint").alias("copies"), F.avg(F.col("te") - F.col("ts")).alias("life")
            )
            row = row.select(F.lit(name).alias("relation"), F.lit(k).alias("partitions"), "n", "copies", model.alias("predicted"))
            out = row if out is None else out.union(row)
    return out


@query(f"WITH {R.SQL['order_hist']} SELECT round(avg((priority = '1-URGENT')::INT), 6) AS sigma FROM order_hist")
def cost_selectivity(spark, sf_dir):
    return R.order_hist(spark, sf_dir).df.agg(F.round(F.avg((F.col("priority") == "1-URGENT").cast("int")), 6).alias("sigma"))


@query(f"WITH {R.SQL['order_hist']} SELECT count(*)::BIGINT AS n, round(avg(te - ts), 4) AS mean_life, round(count(*) / 2550.0 * avg(te - ts), 4) AS active, round(count(*) / 2550.0 * 2550, 4) AS total FROM order_hist")
def cost_active(spark, sf_dir):
    rate = F.count(F.lit(1)) / F.lit(2550.0)
    life = F.avg(F.col("te") - F.col("ts"))
    return R.order_hist(spark, sf_dir).df.agg(F.count(F.lit(1)).alias("n"), F.round(life, 4).alias("mean_life"), F.round(rate * life, 4).alias("active"), F.round(rate * 2550, 4).alias("total"))


@query(f"""WITH {R.SQL['order_hist']}, b AS (SELECT unnest(range(1, 15)) AS pid)
SELECT pid::INTEGER AS pid, count(*)::BIGINT AS copies FROM order_hist, b WHERE ts < 170 * pid AND te >= 170 * pid GROUP BY pid""")
def cost_copies_by_boundary(spark, sf_dir):
    return sweep.active_at_boundaries(R.order_hist(spark, sf_dir), equal_width(15, R.DAY_NOW))


@query(f"""WITH {R.SQL['order_hist']}, d AS (SELECT ts AS tick, 1 AS d FROM order_hist UNION ALL SELECT te, -1 FROM order_hist),
s AS (SELECT tick, sum(d) AS d FROM d GROUP BY tick) SELECT tick, (sum(d) OVER (ORDER BY tick))::BIGINT AS active FROM s""")
def active_series(spark, sf_dir):
    out = sweep.active_series(R.order_hist(spark, sf_dir), equal_width(15, R.DAY_NOW))
    return out.select("tick", F.col("active").cast("bigint").alias("active"))


@query(f"""WITH {R.SQL['order_hist']}, d AS (SELECT ts AS tick, 1 AS d FROM order_hist UNION ALL SELECT te, -1 FROM order_hist),
s AS (SELECT tick, sum(d) AS d FROM d GROUP BY tick), r AS (SELECT sum(d) OVER (ORDER BY tick) AS a FROM s) SELECT max(a)::BIGINT AS peak FROM r""")
def workspace_peak(spark, sf_dir):
    return sweep.workspace_peak(R.order_hist(spark, sf_dir), equal_width(15, R.DAY_NOW))


@query(f"WITH {R.SQL['order_hist']} SELECT count(*)::BIGINT AS active FROM order_hist WHERE ts <= 1000 AND te > 1000")
def active_count_at(spark, sf_dir):
    return sweep.active_count(R.order_hist(spark, sf_dir), 1000)


@query(f"WITH {R.SQL['order_hist']} SELECT status, round(sum(price * (te - ts)) / sum(te - ts), 2) AS mean FROM order_hist GROUP BY 1")
def time_weighted_price(spark, sf_dir):
    out = sweep.time_weighted_mean(R.order_hist(spark, sf_dir), "price", ["status"])
    return out.select("status", F.round("mean", 2).alias("mean"))


@query(f"""WITH {R.SQL['sup_lead']}, {R.SQL['line_hold']}, {R.SQL['order_hist']},
s AS (SELECT count(*) AS n, avg(te - ts) / 2550 AS r FROM sup_lead), l AS (SELECT count(*) AS n, avg(te - ts) / 2550 AS r FROM line_hold), o AS (SELECT count(*) AS n, avg(te - ts) / 2550 AS r FROM order_hist),
m AS (SELECT 'w01' AS workload, 'fragments' AS strategy, 15 * (s.n * s.r + l.n * l.r) AS moved FROM s, l
UNION ALL SELECT 'w01', 'full_replication', 15.0 * least(s.n, l.n) FROM s, l UNION ALL SELECT 'w01', 'surrogate_hash', s.n + l.n FROM s, l
UNION ALL SELECT 'w05', 'fragments', (SELECT count(*) FROM range(1, 16) t(p) WHERE 160 * p < 800) * o.n * o.r FROM o UNION ALL SELECT 'w05', 'full_replication', 15.0 * least(o.n, l.n) FROM o, l)
SELECT workload, strategy, round(moved, 3)::DOUBLE AS tuples_moved, moved = min(moved) OVER (PARTITION BY workload) AS chosen FROM m""")
def cost_strategies(spark, sf_dir):
    """Tuples moved by each strategy for W-01 and W-05, and the choice."""
    rows = []
    for name, names, conj in (("w01", W01, SHARED), ("w05", HISTORY, HELD)):
        rels = rels_of(spark, sf_dir, names)
        plan = plan_join(rels, conj, n=16)
        stats = {a: cost.profile(r) for a, r in rels.items()}
        best = choose_strategy(plan, stats, fragmented=True)
        rows += [(name, k, round(float(v), 3), k == best) for k, v in moved_tuples(plan, stats, fragmented=True).items()]
    return spark.createDataFrame(rows, "workload string, strategy string, tuples_moved double, chosen boolean")


# W-06: x starts in [760, 790) and last; y starts in [730, 760); partitions have ten days
@query("""SELECT phase, count(*) FILTER (10 * p < high AND 10 * p + 10 > low) / 255.0 AS ratio
FROM range(255) t(p), (VALUES ('join', 760, 790), ('x', 0, 0), ('y', 730, 760)) v(phase, low, high) GROUP BY phase""")
def cost_participation(spark, sf_dir):
    """Shares of partitions that join and replicate in W-06."""
    plan = plan_join(rels_of(spark, sf_dir, W01), PERIODS, equal_width(255, R.DAY_NOW))
    ratio = cost.participation_ratio(plan.parts, plan.bounds)
    return spark.createDataFrame([(k, v) for k, v in ratio.items()], "phase string, ratio double")


@query("""SELECT * FROM (VALUES ('class', 'CLIQUE'), ('satisfiable', 'True'), ('layout', '{''x'': ''ts'', ''y'': ''ts''}'), ('partitions', '255'), ('dropped', '[''x'']'), ('owner', 'ts'),
('join_interval', '(760, 790)'), ('join_partitions', (SELECT count(*)::VARCHAR FROM range(255) t(p) WHERE 10 * p < 790 AND 10 * p + 10 > 760)),
('replication_intervals', '{''x'': None, ''y'': (730, 760)}'),
('state_predicates', '{''x'': [''ts >= 760'', ''ts <= 789'', ''te >= 761'', ''te <= 2550''], ''y'': [''ts >= 730'', ''ts <= 759'', ''te >= 761'', ''te <= 2550'']}')) v(item, value)""")
def explain_w06(spark, sf_dir):
    plan = plan_join(rels_of(spark, sf_dir, W01), PERIODS, equal_width(255, R.DAY_NOW))
    return spark.createDataFrame([(k, str(v)) for k, v in explain_temporal(plan).items()], "item string, value string")


@query("WITH " + ", ".join(R.SQL[n] for n in _FIVE) + " " + " UNION ALL ".join(
    f"SELECT '{n}' AS relation, round(sum(least(te // {equal_width(16, _now(n)).width}, {equal_width(16, _now(n)).n - 1}) - ts // {equal_width(16, _now(n)).width}) / (count(*) * avg(te - ts) / {_now(n)} * {equal_width(16, _now(n)).n - 1}) - 1, 6) AS error FROM {n}" for n in _FIVE))
def cost_model_error(spark, sf_dir):
    """Measured copies over predicted ones, less one."""
    rows = [(n, round(cost.copy_model_error(getattr(R, n)(spark, sf_dir), equal_width(16, _now(n))), 6)) for n in _FIVE]
    return spark.createDataFrame(rows, "relation string, error double")


@query(f"""WITH {R.SQL['order_hist']} SELECT round(sum(least(te // 170, 14) - ts // 170) * (avg(length(cust::VARCHAR) + length(priority) + length(status)) + 16), 3)::DOUBLE AS bytes FROM order_hist""")
def cost_bytes(spark, sf_dir):
    """Bytes of the copies of order histories that carry customer, priority, status and lifespan."""
    rel = R.order_hist(spark, sf_dir)
    copies = cost.measured_copies(rel, equal_width(15, R.DAY_NOW)).first()["copies"]
    return spark.createDataFrame([(round(cost.predicted_bytes(rel, copies, ["cust", "priority", "status"]), 3),)], "bytes double")


@query(f"""WITH {R.SQL['line_hold']}, c AS (SELECT unnest(['ts', 'te', 'other']) AS layout, unnest([least(te // 170, 14) - ts // 170, least(te // 170, 14) - ts // 170, least(te // 170, 14) - ts // 170 + 1]) AS n FROM line_hold)
SELECT layout, sum(n)::BIGINT AS copies FROM c GROUP BY 1""")
def cost_copies_by_layout(spark, sf_dir):
    """Copies of the same relation: what isn't laid out by a timestamp of the join is copied wherever it's alive."""
    out = None
    for lay in ("ts", "te", "other"):
        plan = plan_join(rels_of(spark, sf_dir, W01), SHARED, layout={"y": lay}, level="local", redundancy=False)
        row = plan.fragment_of("y").where("foreign").agg(F.lit(lay).alias("layout"), F.count(F.lit(1)).alias("copies"))
        out = row if out is None else out.union(row)
    return out


@query(f"""WITH {R.SQL['sup_lead']}, {R.SQL['line_hold']}, c AS (SELECT 'x' AS alias, sum(least(te // 170, 14) - ts // 170) AS c FROM sup_lead UNION ALL SELECT 'y', sum(least(te // 170, 14) - ts // 170) FROM line_hold)
SELECT alias, c::BIGINT AS copies FROM c""")
def cost_copies_w01(spark, sf_dir):
    """Copies of both operands of W-01 as the plan makes them."""
    plan = plan_join(rels_of(spark, sf_dir, W01), SHARED, level="local")
    rows = [plan.fragment_of(a).where("foreign").agg(F.lit(a).alias("alias"), F.count(F.lit(1)).alias("copies")) for a in plan.rels]
    return rows[0].union(rows[1]).select(F.col("alias"), "copies")


@query(f"""WITH {R.SQL['sup_lead']}, {R.SQL['line_hold']} SELECT sum(least(least(x.te, y.te) // 170, 14) - greatest(x.ts, y.ts) // 170 + 1)::BIGINT AS emitted, count(*)::BIGINT AS results
FROM sup_lead x, line_hold y WHERE {SHARED.to_sql()}""")
def cost_duplicates_w01(spark, sf_dir):
    """Rows that the local joins emit and results left by the owner rule."""
    plan = plan_join(rels_of(spark, sf_dir, W01), SHARED, level="local")
    owned = plan.bounds.column(F.greatest("x_ts", "y_ts")) == F.col("pid")
    return run_plan(plan, "none").agg(F.count(F.lit(1)).alias("emitted"), F.sum(owned.cast("bigint")).alias("results"))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: W-01 by fragments."""
    return totals(temporal_join(rels_of(spark, sf_dir, W01), SHARED), W01, "x.supp")


