"""Everyday operators around temporal data, each as a query with its SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import LongType

from .functions import intervals as I
from .functions.ticks import DAYS, MICROS, Granularity
from .operators import algebra
from .operators.execute import plan_join, temporal_join
from .operators.sweep import intersecting
from .plans.predicates import Conj, Equal
from .registry import query, register
from .sources import relations as R
from .sources.fragments import equal_width, explicit, fragment, read_fragments, write_fragments
from .sources.tables import load, reload_as, work_path

ONE = "*"
OH, LH, SL, EH = (R.SQL[n] for n in ("order_hist", "line_hold", "sup_lead", "event_hist"))


# ---- point in interval, as-of ----
def range_join(points: DataFrame, at: str, rel: R.TemporalRelation, n: int = 64) -> DataFrame:
    """(point, tuple alive there): points go to their own partition only, tuples to each they meet."""
    bounds = equal_width(n, rel.now)
    left = points.withColumn("_p", bounds.column(F.col(at)))
    spans = F.explode(F.sequence(bounds.column(F.col("ts")), bounds.column(F.col("te") - 1)))
    right = rel.df.withColumn("_q", spans)
    return left.join(right, (F.col("_p") == F.col("_q")) & (F.col(at) >= F.col("ts")) & (F.col(at) < F.col("te"))).drop("_p", "_q")


def asof_join(left: DataFrame, right: DataFrame, on: str, at: str, value: str, direction: str = "backward") -> DataFrame:
    """Each left row with the latest (or next) right ``value`` of its key, in one shuffle and no pair."""
    both = left.withColumns({value: F.lit(None).cast(right.schema[value].dataType), "_l": F.lit(1)}).unionByName(
        right.select(on, at, value).withColumn("_l", F.lit(0)), allowMissingColumns=True
    )
    order = (F.col(at), F.col("_l")) if direction == "backward" else (F.col(at).desc(), F.col("_l"))
    window = Window.partitionBy(on).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(window)).where("_l = 1").drop("_l")


@query(f"WITH {EH}, p AS (SELECT event_id, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS us FROM events WHERE event_type = 'error') SELECT p.event_id, count(*)::BIGINT AS alive FROM p, event_hist e WHERE us >= e.ts AND us < e.te AND e.event_type = 'purchase' GROUP BY 1")
def op_range_join(spark, sf_dir):
    points = R.event_rows(spark, sf_dir).where("event_type = 'error'").select(F.col("event_id").alias("point"), "us")
    out = range_join(points, "us", R.event_hist(spark, sf_dir).where("event_type = 'purchase'"))
    return out.groupBy(F.col("point").alias("event_id")).agg(F.count(ONE).alias("alive"))


for _dir, _cmp, _agg in (("backward", "<=", "max"), ("forward", ">=", "min")):

    def _asof(spark, sf_dir, d=_dir):
        ships = R.line_hold(spark, sf_dir).df.select("order_id", "line", "part", "supp", F.col("ts").alias("day"))
        owner = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("order_id"), F.col("o_custkey").alias("cust"))
        days = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("cust"), DAYS.to_tick(F.col("o_orderdate")).alias("day")).agg(F.max("o_orderkey").alias("latest"))
        out = asof_join(ships.join(owner, "order_id"), days, "cust", "day", "latest", d)
        return out.select("order_id", "line", "part", "day", "latest")

    register(
        f"op_asof_{_dir}", _asof,
        f"""WITH {LH}, d AS (SELECT o_custkey AS cust, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS day, max(o_orderkey) AS latest FROM orders GROUP BY 1, 2),
        s AS (SELECT order_id, line, part, ts AS day, o_custkey AS cust FROM line_hold JOIN orders ON o_orderkey = order_id)
        SELECT order_id, line, part, s.day, d.latest FROM s ASOF LEFT JOIN d ON s.cust = d.cust AND s.day {'>=' if _dir == 'backward' else '<='} d.day""",
    )

# ---- equi and theta joins ----
for _hint in ("shuffle_hash", "broadcast", "merge"):
    register(
        f"op_join_{_hint}",
        lambda spark, sf_dir, h=_hint: load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer").hint(h), F.expr("o_custkey = c_custkey")).groupBy("c_mktsegment", "o_orderstatus").agg(F.count(ONE).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total")),
        "SELECT c_mktsegment, o_orderstatus, count(*)::BIGINT AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2",
    )


@query("SELECT count(*)::BIGINT AS n FROM supplier s, customer c WHERE s_acctbal < c_acctbal AND s_nationkey <> c_nationkey")
def op_nested_loop(spark, sf_dir):
    s, c = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "customer")
    return s.join(c, F.expr("s_acctbal < c_acctbal AND s_nationkey <> c_nationkey")).agg(F.count(ONE).alias("n"))


# ---- builders ----
@query(f"SELECT count(*)::BIGINT AS raw, (count(*) FILTER (ts < te))::BIGINT AS valid FROM ({OH.removeprefix('order_hist AS (SELECT * FROM (').rsplit(') WHERE', 1)[0]})")
def op_validate(spark, sf_dir):
    raw = R.order_hist_raw(spark, sf_dir)
    good, bad = R.validate(raw, R.DAY_NOW)
    marked = good.select(F.lit(1).alias("g")).unionAll(bad.select(F.lit(0).alias("g")))
    return marked.agg(F.count(ONE).alias("raw"), F.sum("g").cast("bigint").alias("valid"))


for _min in (30, 240, 720):
    register(
        f"op_sessions_{_min}", lambda spark, sf_dir, m=_min: R.event_session(spark, sf_dir, m).df.select("user_id", "ts", "te", "n"),
        f"""WITH e AS (SELECT user_id, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS us FROM events),
        g AS (SELECT *, coalesce(us - lag(us) OVER w >= {_min * 60_000_000}, true)::INT AS s FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us)),
        r AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY us) AS k FROM g)
        SELECT user_id, min(us) AS ts, max(us) + {_min * 60_000_000} AS te, count(*)::BIGINT AS n FROM r GROUP BY user_id, k""",
    )


@query(f"""WITH {OH}, m AS (SELECT *, coalesce(lag(te) OVER w = ts AND lag(status) OVER w = status, false) AS same FROM order_hist WINDOW w AS (PARTITION BY cust ORDER BY ts, te)),
r AS (SELECT *, sum((NOT same)::INT) OVER (PARTITION BY cust ORDER BY ts, te ROWS UNBOUNDED PRECEDING) AS k FROM m) SELECT cust, status, min(ts) AS ts, max(te) AS te FROM r GROUP BY cust, k, status""")
def op_coalesce_versions(spark, sf_dir):
    return R.coalesce_versions(R.order_hist(spark, sf_dir).df, ["cust"], ["status"]).select("cust", "status", "ts", "te")


@query(f"WITH {R.SQL['ship_window']} SELECT order_id, ts, te FROM ship_window")
def op_interval_minmax(spark, sf_dir):
    return R.ship_window(spark, sf_dir).df.select("order_id", "ts", "te")


@query(f"WITH {R.SQL['turn_hist']} SELECT role, ts, te, count(*)::BIGINT AS n FROM turn_hist GROUP BY ALL")
def op_turn_history(spark, sf_dir):
    return R.turn_hist(spark, sf_dir).df.groupBy("role", "ts", "te").agg(F.count(ONE).alias("n"))


# ---- filters ----
@query(f"WITH {OH} SELECT order_id, ts, te, status FROM order_hist WHERE ts BETWEEN 100 AND 400 AND priority IN ('1-URGENT', '5-LOW') AND status IS NOT DISTINCT FROM 'O' AND te IS NOT NULL")
def op_filter_time(spark, sf_dir):
    rows = R.order_hist(spark, sf_dir).df.where(F.col("ts").between(100, 400) & F.col("priority").isin("1-URGENT", "5-LOW"))
    return rows.where(F.col("status").eqNullSafe("O") & F.col("te").isNotNull()).select("order_id", "ts", "te", "status")


# ---- aggregates ----
@query("SELECT r_name, n_name, c_mktsegment, count(*)::BIGINT AS n, round(sum(c_acctbal), 2) AS bal FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name, c_mktsegment)")
def op_rollup(spark, sf_dir):
    return _customers(spark, sf_dir).rollup("r_name", "n_name", "c_mktsegment").agg(F.count(ONE).alias("n"), F.round(F.sum("c_acctbal"), 2).alias("bal"))


def _customers(spark, sf_dir):
    c, n, r = (load(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    return c.join(n, F.expr("c_nationkey = n_nationkey")).join(r, F.expr("n_regionkey = r_regionkey"))


@query("SELECT r_name, c_mktsegment, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)")
def op_cube(spark, sf_dir):
    return _customers(spark, sf_dir).cube("r_name", "c_mktsegment").agg(F.count(ONE).alias("n"))


@query("SELECT r_name, c_mktsegment, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
def op_grouping_sets(spark, sf_dir):
    rows = _customers(spark, sf_dir)
    sets = [[F.col("r_name")], [F.col("c_mktsegment")]]
    return rows.groupingSets(sets, "r_name", "c_mktsegment").agg(F.count(ONE).alias("n"))


@query("SELECT l_suppkey, count(DISTINCT l_partkey)::BIGINT AS parts FROM lineitem GROUP BY 1")
def op_distinct_count(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@query("SELECT count(DISTINCT l_partkey)::BIGINT AS parts, true AS within FROM lineitem")
def op_approx_distinct(spark, sf_dir):
    """The exact number, and whether the sketch is within four of its standard errors of it."""
    rows = load(spark, sf_dir, "lineitem").agg(F.count_distinct("l_partkey").alias("parts"), F.approx_count_distinct("l_partkey", 0.02).alias("about"))
    return rows.select("parts", (F.abs(F.col("about") - F.col("parts")) <= 0.08 * F.col("parts")).alias("within"))


@query("SELECT o_orderstatus, quantile_cont(o_totalprice, 0.5) AS mid FROM orders GROUP BY 1")
def op_quantiles(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy("o_orderstatus").agg(F.percentile("o_totalprice", 0.5).alias("mid"))


@query("SELECT user_id % 10 AS g, (count(*) FILTER (event_type = 'click'))::BIGINT AS click, (count(*) FILTER (event_type = 'error'))::BIGINT AS error, (count(*) FILTER (event_type = 'purchase'))::BIGINT AS purchase FROM events GROUP BY 1")
def op_pivot_types(spark, sf_dir):
    rows = load(spark, sf_dir, "events").withColumn("g", F.col("user_id") % 10)
    return rows.groupBy("g").pivot("event_type", ["click", "error", "purchase"]).agg(F.count("event_id")).fillna(0)


@query(f"WITH {SL}, {LH} SELECT n_name, count(*)::BIGINT AS n, sum(least(x.te, y.te) - greatest(x.ts, y.ts))::BIGINT AS shared FROM sup_lead x, line_hold y, supplier, nation WHERE x.supp = y.supp AND x.ts < y.te AND y.ts < x.te AND s_suppkey = x.supp AND n_nationkey = s_nationkey GROUP BY 1")
def op_overlap_totals(spark, sf_dir):
    rels = {"x": R.sup_lead(spark, sf_dir), "y": R.line_hold(spark, sf_dir)}
    out = temporal_join(rels, Conj.of(algebra.intersect(), Equal("x", "supp", "y", "supp")))
    span = F.least("x_te", "y_te") - F.greatest("x_ts", "y_ts")
    few = out.groupBy("x_supp").agg(F.count(ONE).alias("n"), F.sum(span).alias("shared"))  # before the dimensions
    s, n = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "nation")
    named = few.join(s, F.expr("s_suppkey = x_supp")).join(n, F.expr("n_nationkey = s_nationkey"))
    return named.groupBy("n_name").agg(F.sum("n").cast("bigint").alias("n"), F.sum("shared").cast("bigint").alias("shared"))


# ---- windows ----
@query(f"""WITH {OH} SELECT order_id, (row_number() OVER w)::INT AS version, lag(status) OVER w AS previous, (rank() OVER l)::INT AS rk, (dense_rank() OVER l)::INT AS drk, (ntile(4) OVER w)::INT AS tile,
round(percent_rank() OVER l, 6) AS pr, round(sum(price) OVER (w ROWS UNBOUNDED PRECEDING), 2) AS upto, round(sum(price) OVER (PARTITION BY cust ORDER BY ts RANGE BETWEEN 30 PRECEDING AND CURRENT ROW), 2) AS month
FROM order_hist WINDOW w AS (PARTITION BY cust ORDER BY ts, order_id), l AS (PARTITION BY cust ORDER BY te - ts DESC)""")
def op_windows(spark, sf_dir):
    w = Window.partitionBy("cust").orderBy("ts", "order_id")
    life = Window.partitionBy("cust").orderBy((F.col("te") - F.col("ts")).desc())
    trailing = Window.partitionBy("cust").orderBy("ts").rangeBetween(-30, 0)
    return R.order_hist(spark, sf_dir).df.select(
        "order_id", F.row_number().over(w).alias("version"), F.lag("status").over(w).alias("previous"), F.rank().over(life).alias("rk"),
        F.dense_rank().over(life).alias("drk"), F.ntile(4).over(w).alias("tile"), F.round(F.percent_rank().over(life), 6).alias("pr"),
        F.round(F.sum("price").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("upto"), F.round(F.sum("price").over(trailing), 2).alias("month"),
    )


# ---- sort and limit ----
@query(f"WITH {SL}, {LH} SELECT x.supp AS x_supp, y.order_id AS y_order_id, x.ts AS x_ts, y.part AS y_part, least(x.te, y.te) - greatest(x.ts, y.ts) AS shared FROM sup_lead x, line_hold y WHERE x.supp = y.supp AND x.ts < y.te AND y.ts < x.te ORDER BY shared DESC, x_supp, x_ts, y_order_id, y_part LIMIT 20")
def op_top_k_overlaps(spark, sf_dir):
    rels = {"x": R.sup_lead(spark, sf_dir), "y": R.line_hold(spark, sf_dir)}
    out = temporal_join(rels, Conj.of(algebra.intersect(), Equal("x", "supp", "y", "supp")))
    out = out.withColumn("shared", F.least("x_te", "y_te") - F.greatest("x_ts", "y_ts"))
    return out.orderBy(F.desc("shared"), "x_supp", "x_ts", "y_order_id", "y_part").limit(20).select("x_supp", "y_order_id", "x_ts", "y_part", "shared")


@query(f"WITH {OH} SELECT cust, order_id, te - ts AS life FROM order_hist QUALIFY row_number() OVER (PARTITION BY cust ORDER BY te - ts DESC, order_id) <= 2")
def op_top_k_per_key(spark, sf_dir):
    w = Window.partitionBy("cust").orderBy(F.desc("life"), "order_id")
    rows = R.order_hist(spark, sf_dir).df.select("cust", "order_id", (F.col("te") - F.col("ts")).alias("life"))
    return rows.withColumn("r", F.row_number().over(w)).where("r <= 2").drop("r")


# ---- sets ----
_YEAR = lambda y: f"SELECT o_custkey AS cust FROM orders WHERE year(o_orderdate) = {y}"
for _op, _sql in {"union": "UNION ALL", "union_distinct": "UNION", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "subtract": "EXCEPT", "except_all": "EXCEPT ALL"}.items():

    def _set(spark, sf_dir, op=_op):
        a, b = (load(spark, sf_dir, "orders").where(F.year("o_orderdate") == y).select(F.col("o_custkey").alias("cust")) for y in (1996, 1997))
        return {"union": a.unionAll, "union_distinct": lambda o: a.union(o).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "subtract": a.subtract, "except_all": a.exceptAll}[op](b)

    register(f"op_set_{_op}", _set, f"{_YEAR(1996)} {_sql} {_YEAR(1997)}")


# ---- scalar functions ----
_PAIRS_SQL = f"WITH {OH}, {LH} SELECT x.order_id, y.part, y.line, x.ts AS a, x.te AS b, y.ts AS c, y.te AS d FROM order_hist x JOIN line_hold y ON x.order_id = y.order_id"


@query(f"""SELECT order_id, part, line, a < d AND c < b AS overlaps, a < c AND d < b AS contains, b = c AS meets, b < c AS before, greatest(least(b, d) - greatest(a, c), 0) AS len, greatest(a, c) AS s, least(b, d) AS e, a < 510 AND b >= 510 AS edge,
CASE WHEN b < c THEN 'before' WHEN b = c THEN 'meets' WHEN d < a THEN 'after' WHEN d = a THEN 'met_by' WHEN a = c AND b = d THEN 'equals' WHEN a = c AND b < d THEN 'starts' WHEN a = c THEN 'started_by'
WHEN b = d AND a > c THEN 'finishes' WHEN b = d THEN 'finished_by' WHEN a > c AND b < d THEN 'during' WHEN a < c AND b > d THEN 'contains' WHEN a < c THEN 'overlaps' ELSE 'overlapped_by' END AS rel FROM ({_PAIRS_SQL})""")
def op_interval_functions(spark, sf_dir):
    x = R.order_hist(spark, sf_dir).df.select("order_id", F.col("ts").alias("a"), F.col("te").alias("b"))
    y = R.line_hold(spark, sf_dir).df.select("order_id", "part", "line", F.col("ts").alias("c"), F.col("te").alias("d"))
    v = [F.col(k) for k in "abcd"]
    return x.join(y, "order_id").select(
        "order_id", "part", "line", I.span_overlaps(*v).alias("overlaps"), I.span_contains(*v).alias("contains"), I.span_meets(*v).alias("meets"), I.span_before(*v).alias("before"),
        I.overlap_len(*v).alias("len"), I.shared_start(*v).alias("s"), I.shared_end(*v).alias("e"), I.touches_boundary(v[0], v[1], F.lit(510)).alias("edge"), I.relation_name(*v).alias("rel"),
    )


@query("""SELECT o_orderkey, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS day, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS month_no, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first,
strftime(o_orderdate::DATE + INTERVAL 30 DAY, '%Y-%m-%d') AS later, strftime(DATE '1995-01-01' + datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT, '%Y-%m-%d') AS again FROM orders""")
def op_dates(spark, sf_dir):
    at, months = F.col("o_orderdate"), Granularity("month", "1995-01-01")
    text = lambda c: F.date_format(c, "yyyy-MM-dd")
    return load(spark, sf_dir, "orders").select(
        "o_orderkey", DAYS.to_tick(at).alias("day"), months.to_tick(at).alias("month_no"), text(F.trunc(at.cast("date"), "month")).alias("first"),
        text(F.expr("cast(o_orderdate AS date) + make_interval(0, 0, 0, 30)")).alias("later"), text(DAYS.from_tick(DAYS.to_tick(at))).alias("again"),
    )


@query("SELECT event_id, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS us, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 86400000000 AS day, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) % 1000 AS rest, least(value, 50.0) AS low, greatest(value, 50.0) AS high, floor(value)::BIGINT AS fl, round(value, 1) AS r FROM events")
def op_math(spark, sf_dir):
    us = MICROS.to_tick(F.col("ts"))
    return load(spark, sf_dir, "events").select(
        "event_id", us.alias("us"), us.alias("u"), "value"
    ).select(
        "event_id", "us", F.expr("u div 86400000000").alias("day"), F.pmod("u", F.lit(1000).cast("bigint")).alias("rest"), F.least("value", F.lit(50.0)).alias("low"),
        F.greatest("value", F.lit(50.0)).alias("high"), F.floor("value").alias("fl"), F.round("value", 1).alias("r"),
    )


@query("SELECT p_partkey, upper(p_name) AS up, substring(p_type, 1, 4) AS sub, regexp_extract(p_brand, '([0-9]+)', 1) AS num, concat_ws('/', p_brand, p_type) AS both, len(string_split(p_name, ' '))::INT AS words, p_type LIKE '%A%' AS has FROM part")
def op_strings(spark, sf_dir):
    return load(spark, sf_dir, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.substring("p_type", 1, 4).alias("sub"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"),
        F.concat_ws("/", "p_brand", "p_type").alias("both"), F.size(F.split("p_name", " ")).alias("words"), F.col("p_type").like("%A%").alias("has"),
    )


@query(f"WITH {OH}, p AS (SELECT order_id, unnest(range(ts // 170, least(te // 170, 14) + 1)) AS pid FROM order_hist) SELECT order_id, string_agg(pid, ',' ORDER BY pid) AS pids, count(*)::INT AS n, min(pid) AS lo, max(pid) AS hi, sum(pid * 2) FILTER (pid % 2 = 0)::BIGINT AS even FROM p GROUP BY 1")
def op_arrays(spark, sf_dir):
    b = equal_width(15, R.DAY_NOW)
    rows = R.order_hist(spark, sf_dir).df.select("order_id", F.sequence(b.column(F.col("ts")), b.column(F.col("te"))).alias("p"))
    even = F.aggregate(F.transform(F.filter("p", lambda x: x % 2 == 0), lambda x: x.cast("bigint") * 2), F.lit(0).cast("bigint"), lambda a, x: a + x)
    return rows.select(
        "order_id", F.array_join(F.sort_array("p").cast("array<string>"), ",").alias("pids"), F.size("p").alias("n"), F.array_min("p").cast("bigint").alias("lo"), F.array_max("p").cast("bigint").alias("hi"),
        F.when(F.exists("p", lambda x: x % 2 == 0), even).alias("even"),
    )


@query("SELECT o_orderpriority, string_agg(k, ',' ORDER BY k) AS keys, max(v) FILTER (k = 'O')::BIGINT AS o FROM (SELECT o_orderpriority, o_orderstatus AS k, count(*) AS v FROM orders GROUP BY 1, 2) GROUP BY 1")
def op_maps(spark, sf_dir):
    few = load(spark, sf_dir, "orders").groupBy("o_orderpriority", "o_orderstatus").agg(F.count(ONE).alias("v"))
    pairs = few.groupBy("o_orderpriority").agg(F.collect_list(F.struct("o_orderstatus", "v")).alias("p"))  # three statuses
    held = pairs.withColumn("m", F.map_from_arrays("p.o_orderstatus", "p.v"))
    return held.select("o_orderpriority", F.array_join(F.sort_array(F.map_keys("m")), ",").alias("keys"), F.try_element_at("m", F.lit("O")).alias("o"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, json_extract(props, '$.k')::BIGINT AS n FROM events")
def op_json(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"), F.from_json("props", "k bigint")["k"].alias("n"))


@query("SELECT (l_orderkey * 31 + l_linenumber * 7 + l_partkey) % 16 AS salt, count(*)::BIGINT AS n FROM lineitem GROUP BY 1")
def op_salt(spark, sf_dir):
    """Rows for each salt of a deterministic hash."""
    mixed = F.col("l_orderkey") * 31 + F.col("l_linenumber") * 7 + F.col("l_partkey")
    rows = load(spark, sf_dir, "lineitem").withColumn("salt", F.pmod(mixed, F.lit(16)))
    return rows.groupBy("salt").agg(F.count(ONE).alias("n"))


# ---- user-defined functions ----
_STARTS = [0, *range(5, 2550, 4)]


@query(f"WITH {LH}, b AS (SELECT unnest([{', '.join(map(str, _STARTS))}]) AS s), i AS (SELECT s, row_number() OVER (ORDER BY s) - 1 AS pid FROM b) SELECT pid::INT AS pid, count(*)::BIGINT AS n FROM line_hold ASOF JOIN i ON ts >= s GROUP BY 1")
def op_pid_lookup_udf(spark, sf_dir):
    rows = fragment(R.line_hold(spark, sf_dir).df, explicit(_STARTS, R.DAY_NOW))
    return rows.groupBy("pid").agg(F.count(ONE).alias("n"))


@pandas_udf(LongType())
def peak_active(ts: pd.Series, te: pd.Series) -> int:
    """Most tuples of a small group alive at once."""
    edges = pd.concat([pd.DataFrame({"t": ts, "d": 1}), pd.DataFrame({"t": te, "d": -1})])
    return int(edges.groupby("t")["d"].sum().sort_index().cumsum().max())


@query(f"""WITH {OH}, d AS (SELECT cust AS g, ts AS t, 1 AS d FROM order_hist UNION ALL SELECT cust, te, -1 FROM order_hist), s AS (SELECT g, t, sum(d) AS d FROM d GROUP BY g, t),
r AS (SELECT g, sum(d) OVER (PARTITION BY g ORDER BY t) AS a FROM s) SELECT g, max(a)::BIGINT AS peak FROM r GROUP BY g""")
def op_peak_active_udaf(spark, sf_dir):
    """Grouped by customer: a worker holds one group of the function at a time. For large groups there is ``workspace_peak``."""
    rows = R.order_hist(spark, sf_dir).df.withColumnRenamed("cust", "g")
    return rows.groupBy("g").agg(peak_active("ts", "te").alias("peak"))


@udtf(returnType="pid int, left_no bigint, right_no bigint")
class SweepPairs:
    """Pairs of tuples of two sides whose lifespans share a point; rows come by (pid, key), ordered by ts."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []
        self.pid = None

    def eval(self, row):
        self.pid = row["pid"]
        self.rows.append((row["ts"], row["side"], row["te"], row["no"]))

    def terminate(self):
        for a, b in intersecting(self.rows):
            yield self.pid, a, b


@query(f"""WITH {SL}, {LH} SELECT count(*)::BIGINT AS n FROM sup_lead x, line_hold y WHERE x.supp = y.supp AND x.ts < y.te AND y.ts < x.te""")
def op_sweep_pairs_udtf(spark, sf_dir):
    return _swept_pairs(spark, {"x": R.sup_lead(spark, sf_dir), "y": R.line_hold(spark, sf_dir)})


def _swept_pairs(spark, rels):
    plan = plan_join(rels, Conj.of(algebra.intersect(), Equal("x", "supp", "y", "supp")))
    sides = [
        plan.fragment_of(a).select("pid", *[F.col(f"{a}_{c}").alias(c) for c in ("supp", "ts", "te")], F.lit(k).alias("side"), F.xxhash64(*[f"{a}_{c}" for c in rels[a].row_id]).alias("no"))
        for k, a in enumerate(rels)
    ]
    sides[0].union(sides[1]).createOrReplaceTempView("chronofrag_sides")
    spark.udtf.register("sweep_pairs", SweepPairs)
    pairs = spark.sql("SELECT * FROM sweep_pairs(TABLE(chronofrag_sides) PARTITION BY (pid, supp) ORDER BY (ts, side))")
    return pairs.select("left_no", "right_no").distinct().agg(F.count(ONE).alias("n"))


# ---- SQL surface, sources and sinks ----
@query(f"WITH {SL}, {LH} SELECT x.supp, count(*)::BIGINT AS n FROM sup_lead x, line_hold y WHERE x.supp = y.supp AND x.ts < y.te AND y.ts < x.te GROUP BY 1")
def op_sql_surface(spark, sf_dir):
    """The same condition as text over temporary views."""
    b = equal_width(15, R.DAY_NOW)
    conj = Conj.of(algebra.intersect(), Equal("x", "supp", "y", "supp"))
    for name in ("sup_lead", "line_hold"):
        rows = getattr(R, name)(spark, sf_dir).df
        rows.withColumn("pid", F.explode(F.sequence(b.column(F.col("ts")), b.column(F.col("te"))))).createOrReplaceTempView(f"chronofrag_{name}")
    owner = f"least(greatest(x.ts, y.ts) div {b.width}, {b.n - 1}) = x.pid"
    return spark.sql(f"SELECT x.supp, count(*) AS n FROM chronofrag_sup_lead x JOIN chronofrag_line_hold y ON x.pid = y.pid AND {conj.to_sql()} WHERE {owner} GROUP BY x.supp")


@query(f"WITH {LH} SELECT supp, count(*)::BIGINT AS n FROM line_hold WHERE least(ts // 170, 14) IN (3, 4) GROUP BY 1")
def op_fragment_files(spark, sf_dir):
    path = work_path(spark, "fragments")
    write_fragments(R.line_hold(spark, sf_dir).df, path, equal_width(15, R.DAY_NOW))
    return read_fragments(spark, path, [3, 4]).groupBy("supp").agg(F.count(ONE).alias("n"))


for _fmt in ("csv", "json", "orc", "parquet"):
    register(
        f"op_format_{_fmt}",
        lambda spark, sf_dir, f=_fmt: reload_as(load(spark, sf_dir, "orders"), work_path(spark, f"format-{f}"), f).select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", DAYS.to_tick(F.col("o_orderdate")).alias("day")),
        "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS day FROM orders",
    )
