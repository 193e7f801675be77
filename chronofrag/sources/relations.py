"""Temporal relations: their description, builders, and those made from the given tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.ticks import DAYS, MICROS
from .tables import load

DAY_NOW = 2550
EVENT_NOW = 30 * 86_400_000_000


@dataclass(frozen=True)
class TemporalRelation:
    """Rows with a lifespan [ts, te) in ticks, the columns that name a row, and the current tick."""

    df: DataFrame
    row_id: tuple[str, ...]
    now: int
    name: str = ""

    def where(self, condition) -> TemporalRelation:
        return replace(self, df=self.df.where(condition))

    def select(self, *columns: str) -> TemporalRelation:
        return replace(self, df=self.df.select(*dict.fromkeys([*self.row_id, *columns, "ts", "te"])))

    @property
    def columns(self) -> list[str]:
        return self.df.columns


def late_bound(df: DataFrame, now: int) -> DataFrame:
    """Open rows, stored with a null end, end at ``now``."""
    return df.withColumn("te", F.coalesce("te", F.lit(now).cast("bigint")))


def validate(df: DataFrame, now: int) -> tuple[DataFrame, DataFrame]:
    """(valid, rejected): 0 <= ts < te <= now; nothing is repaired."""
    good = F.coalesce((F.col("ts") >= 0) & (F.col("ts") < F.col("te")) & (F.col("te") <= now), F.lit(False))
    return df.where(good), df.where(~good)


def history_from_events(df: DataFrame, key: list[str], at: str, order: list[str], now: int) -> DataFrame:
    """Each event starts a version that ends at its key's next event; the last one is open until ``now``."""
    window = Window.partitionBy(*key).orderBy(at, *order)
    out = df.withColumn("ts", F.col(at)).withColumn("te", F.coalesce(F.lead(at).over(window), F.lit(now).cast("bigint")))
    return out


def interval_from_duration(df: DataFrame, at: str, length: Column) -> DataFrame:
    return df.withColumn("ts", F.col(at)).withColumn("te", F.col(at) + length)


def interval_from_minmax(df: DataFrame, key: list[str], at: str) -> DataFrame:
    return df.groupBy(*key).agg(F.min(at).alias("ts"), (F.max(at) + 1).alias("te"))


def sessions(df: DataFrame, key: list[str], at: str, gap: int) -> DataFrame:
    """Runs of events of a key whose gaps are smaller than ``gap``; a session ends ``gap`` after its last event."""
    window = Window.partitionBy(*key).orderBy(at)
    start = F.coalesce(F.col(at) - F.lag(at).over(window) >= gap, F.lit(True))
    numbered = df.withColumn("_s", F.sum(start.cast("int")).over(window.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(*key, "_s").agg(F.min(at).alias("ts"), (F.max(at) + gap).alias("te"), F.count(F.lit(1)).alias("n")).drop("_s")


def coalesce_versions(df: DataFrame, key: list[str], values: list[str]) -> DataFrame:
    """Touching versions of a key with equal values become one."""
    window = Window.partitionBy(*key).orderBy("ts", "te")
    same = F.coalesce(F.lag("te").over(window) == F.col("ts"), F.lit(False))
    for v in values:
        same = same & F.lag(v).over(window).eqNullSafe(F.col(v))
    run = df.withColumn("_new", (~same).cast("int"))
    run = run.withColumn("_run", F.sum("_new").over(window.rowsBetween(Window.unboundedPreceding, 0)))
    return run.groupBy(*key, "_run", *values).agg(F.min("ts").alias("ts"), F.max("te").alias("te")).drop("_run")


def order_hist_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "orders").select(
        F.col("o_custkey").alias("cust"), F.col("o_orderkey").alias("order_id"), F.col("o_orderpriority").alias("priority"),
        F.col("o_orderstatus").alias("status"), F.col("o_totalprice").alias("price"), DAYS.to_tick(F.col("o_orderdate")).alias("day"),
    )
    return history_from_events(rows, ["cust"], "day", ["order_id"], DAY_NOW).drop("day")


def order_hist(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    return TemporalRelation(order_hist_raw(spark, sf_dir).where("ts < te"), ("order_id",), DAY_NOW, "order_hist")


def line_hold(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    rows = load(spark, sf_dir, "lineitem").select(
        F.col("l_orderkey").alias("order_id"), F.col("l_suppkey").alias("supp"), F.col("l_partkey").alias("part"),
        F.col("l_quantity").alias("qty"), F.col("l_linenumber").alias("line"), DAYS.to_tick(F.col("l_shipdate")).alias("day"),
    )
    rows = interval_from_duration(rows, "day", F.col("qty").cast("int")).drop("day")
    return TemporalRelation(rows, ("order_id", "supp", "part", "line", "qty", "ts"), DAY_NOW, "line_hold")


def sup_lead(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    rows = load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("supp"), F.col("l_partkey").alias("part"), DAYS.to_tick(F.col("l_shipdate")).alias("day"))
    rows = rows.groupBy("supp", "day").agg(F.max("part").alias("part"))
    return TemporalRelation(history_from_events(rows, ["supp"], "day", [], DAY_NOW).drop("day"), ("supp", "ts"), DAY_NOW, "sup_lead")


def ship_window(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    rows = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("order_id"), DAYS.to_tick(F.col("l_shipdate")).alias("day"))
    return TemporalRelation(interval_from_minmax(rows, ["order_id"], "day"), ("order_id",), DAY_NOW, "ship_window")


def event_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events").select("user_id", "event_id", "event_type", "value", MICROS.to_tick(F.col("ts")).alias("us"))


def event_hist(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    rows = history_from_events(event_rows(spark, sf_dir), ["user_id"], "us", ["event_id"], EVENT_NOW).drop("us")
    return TemporalRelation(rows, ("event_id",), EVENT_NOW, "event_hist")


def event_session(spark: SparkSession, sf_dir: str, minutes: int = 30) -> TemporalRelation:
    rows = sessions(event_rows(spark, sf_dir), ["user_id"], "us", minutes * 60_000_000)
    return TemporalRelation(rows, ("user_id", "ts"), EVENT_NOW, "event_session")


def turn_hist(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    rows = load(spark, sf_dir, "conversations").select("conv_id", "role", F.col("turn").alias("ts"), (F.col("turn") + 1).alias("te"))
    return TemporalRelation(rows, ("conv_id", "ts"), 1 << 20, "turn_hist")


#: The same relations in DuckDB's SQL, as CTEs.
SQL = {
    "order_hist": """order_hist AS (SELECT * FROM (
      SELECT o_custkey AS cust, o_orderkey AS order_id, o_orderpriority AS priority, o_orderstatus AS status, o_totalprice AS price,
             datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS ts,
             coalesce(lead(datediff('day', DATE '1995-01-01', o_orderdate::DATE)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), 2550) AS te
      FROM orders) WHERE ts < te)""",
    "line_hold": """line_hold AS (SELECT l_orderkey AS order_id, l_suppkey AS supp, l_partkey AS part, l_quantity AS qty, l_linenumber AS line,
      datediff('day', DATE '1995-01-01', l_shipdate::DATE) AS ts, datediff('day', DATE '1995-01-01', l_shipdate::DATE) + l_quantity::BIGINT AS te FROM lineitem)""",
    "sup_lead": """sup_lead AS (SELECT supp, part, ts, coalesce(lead(ts) OVER (PARTITION BY supp ORDER BY ts), 2550) AS te FROM (
      SELECT l_suppkey AS supp, datediff('day', DATE '1995-01-01', l_shipdate::DATE) AS ts, max(l_partkey) AS part FROM lineitem GROUP BY 1, 2))""",
    "ship_window": """ship_window AS (SELECT l_orderkey AS order_id, min(datediff('day', DATE '1995-01-01', l_shipdate::DATE)) AS ts,
      max(datediff('day', DATE '1995-01-01', l_shipdate::DATE)) + 1 AS te FROM lineitem GROUP BY 1)""",
    "event_hist": """event_hist AS (SELECT user_id, event_id, event_type, value, epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01') AS ts,
      coalesce(lead(epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) OVER (PARTITION BY user_id ORDER BY ts, event_id), 2592000000000) AS te FROM events)""",
    "turn_hist": "turn_hist AS (SELECT conv_id, role, turn AS ts, turn + 1 AS te FROM conversations)",
}
