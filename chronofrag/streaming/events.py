"""Streaming forms: windows, sessions, joins with bounded state, versions, deduplication, upserts.

Each takes a streaming DataFrame and returns one. Times are instants made from
ticks, so no result depends on the session's time zone.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.ticks import MICROS

#: 2024-01-01T00:00:00Z in microseconds.
EPOCH = 1_704_067_200_000_000


def stream_events(spark: SparkSession, sf_dir: str, name: str = "events*.parquet", per_trigger: int | None = None) -> DataFrame:
    """The events as a stream of files with a declared schema: at is the instant, us its tick."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    reader = spark.readStream.schema(schema)
    if per_trigger:
        reader = reader.option("maxFilesPerTrigger", per_trigger)
    rows = reader.parquet(f"{sf_dir.rstrip('/')}/{name}")
    us = MICROS.to_tick(F.col("ts"))
    return rows.withColumns({"us": us, "at": F.timestamp_micros(us + EPOCH)}).drop("ts")


def tick(at: Column) -> Column:
    return F.unix_micros(at) - EPOCH


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("at", late).groupBy(F.window("at", width).alias("w"), "event_type")
    return rows.agg(F.count(F.lit(1)).alias("n")).select(tick(F.col("w.start")).alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "6 hours", slide: str = "2 hours", late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("at", late).groupBy(F.window("at", width, slide).alias("w"))
    return rows.agg(F.count(F.lit(1)).alias("n")).select(tick(F.col("w.start")).alias("start"), "n")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    rows = events.withWatermark("at", late).groupBy(F.session_window("at", gap).alias("w"), "user_id")
    return rows.agg(F.count(F.lit(1)).alias("n")).select(tick(F.col("w.start")).alias("ts"), tick(F.col("w.end")).alias("te"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("at", late).dropDuplicatesWithinWatermark(["event_id"])


def stream_temporal_join(x: DataFrame, y: DataFrame, within: str = "6 hours", how: str = "inner", late: str = "1 hour") -> DataFrame:
    """Events of one user where y happens no later than ``within`` after x; state older than that is dropped."""
    a = x.withWatermark("at", late).select(F.col("event_id").alias("x_id"), F.col("user_id").alias("x_user"), F.col("at").alias("x_at"), F.col("us").alias("x_us"))
    b = y.withWatermark("at", late).select(F.col("event_id").alias("y_id"), F.col("user_id").alias("y_user"), F.col("at").alias("y_at"), F.col("us").alias("y_us"))
    on = F.expr(f"x_user = y_user AND y_at >= x_at AND y_at <= x_at + INTERVAL {within}")
    return a.join(b, on, how).select("x_id", "y_id", "x_user", "x_us", "y_us")


def stream_lifespan_join(x: DataFrame, y: DataFrame, key: str, late: str = "1 hour") -> DataFrame:
    """Tuples of two streams with equal ``key`` whose lifespans [ts, te) share a point.

    Both streams have ``key``, ``id``, ``ts`` and ``te`` (ticks), come by start,
    and their watermark is on the start. The state of a key is its active
    tuples: those whose end the watermark has not passed, as no later tuple
    can meet the others. Each result is found when its later tuple arrives.
    """
    columns = [F.col(key).alias("key"), F.col("id"), F.col("ts"), F.col("te")]
    sides = [s.select(*columns, F.lit(k).alias("side"), F.timestamp_micros(F.col("ts") + EPOCH).alias("at")) for k, s in enumerate((x, y))]
    both = sides[0].union(sides[1]).withWatermark("at", late)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        passed = state.getCurrentWatermarkMs() * 1000 - EPOCH
        active = [tuple(r) for r in zip(*state.get, strict=True)] if state.exists else []  # (side, id, ts, te)
        active = [r for r in active if r[3] > passed]
        if not state.hasTimedOut:
            rows = pd.concat(frames).sort_values(["ts", "side", "id"])
            found = []
            for side, number, ts, te in zip(rows["side"].tolist(), rows["id"].tolist(), rows["ts"].tolist(), rows["te"].tolist(), strict=True):
                met = [r for r in active if r[0] != side and r[2] < te and ts < r[3]]
                found += [(number, r[1], ts, te, r[2], r[3]) if side == 0 else (r[1], number, r[2], r[3], ts, te) for r in met]
                active.append((side, number, ts, te))
            out = pd.DataFrame(found, columns=["x_id", "y_id", "x_ts", "x_te", "y_ts", "y_te"])
            out.insert(0, "key", key[0])
            yield out
        if not active:
            state.remove()
            return
        state.update(tuple([list(c) for c in zip(*active, strict=True)]))
        last = max(r[3] for r in active)
        state.setTimeoutTimestamp(max((last + EPOCH) // 1000 + 1, state.getCurrentWatermarkMs() + 1))

    kind = both.schema["key"].dataType.simpleString()
    return both.groupBy("key").applyInPandasWithState(
        step, f"key {kind}, x_id bigint, y_id bigint, x_ts bigint, x_te bigint, y_ts bigint, y_te bigint", "side array<int>, id array<bigint>, ts array<bigint>, te array<bigint>", "append", GroupStateTimeout.EventTimeTimeout
    )


def closed_by(stream: DataFrame, path: str, at: int, **values) -> DataFrame:
    """``stream`` and one more row, far behind all of it: the watermark it brings closes every window and match.

    The row has its instant and ``values``; all else is null, so that results drop it by a condition. Join keys
    need a value, or the row is filtered out before the watermark sees it.
    """
    spark = stream.sparkSession
    schema = [f for f in stream.schema.fields if f.name not in ("us", "at")]
    ends = [F.lit(values.get(f.name)).cast(f.dataType).alias(f.name) for f in schema]
    row = spark.range(1).select(*ends, F.lit(at).cast("bigint").alias("us"))
    row.coalesce(1).write.mode("overwrite").parquet(path)
    last = spark.readStream.schema(row.schema).parquet(path).withColumn("at", F.timestamp_micros(F.col("us") + EPOCH))
    return stream.unionByName(last)


def close_versions(events: DataFrame) -> DataFrame:
    """A version of a user's state when the user's next event ends it; the open one is the state."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(frames).sort_values(["us", "event_id"])
        open_ = state.getOption
        if open_ is not None:
            rows = pd.concat([pd.DataFrame([open_], columns=["us", "event_id", "event_type"]), rows[["us", "event_id", "event_type"]]])
        last = rows.iloc[-1]
        state.update((int(last["us"]), int(last["event_id"]), str(last["event_type"])))
        done = rows.iloc[:-1]
        ends = rows["us"].to_numpy()[1:]
        yield pd.DataFrame({"user_id": key[0], "event_id": done["event_id"].to_numpy(), "event_type": done["event_type"].to_numpy(), "ts": done["us"].to_numpy(), "te": ends})

    slim = events.select("user_id", "us", "event_id", "event_type")
    return slim.groupBy("user_id").applyInPandasWithState(
        step, "user_id bigint, event_id bigint, event_type string, ts bigint, te bigint", "us bigint, event_id bigint, event_type string", "append", GroupStateTimeout.NoTimeout
    )


def collected(stream: DataFrame, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now and return the rows of its sink, which the driver holds: for small results."""
    name = f"chronofrag_{uuid.uuid4().hex}"
    run = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    run.awaitTermination()
    return stream.sparkSession.table(name)


def run_into_files(stream: DataFrame, path: str, checkpoint: str) -> int:
    """Run a stream over what is there now into files; the rows that came too late for its watermarks are counted."""
    run = stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in run.recentProgress for op in p["stateOperators"])


def appended(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Run a stream into files; started again with the same checkpoint it takes only new input."""
    run_into_files(stream, path, checkpoint)
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def upsert_fragments(stream: DataFrame, path: str, checkpoint: str, keys: list[str]) -> DataFrame:
    """Each micro-batch replaces the rows of its keys. A batch writes its own directory by number, so a retry
    overwrites itself; readers take each key's row of the latest batch."""

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    run = stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    run.awaitTermination()
    rows = stream.sparkSession.read.option("recursiveFileLookup", "true").schema(f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in stream.schema.fields)}, batch int").parquet(path)
    latest = rows.groupBy(*keys).agg(F.max_by(F.struct(*[c for c in rows.columns if c not in keys]), "batch").alias("_r"))
    return latest.select(*keys, "_r.*").drop("batch")
