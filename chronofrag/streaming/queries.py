"""The streaming operators run over what is there now, with the batch answer as SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..registry import query
from ..sources import relations as R
from ..sources.tables import work_path
from . import events as S

_US = "epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')"


#: An instant far behind the events.
_END = R.EVENT_NOW + 30 * 86_400_000_000


#: The end's own windows stay open and aren't emitted.
_BEFORE = f"start < {R.EVENT_NOW}"


def _run(spark, stream):
    """In append mode into files: a row leaves the state once, when its watermark has passed."""
    return S.appended(stream, work_path(spark, "stream-rows"), work_path(spark, "stream"))


def _events(spark, sf_dir):
    """The whole stream, with an end that lets every watermark pass all of it."""
    return S.closed_by(S.stream_events(spark, sf_dir), work_path(spark, "stream-end"), _END, user_id=-1)


@query(f"SELECT ({_US}) // 3600000000 * 3600000000 AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    return _run(spark, S.tumbling(_events(spark, sf_dir))).where(_BEFORE)


@query(f"SELECT (({_US}) // 7200000000 - k) * 7200000000 AS start, count(*)::BIGINT AS n FROM events, unnest([0, 1, 2]) AS o(k) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    return _run(spark, S.sliding(_events(spark, sf_dir))).where(_BEFORE)


@query(f"""WITH e AS (SELECT user_id, {_US} AS us FROM events),
g AS (SELECT *, coalesce(us - lag(us) OVER w >= 1800000000, true)::INT AS s FROM e WINDOW w AS (PARTITION BY user_id ORDER BY us)),
r AS (SELECT *, sum(s) OVER (PARTITION BY user_id ORDER BY us) AS k FROM g)
SELECT min(us) AS ts, max(us) + 1800000000 AS te, user_id, count(*)::BIGINT AS n FROM r GROUP BY user_id, k""")
def stream_sessions(spark, sf_dir):
    return _run(spark, S.session_counts(_events(spark, sf_dir))).where("user_id >= 0")


@query(f"SELECT event_id, user_id, {_US} AS us FROM events")
def stream_dedupe(spark, sf_dir):
    events = S.stream_events(spark, sf_dir)
    return _run(spark, S.deduplicated(events.union(events)).select("event_id", "user_id", "us"))


@query(f"""WITH e AS (SELECT *, {_US} AS us FROM events) SELECT x.event_id AS x_id, y.event_id AS y_id, x.user_id AS x_user, x.us AS x_us, y.us AS y_us FROM e x JOIN e y ON x.user_id = y.user_id
WHERE x.event_type = 'purchase' AND y.event_type = 'error' AND y.us >= x.us AND y.us <= x.us + 21600000000""")
def stream_join_inner(spark, sf_dir):
    x = S.stream_events(spark, sf_dir).where("event_type = 'purchase'")
    y = S.stream_events(spark, sf_dir).where("event_type = 'error'")
    return _run(spark, S.stream_temporal_join(x, y))


@query(f"""WITH e AS (SELECT *, {_US} AS us FROM events) SELECT x.event_id AS x_id, y.event_id AS y_id, x.user_id AS x_user, x.us AS x_us, y.us AS y_us
FROM (SELECT * FROM e WHERE event_type = 'purchase') x LEFT JOIN (SELECT * FROM e WHERE event_type = 'error') y ON x.user_id = y.user_id AND y.us >= x.us AND y.us <= x.us + 21600000000""")
def stream_join_left_outer(spark, sf_dir):
    """Unmatched rows come out once the watermark has passed them; the end of both streams makes it pass all."""
    x = _events(spark, sf_dir).where(f"event_type = 'purchase' OR us = {_END}")
    y = _events(spark, sf_dir).where(f"event_type = 'error' OR us = {_END}")
    return _run(spark, S.stream_temporal_join(x, y, how="leftOuter")).where("x_id IS NOT NULL")


_LIFE = f"""WITH {R.SQL['event_hist']} SELECT x.user_id AS key, x.event_id AS x_id, y.event_id AS y_id, x.ts AS x_ts, x.te AS x_te, y.ts AS y_ts, y.te AS y_te FROM
(SELECT user_id, event_id, ts, ts + 7200000000 AS te FROM event_hist WHERE event_type = 'purchase') x JOIN
(SELECT user_id, event_id, ts, ts + 21600000000 AS te FROM event_hist WHERE event_type = 'error') y ON x.user_id = y.user_id AND x.ts < y.te AND y.ts < x.te"""


@query(_LIFE)
def stream_join_lifespans(spark, sf_dir):
    """Purchases are alive for two hours, errors for six; pairs of one user that are alive together."""
    events = S.stream_events(spark, sf_dir)

    def alive(kind: str, hours: int):
        rows = events.where(F.col("event_type") == kind)
        return rows.select("user_id", F.col("event_id").alias("id"), F.col("us").alias("ts"), (F.col("us") + hours * 3_600_000_000).alias("te"))

    return _run(spark, S.stream_lifespan_join(alive("purchase", 2), alive("error", 6), "user_id"))


@query(f"SELECT count(*)::BIGINT AS rows_in, count(*) FILTER (event_id % 2 = 1)::BIGINT AS late, count(*) FILTER (event_id % 2 = 0)::BIGINT AS kept FROM events")
def stream_late_rows(spark, sf_dir):
    """A second run brings events long before the first run's watermark: they are dropped, and counted."""
    base = work_path(spark, "stream-late")
    rows = R.load(spark, sf_dir, "events")
    ahead = F.expr("CASE WHEN event_id % 2 = 0 THEN ts + INTERVAL 60 DAYS ELSE ts END")
    late = 0
    for part in (0, 1):
        rows.withColumn("ts", ahead).where(F.col("event_id") % 2 == part).write.parquet(f"{base}/in/{part}")
        stream = S.deduplicated(S.stream_events(spark, f"{base}/in", "*/")).select("event_id", "us")
        late += S.run_into_files(stream, f"{base}/out", f"{base}/checkpoint")
    kept = spark.read.schema("event_id bigint, us bigint").parquet(f"{base}/out").agg(F.count(F.lit(1)).alias("kept"))
    return rows.agg(F.count(F.lit(1)).alias("rows_in")).select("rows_in", F.lit(late).cast("bigint").alias("late")).crossJoin(kept)  # one row each


@query(f"WITH {R.SQL['event_hist']} SELECT user_id, event_id, event_type, ts, te FROM event_hist WHERE te < 2592000000000")
def stream_close_versions(spark, sf_dir):
    return _run(spark, S.close_versions(S.stream_events(spark, sf_dir)))


@query(f"SELECT event_id, ({_US}) // 86400000000 AS day, value FROM events")
def stream_upsert(spark, sf_dir):
    rows = S.stream_events(spark, sf_dir).select("event_id", F.expr("us div 86400000000").alias("day"), "value")
    return S.upsert_fragments(rows, work_path(spark, "upsert"), work_path(spark, "stream"), ["event_id"])
