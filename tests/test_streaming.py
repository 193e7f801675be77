"""Streams run in pieces and restarted give the batch answer."""

from pyspark.sql import functions as F

from chronofrag.sources import relations as R
from chronofrag.streaming import events as S
from tests.conftest import SMALL


def test_restart_takes_only_new_files(spark, tmp_path):
    rows = spark.read.parquet(f"{SMALL}/events.parquet").orderBy("ts")
    files = tmp_path / "in"
    half = rows.where("event_id % 2 = 0")
    half.coalesce(1).write.parquet(str(files / "a"))
    run = lambda: S.appended(S.stream_events(spark, str(files), "*/").select("event_id", "us"), str(tmp_path / "out"), str(tmp_path / "ck"))
    assert run().count() == half.count()
    rows.where("event_id % 2 = 1").coalesce(1).write.parquet(str(files / "b"))
    assert run().count() == rows.count() == run().count()


def test_versions_close_across_batches(spark, tmp_path):
    rows = spark.read.parquet(f"{SMALL}/events.parquet")
    cut = rows.select(F.expr("percentile(cast(event_id AS double), 0.5)")).first()[0]
    for k, part in enumerate(("event_id <= ", "event_id > ")):
        rows.where(f"{part} {cut}").coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    stream = S.close_versions(S.stream_events(spark, str(tmp_path / "in"), "*/", per_trigger=1))
    got = {tuple(r) for r in S.collected(stream, str(tmp_path / "ck")).collect()}
    past = R.event_hist(spark, SMALL).df.where(F.col("te") < R.EVENT_NOW).select("user_id", "event_id", "event_type", "ts", "te")
    assert got == {tuple(r) for r in past.collect()}


def test_late_rows_are_dropped(spark, tmp_path):
    rows = spark.read.parquet(f"{SMALL}/events.parquet")
    late, early = "ts < '2024-01-05'", "ts >= '2024-01-05'"
    rows.where(early).coalesce(1).write.parquet(str(tmp_path / "in/0"))
    stream = S.deduplicated(S.stream_events(spark, str(tmp_path / "in"), "*/")).select("event_id", "us")
    S.appended(stream, str(tmp_path / "out"), str(tmp_path / "ck"))
    rows.where(late).coalesce(1).write.parquet(str(tmp_path / "in/1"))
    out = S.appended(stream, str(tmp_path / "out"), str(tmp_path / "ck"))
    assert out.count() == rows.where(early).count()


def test_lifespans_meet_across_batches(spark, tmp_path):
    hour = 3_600_000_000
    rows = [(i, i % 3, i * hour // 2, i * hour // 2 + (1 + i % 7) * hour, i % 2) for i in range(80)]
    schema = "id bigint, user bigint, ts bigint, te bigint, side int"
    for k in range(4):
        spark.createDataFrame(rows[20 * k : 20 * k + 20], schema).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
        both = spark.readStream.schema(schema).parquet(str(tmp_path / "in/*/"))
        x, y = both.where("side = 0"), both.where("side = 1")
        out = S.appended(S.stream_lifespan_join(x, y, "user"), str(tmp_path / "out"), str(tmp_path / "ck"))
    expected = sorted((p[0], q[0]) for p in rows for q in rows if p[4] == 0 and q[4] == 1 and p[1] == q[1] and p[2] < q[3] and q[2] < p[3])
    assert sorted((r["x_id"], r["y_id"]) for r in out.collect()) == expected and expected


def test_late_rows_are_counted(spark, tmp_path):
    rows = spark.read.parquet(f"{SMALL}/events.parquet")
    count = []
    for k, part in enumerate(("ts >= '2024-01-05'", "ts < '2024-01-03'")):
        rows.where(part).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
        stream = S.deduplicated(S.stream_events(spark, str(tmp_path / "in"), "*/")).select("event_id", "us")
        count.append(S.run_into_files(stream, str(tmp_path / "out"), str(tmp_path / "ck")))
    assert count == [0, rows.where("ts < '2024-01-03'").count()]
