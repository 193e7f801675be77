"""The streaming outer join without an end: what the last watermark leaves in the state is all that is missing."""

from pyspark.sql import functions as F

from chronofrag.streaming import events as S
from tests.conftest import SMALL

HOUR = 3_600_000_000


def test_left_outer_gives_all_that_the_watermark_has_passed(spark, duck, tmp_path):
    events = S.stream_events(spark, SMALL)
    x, y = (events.where(F.col("event_type") == t) for t in ("purchase", "error"))
    got = {(r["x_id"], r["y_id"]) for r in S.collected(S.stream_temporal_join(x, y, how="leftOuter"), str(tmp_path / "ck")).collect()}
    us = "epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')"
    rows = duck.execute(
        f"""WITH e AS (SELECT event_id, user_id, event_type AS t, {us} AS us FROM events), x AS (SELECT * FROM e WHERE t = 'purchase'), y AS (SELECT * FROM e WHERE t = 'error')
        SELECT x.event_id, y.event_id, y.event_id IS NULL AND x.us + {6 * HOUR} >= least((SELECT max(us) FROM x), (SELECT max(us) FROM y)) - {HOUR} AS held
        FROM x LEFT JOIN y ON x.user_id = y.user_id AND y.us BETWEEN x.us AND x.us + {6 * HOUR}"""
    ).fetchall()
    assert got == {(a, b) for a, b, held in rows if not held}
    assert any(held for *_, held in rows)
