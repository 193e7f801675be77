"""From dates and timestamps to whole ticks and back."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

DAY_ORIGIN, EVENT_ORIGIN = "1995-01-01", "2024-01-01"


@dataclass(frozen=True)
class Granularity:
    """unit: day, month or us; origin: the date of tick 0."""

    unit: str
    origin: str

    def to_tick(self, at: Column) -> Column:
        if self.unit == "day":
            return F.datediff(at.cast("date"), F.lit(self.origin).cast("date")).cast("bigint")
        if self.unit == "month":
            return month_tick(at) - month_tick(F.lit(self.origin).cast("date"))
        start = F.lit(self.origin).cast("timestamp_ntz")
        return F.timestamp_diff("MICROSECOND", start, at.cast("timestamp_ntz")).cast("bigint")

    def from_tick(self, tick: Column) -> Column:
        if self.unit == "day":
            return F.date_add(F.lit(self.origin).cast("date"), tick.cast("int"))
        if self.unit == "month":
            return F.add_months(F.lit(self.origin).cast("date"), tick.cast("int"))
        return F.timestamp_add("MICROSECOND", tick, F.lit(self.origin).cast("timestamp_ntz"))


def month_tick(at: Column) -> Column:
    """Consecutive months as consecutive whole numbers."""
    return (F.year(at) * 12 + F.month(at) - 1).cast("bigint")


DAYS = Granularity("day", DAY_ORIGIN)
MICROS = Granularity("us", EVENT_ORIGIN)
