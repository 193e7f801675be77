"""Column predicates and measures over half-open intervals [ts, te)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def span_overlaps(a: Column, b: Column, c: Column, d: Column) -> Column:
    """[a, b) and [c, d) share a point."""
    return (a < d) & (c < b)


def span_contains(a: Column, b: Column, c: Column, d: Column) -> Column:
    """[c, d) lies strictly inside [a, b)."""
    return (a < c) & (d < b)


def span_meets(a: Column, b: Column, c: Column, d: Column) -> Column:
    return b == c


def span_before(a: Column, b: Column, c: Column, d: Column) -> Column:
    return b < c


def shared_start(a: Column, b: Column, c: Column, d: Column) -> Column:
    return F.greatest(a, c)


def shared_end(a: Column, b: Column, c: Column, d: Column) -> Column:
    return F.least(b, d)


def overlap_len(a: Column, b: Column, c: Column, d: Column) -> Column:
    return F.greatest(F.least(b, d) - F.greatest(a, c), F.lit(0).cast("bigint"))


def relation_name(a: Column, b: Column, c: Column, d: Column) -> Column:
    """Which of the thirteen basic relations [a, b) has to [c, d)."""
    return (
        F.when(b < c, "before").when(b == c, "meets").when(d < a, "after").when(d == a, "met_by")
        .when((a == c) & (b == d), "equals")
        .when((a == c) & (b < d), "starts").when(a == c, "started_by")
        .when((b == d) & (a > c), "finishes").when(b == d, "finished_by")
        .when((a > c) & (b < d), "during").when((a < c) & (b > d), "contains")
        .when(a < c, "overlaps").otherwise("overlapped_by")
    )


def touches_boundary(a: Column, b: Column, tick: Column) -> Column:
    """The closed interval reaches a partition boundary from before it."""
    return (a < tick) & (b >= tick)
