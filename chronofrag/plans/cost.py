"""Expected and measured numbers of copied tuples."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.fragments import Bounds
from ..sources.relations import TemporalRelation


@dataclass(frozen=True)
class Stats:
    n: int
    mean_life: float
    rel_life: int

    @property
    def rate(self) -> float:
        return self.n / self.rel_life

    @property
    def ratio(self) -> float:
        return self.mean_life / self.rel_life


def profile(rel: TemporalRelation) -> Stats:
    r = rel.df.agg(F.count(F.lit(1)).alias("n"), F.avg(F.col("te") - F.col("ts")).alias("m")).first()
    return Stats(r["n"], r["m"] or 0.0, rel.now)


def expected_active(s: Stats) -> float:
    """Tuples alive at an instant: arrival rate times mean lifespan."""
    return s.rate * s.mean_life


def expected_total(s: Stats) -> float:
    return s.rate * s.rel_life


def selectivity(rel: TemporalRelation, condition: str) -> float:
    return rel.df.agg(F.avg(F.expr(condition).cast("int"))).first()[0] or 0.0


def predicted_copies(s: Stats, sigma: float, boundaries: int) -> float:
    return sigma * boundaries * s.rate * s.mean_life


def predicted_overhead(s: Stats, sigma: float, boundaries: int) -> float:
    """Copied tuples over tuples."""
    return sigma * boundaries * s.ratio


def needed_boundaries(parts, bounds: Bounds) -> int:
    """Boundaries at which a taking-part partition needs state; nothing lies before boundary 0."""
    return len([p for p in parts.join_pids(bounds) if p > 0])


def measured_copies(rel: TemporalRelation, bounds: Bounds, conditions=()) -> DataFrame:
    """n, copies, overhead, without multiplying a row."""
    rows = reduce(lambda d, c: d.where(c), conditions, rel.df)
    moved = F.sum(bounds.column(F.col("te")) - bounds.column(F.col("ts"))).cast("bigint")
    out = rows.agg(moved.alias("copies"))
    total = rel.df.agg(F.count(F.lit(1)).alias("n"))
    return total.crossJoin(out).withColumn("overhead", F.col("copies") / F.col("n"))  # one row each


def predicted_bytes(rel: TemporalRelation, copies: float, columns: list[str]) -> float:
    """Copies times the mean size of the columns that travel."""
    size = rel.df.agg(F.avg(F.octet_length(F.concat_ws("", *columns))) + 16).first()[0] or 0.0
    return copies * size


def copy_model_error(rel: TemporalRelation, bounds: Bounds) -> float:
    s = profile(rel)
    measured = measured_copies(rel, bounds).first()["copies"]
    return measured / predicted_copies(s, 1.0, bounds.n - 1) - 1


def participation_ratio(parts, bounds: Bounds) -> dict[str, float]:
    out = {"join": len(parts.join_pids(bounds)) / bounds.n}
    return out | {a: len(parts.replication_pids(a, bounds)) / bounds.n for a in parts.replication}


def duplicate_factor(joined: DataFrame, ids: list[str]) -> float:
    """Rows before the merge over distinct results."""
    r = joined.agg(F.count(F.lit(1)).alias("n"), F.count_distinct(F.struct(*ids)).alias("d")).first()
    return r["n"] / r["d"] if r["d"] else 1.0
