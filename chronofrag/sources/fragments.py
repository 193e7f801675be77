"""Range fragments of temporal relations: bounds, partition ids, statistics, files."""

from __future__ import annotations

import bisect
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType


#: So that what has a row for each partition (at most five numbers) stays small enough to broadcast.
MOST_PARTITIONS = 1_000_000


@dataclass(frozen=True)
class Bounds:
    """Partitions [starts[i], starts[i + 1]); the last one is closed at ``now``."""

    starts: tuple[int, ...]
    now: int
    width: int | None = None

    def __post_init__(self) -> None:
        if not self.starts or self.starts[0] != 0 or list(self.starts) != sorted(set(self.starts)):
            raise ValueError("starts must rise from 0")
        if len(self.starts) > MOST_PARTITIONS:
            raise ValueError(f"{len(self.starts)} partitions; tables with a row for each are broadcast, so {MOST_PARTITIONS} are the most")

    @property
    def n(self) -> int:
        return len(self.starts)

    def pid(self, tick: int) -> int:
        return bisect.bisect_right(self.starts, tick) - 1

    def pids(self, interval: tuple[int, int] | None) -> range:
        """Partitions that meet a half-open interval."""
        if interval is None or interval[1] <= 0:
            return range(0)
        return range(self.pid(max(interval[0], 0)), self.pid(interval[1] - 1) + 1)

    def column(self, tick: Column) -> Column:
        """The partition of a tick: arithmetic, a balanced decision tree, or a lookup in Arrow batches."""
        if self.width:
            return F.least(F.floor(tick / F.lit(self.width)), F.lit(self.n - 1)).cast("int")
        if self.n <= 256:
            return self._tree(tick, 0, self.n)
        return self.lookup(tick)

    def _tree(self, tick: Column, low: int, high: int) -> Column:
        if high - low == 1:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(tick < self.starts[mid], self._tree(tick, low, mid)).otherwise(self._tree(tick, mid, high))

    def lookup(self, tick: Column) -> Column:
        starts = np.array(self.starts)

        def find(x: pa.Array) -> pa.Array:
            return pa.array((np.searchsorted(starts, x.to_numpy(zero_copy_only=False), "right") - 1).astype(np.int32))

        return F.arrow_udf(find, IntegerType())(tick)

    def assign(self, workers: int) -> list[int]:
        """Worker of each partition, dealt out in turn."""
        if workers > self.n:
            raise ValueError(f"{self.n} partitions can't occupy {workers} workers")
        return [i % workers for i in range(self.n)]


def equal_width(n: int, now: int) -> Bounds:
    width = -(-now // n)
    return Bounds(tuple(range(0, now, width)), now, width)


def explicit(starts, now: int) -> Bounds:
    return Bounds(tuple(starts), now)


def equal_depth(rel: DataFrame, n: int, now: int, part: str = "ts", grid: int = 1) -> Bounds:
    """Quantiles of the partitioning timestamp, on a grid of ``grid`` ticks; n values reach the driver."""
    cuts = rel.select(F.percentile_approx(part, [i / n for i in range(1, n)], 10_000).alias("q")).first()["q"] or []
    return Bounds(tuple(sorted({0, *(c // grid * grid for c in cuts if 0 < c // grid * grid < now)})), now)


def make_bounds(rel: DataFrame, n: int, now: int, method: str = "width", **kw) -> Bounds:
    return equal_width(n, now) if method == "width" else equal_depth(rel, n, now, **kw)


def homogeneous(bounds: dict[str, Bounds]) -> bool:
    return len({b.starts for b in bounds.values()}) == 1


def refuse_columns(rel: DataFrame, *names: str) -> None:
    """Nothing of a relation's own is overwritten."""
    if taken := {c.lower() for c in rel.columns} & set(names):
        raise ValueError(f"the relation has columns {sorted(taken)} of its own; rename them")


def fragment(rel: DataFrame, bounds: Bounds, by: str = "ts") -> DataFrame:
    """``rel`` with the partition of its ``by`` timestamp as ``pid``."""
    refuse_columns(rel, "pid")
    return rel.withColumn("pid", bounds.column(F.col(by)))


def fragment_stats(fragments: DataFrame) -> DataFrame:
    """A row for each non-empty fragment; as many as partitions, at any size."""
    return fragments.groupBy("pid").agg(
        F.min("ts").alias("ts_min"), F.max("ts").alias("ts_max"), F.min("te").alias("te_min"), F.max("te").alias("te_max"), F.count(F.lit(1)).alias("n")
    )


def write_fragments(rel: DataFrame, path: str, bounds: Bounds, by: str = "ts") -> None:
    """One directory for each partition, sorted by time inside, for pruning by pid and by row group."""
    rows = fragment(rel, bounds, by).repartition("pid").sortWithinPartitions("pid", by)
    rows.write.partitionBy("pid").mode("overwrite").parquet(path)


def read_fragments(spark: SparkSession, path: str, pids=None) -> DataFrame:
    rows = spark.read.parquet(path)
    return rows if pids is None else rows.where(F.col("pid").isin(list(pids)))


def split_current(rel: DataFrame, now: int) -> tuple[DataFrame, DataFrame]:
    """(current, history): rows that are still open, and the rest."""
    return rel.where(F.col("te") == now), rel.where(F.col("te") < now)


def heterogeneous(stored: DataFrame, common: Bounds, by: str = "ts") -> DataFrame:
    """Fragments of an operand's own partition function, ranged anew to the common one."""
    return fragment(stored.drop("pid"), common, by)
