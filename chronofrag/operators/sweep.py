"""Stream processors: joins and aggregates over ordered tuples with bounded state, and checkpoints."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.predicates import ZERO, Conj, Diff, Equal, column_name, quoted
from ..sources.fragments import Bounds
from ..sources.relations import TemporalRelation
from .execute import Rels, now_of, plan_join, temporal_join
from .replicate import qualified, state_info


@dataclass
class StreamProcessor:
    """Ordered inputs in, ordered output out; ``step(state, item)`` returns what is emitted.

    ``peak`` is the largest state seen, in tuples.
    """

    step: Callable[[list, tuple], Iterable]
    peak: int = 0

    def run(self, items: Iterable[tuple]) -> Iterator:
        state: list = []
        for item in items:
            yield from self.step(state, item)
            self.peak = max(self.peak, len(state))


def intersecting(tagged: Iterable[tuple[int, int, int, int]]) -> Iterator[tuple[int, int]]:
    """From (ts, side, te, number) ordered by ts: pairs of numbers (side 0, side 1) whose spans share a point."""

    def step(state: list, item: tuple):
        ts, side, te, number = item
        state[:] = [x for x in state if x[2] > ts]
        found = [(x[3], number) if side else (number, x[3]) for x in state if x[1] != side]
        state.append(item)
        return found

    return StreamProcessor(step).run(tagged)


def _swept(x: pd.DataFrame, y: pd.DataFrame, a: str, b: str, most: int = 500_000) -> Iterator[pd.DataFrame]:
    """Intersecting pairs of two frames, about ``most`` at a time; the inner side is cut by binary search, never all pairs."""
    x, y = x.sort_values(f"{a}_ts", kind="stable"), y.sort_values(f"{b}_ts", kind="stable")
    # each result is found from the tuple that starts first (ties: x)
    for p, q, ps, pe, qs, side in ((x, y, f"{a}_ts", f"{a}_te", f"{b}_ts", "left"), (y, x, f"{b}_ts", f"{b}_te", f"{a}_ts", "right")):
        starts = q[qs].to_numpy()
        low = np.searchsorted(starts, p[ps].to_numpy(), side)
        many = np.maximum(np.searchsorted(starts, p[pe].to_numpy(), "left") - low, 0)
        done = np.cumsum(many)
        at = 0
        while at < len(p):
            end = max(at + 1, int(np.searchsorted(done, (done[at - 1] if at else 0) + most, "right")))
            some = many[at:end]
            i = np.repeat(np.arange(at, end), some)
            j = np.arange(some.sum()) - np.repeat(np.cumsum(some) - some, some) + np.repeat(low[at:end], some)
            left, right = (p.iloc[i], q.iloc[j]) if p is x else (q.iloc[j], p.iloc[i])
            yield pd.concat([left.reset_index(drop=True), right.reset_index(drop=True)], axis=1)
            at = end


def _meets(rows: pd.DataFrame, conj: Conj) -> np.ndarray:
    """Which pairs meet the time atoms and the equalities; the rest of the condition is left to the plan."""
    at = lambda k: 0 if k == ZERO else rows[column_name(*k)].to_numpy()
    tests = [at(d.u) - at(d.v) <= d.c for d in conj.kind(Diff)] + [at((e.a, e.x)) == at((e.b, e.y)) for e in conj.kind(Equal)]
    return reduce(lambda p, q: p & q, tests, np.ones(len(rows), bool))


def sweep_join(rels: Rels, conj: Conj, bounds: Bounds | None, on: list[Equal] = (), **options) -> DataFrame:
    """A two-way join by a sweep inside each (partition, key) group; without bounds one group is the whole.

    For groups that fit a worker: with an equality every group is one key in
    one partition. The condition must make the lifespans share a point.
    """
    (a, x), (b, y) = rels.items()
    plan = plan_join(rels, conj, bounds, n=1, **options) if bounds is None else plan_join(rels, conj, bounds, **options)
    pieces = {}
    for alias in rels:
        rows = plan.fragment_of(alias).drop("foreign")
        keys = [F.col(quoted(column_name(alias, e.x if e.a == alias else e.y))).alias(f"key{i}") for i, e in enumerate(on)]
        pieces[alias] = rows.select("*", *keys)
    names = ["pid", *[f"key{i}" for i in range(len(on))]]
    keep = [c for p in pieces.values() for c in p.columns if c not in names]
    kinds = {f.name: f.dataType for p in pieces.values() for f in p.schema.fields} | {"pid": pieces[a].schema["pid"].dataType}

    def sweep(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        """Pairs are made in pieces and kept only if they meet the condition."""
        kept = [piece.loc[_meets(piece, conj), ["pid", *keep]] for piece in _swept(left, right.drop(columns=names), a, b)]
        return pd.concat(kept, ignore_index=True) if kept else left.merge(right, on=names).iloc[:0][["pid", *keep]]

    schema = ", ".join(f"`{c}` {kinds[c].simpleString()}" for c in ["pid", *keep])
    left, right = pieces[a].groupBy(*names), pieces[b].groupBy(*names)
    out = left.cogroup(right).applyInPandas(sweep, schema).where(conj.to_column())
    latest = F.greatest(F.col(f"{a}_ts"), F.col(f"{b}_ts"))
    return (out if plan.reduction.dropped else out.where(plan.bounds.column(latest) == F.col("pid"))).drop("pid")


def merge_join(x: DataFrame, y: DataFrame, key: str) -> DataFrame:
    """Two inputs sorted by a key, one tuple of each as state."""
    return x.join(y.hint("merge"), key)


def unsorted_join(rels: Rels, conj: Conj, how: str = "hold") -> DataFrame:
    """An unsorted operand is held whole ('hold', if it's small) or read again ('reread')."""
    from .baselines import full_replication, nested_loop

    return full_replication(rels, conj, list(rels)[1]) if how == "hold" else nested_loop(rels, conj)


def deltas(rel: TemporalRelation, weight: str = "1") -> DataFrame:
    """tick, d: how many (or how much weight) more are alive from that tick on."""
    up = rel.df.select(F.col("ts").alias("tick"), F.expr(weight).alias("d"))
    down = rel.df.select(F.col("te").alias("tick"), (-F.expr(weight)).alias("d"))
    return up.union(down).groupBy("tick").agg(F.sum("d").alias("d"))


def running(changes: DataFrame, bounds: Bounds) -> DataFrame:
    """tick, active: a running sum without a global sort.

    Sums of each partition, a prefix over these few rows, then a window inside
    each partition.
    """
    rows = changes.withColumn("pid", bounds.column(F.col("tick")))
    few = rows.groupBy("pid").agg(F.sum("d").alias("s"))
    before = Window.orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)  # as many rows as partitions
    base = few.select("pid", F.coalesce(F.sum("s").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("pid").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    return rows.join(F.broadcast(base), "pid").select("tick", (F.col("base") + F.sum("d").over(inside)).alias("active"))


def active_series(rel: TemporalRelation, bounds: Bounds) -> DataFrame:
    """Tuples alive from each tick at which that number changes (or is counted anew)."""
    return running(deltas(rel), bounds)


def active_count(rel: TemporalRelation, at: int) -> DataFrame:
    return rel.df.where((F.col("ts") <= at) & (F.col("te") > at)).agg(F.count(F.lit(1)).alias("active"))


def active_at_boundaries(rel: TemporalRelation, bounds: Bounds) -> DataFrame:
    """Tuples that each boundary finds alive (closed): ±1 at the first and after the last one reached."""
    first, last = bounds.column(F.col("ts")) + 1, bounds.column(F.col("te"))
    rows = rel.df.select(first.alias("a"), last.alias("b")).where("a <= b")
    steps = rows.select(F.col("a").alias("pid"), F.lit(1).alias("d")).union(rows.select((F.col("b") + 1).alias("pid"), F.lit(-1).alias("d")))
    few = steps.groupBy("pid").agg(F.sum("d").alias("d"))
    upto = Window.orderBy("pid").rowsBetween(Window.unboundedPreceding, 0)
    return few.select("pid", F.sum("d").over(upto).cast("bigint").alias("copies")).where("copies > 0")


def time_weighted_mean(rel: TemporalRelation, value: str, key: list[str] = ()) -> DataFrame:
    span = F.col("te") - F.col("ts")
    return rel.df.groupBy(*key).agg((F.sum(F.col(value) * span) / F.sum(span)).alias("mean"))


def workspace_profile(rel: TemporalRelation, bounds: Bounds) -> DataFrame:
    """State a sweep ordered by start holds: tuples alive at each tick."""
    return active_series(rel, bounds)


def workspace_peak(rel: TemporalRelation, bounds: Bounds) -> DataFrame:
    return workspace_profile(rel, bounds).agg(F.max("active").cast("bigint").alias("peak"))


@dataclass(frozen=True)
class Checkpoint:
    """A query's state at tick ``at``: per operand the tuples alive there that a later result may need, and
    the pointer into its stream, that is the start from which it has not been read yet."""

    at: int
    state: dict[str, DataFrame]
    pointers: dict[str, int]


def _alive(rows: dict[str, DataFrame], rels: Rels, conj: Conj, t: int) -> Checkpoint:
    plan = plan_join(rels, conj, n=1)
    alive = {a: qualified(df, plan.predicates[a]).where((F.col("ts") < t) & (F.col("te") >= t)) for a, df in rows.items()}
    return Checkpoint(t, alive, dict.fromkeys(rels, t))


def checkpoint_at(rels: Rels, conj: Conj, t: int) -> Checkpoint:
    return _alive({a: r.df for a, r in rels.items()}, rels, conj, t)


def _read_on(check: Checkpoint, rels: Rels, end: int) -> dict[str, DataFrame]:
    """The state and the tuples from the pointers up to ``end``; the bounds reach the scan as filters."""
    return {a: check.state[a].select(*r.columns).union(r.df.where((F.col("ts") >= check.pointers[a]) & (F.col("ts") < end))) for a, r in rels.items()}


def advance(check: Checkpoint, rels: Rels, conj: Conj, t: int) -> Checkpoint:
    """The checkpoint at a later tick, from this one and the tuples in between only."""
    if t < check.at:
        raise ValueError(f"{t} is before the checkpoint at {check.at}")
    return _alive(_read_on(check, rels, t), rels, conj, t)


def save_checkpoint(check: Checkpoint, path: str) -> str:
    """State as Parquet, a folder for each operand; the pointers are written last, so a checkpoint with pointers is whole."""
    spark = next(iter(check.state.values())).sparkSession
    for a, rows in check.state.items():
        rows.write.mode("overwrite").parquet(f"{path}/state/{a}")
    pointers = spark.createDataFrame([(check.at, a, p) for a, p in check.pointers.items()], "at bigint, alias string, pointer bigint")
    pointers.coalesce(1).write.mode("overwrite").json(f"{path}/pointers")
    return path


def load_checkpoint(spark: SparkSession, path: str) -> Checkpoint:
    """Read again; one row for each operand reaches the driver."""
    rows = spark.read.schema("at bigint, alias string, pointer bigint").json(f"{path}/pointers").collect()
    return Checkpoint(rows[0]["at"], {r["alias"]: spark.read.parquet(f"{path}/state/{r['alias']}") for r in rows}, {r["alias"]: r["pointer"] for r in rows})


def run_until(rels: Rels, conj: Conj, t: int) -> DataFrame:
    """Results whose last tuple starts before t."""
    early = {a: replace(r, df=r.df.where(F.col("ts") < t)) for a, r in rels.items()}
    return temporal_join(early, conj)


def resume(check: Checkpoint, rels: Rels, conj: Conj, upto: int | None = None) -> DataFrame:
    """Results from the checkpoint on: a function of its state and of later tuples only."""
    end = now_of(rels) if upto is None else upto
    both = {a: replace(rels[a], df=df) for a, df in _read_on(check, rels, end).items()}
    out = temporal_join(both, conj)
    return out.where(F.greatest(*[F.col(f"{a}_ts") for a in rels]) >= check.at)


def boundary_checkpoints(rels: Rels, conj: Conj, bounds: Bounds) -> dict[str, DataFrame]:
    """All partitions' checkpoints at once: the state information of every boundary."""
    plan = plan_join(rels, conj, bounds)
    return {a: state_info(r.df, bounds, "ts", plan.predicates[a]) for a, r in rels.items()}


