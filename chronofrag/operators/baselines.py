"""The strategies that fragment joins are compared with."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, StringType

from ..plans.predicates import Conj, Equal, column_name, quoted
from .execute import Rels, _prefixed, plan_join, run_plan

#: Bytes of values that are sent to every executor at most.
BROADCAST_BYTES = 512 << 20


class TooLarge(ValueError):
    """An operand can't be sent to all processors."""


def size_of(df: DataFrame) -> int:
    """Bytes of a relation's values: strings and binary as counted, the rest by their kind's width. One pass."""
    wide = [f.name for f in df.schema.fields if isinstance(f.dataType, (StringType, BinaryType))]
    fixed = 16 * len(df.columns)
    one = reduce(lambda a, b: a + b, [F.coalesce(F.octet_length(quoted(c)), F.lit(0)) for c in wide], F.lit(fixed))
    return df.agg(F.sum(one.cast("bigint"))).first()[0] or 0


def full_replication(rels: Rels, conj: Conj, smaller: str, most: int = BROADCAST_BYTES) -> DataFrame:
    """The smaller relation goes to all processors in full; it is counted first, and refused beyond ``most`` bytes."""
    (a, x), (b, y) = sorted(rels.items(), key=lambda r: r[0] == smaller)
    size = size_of(y.df)
    if size > most:
        raise TooLarge(f"{b} has {size} bytes of values, {most} are sent to all processors at most")
    return _prefixed(x.df, a).join(F.broadcast(_prefixed(y.df, b)), conj.to_column())


def hash_join(rels: Rels, conj: Conj, hint: str = "shuffle_hash") -> DataFrame:
    """Fragments by surrogate: an equality join with the time condition as residual."""
    (a, x), (b, y) = rels.items()
    if not conj.kind(Equal):
        raise ValueError("needs an equality")
    return _prefixed(x.df, a).join(_prefixed(y.df, b).hint(hint), conj.to_column())


def sort_merge(rels: Rels, conj: Conj) -> DataFrame:
    return hash_join(rels, conj, "merge")


def round_robin(rels: Rels, conj: Conj, n: int) -> DataFrame:
    """One operand dealt out in turn, every tuple of the other sent to all n fragments.

    The turn is a hash of the whole row, so a retried task deals alike.
    """
    (a, x), (b, y) = rels.items()
    left = _prefixed(x.df, a).withColumn("turn", F.pmod(F.xxhash64(*[quoted(column_name(a, c)) for c in x.columns]), F.lit(n)).cast("int"))
    right = _prefixed(y.df, b).withColumn("turn", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    return left.join(right, (left["turn"] == right["turn"]) & conj.to_column()).drop("turn")


def matrix_operands(rels: Rels, rows: int, columns: int) -> dict[str, DataFrame]:
    """Both operands with their cells' ``row`` and ``column``: x takes a row of cells, y a column."""
    (a, x), (b, y) = rels.items()
    salt = lambda name, df, n: F.pmod(F.xxhash64(*[quoted(column_name(name, c)) for c in df.columns]), F.lit(n)).cast("int")
    left = _prefixed(x.df, a).withColumns({"row": salt(a, x.df, rows)}).withColumn("column", F.explode(F.sequence(F.lit(0), F.lit(columns - 1))))
    right = _prefixed(y.df, b).withColumns({"column": salt(b, y.df, columns)}).withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(rows - 1))))
    return {a: left, b: right}


def matrix(rels: Rels, conj: Conj, rows: int, columns: int) -> DataFrame:
    """A grid of cells for conditions without equality: x takes a row of cells, y a column."""
    left, right = matrix_operands(rels, rows, columns).values()
    right = right.withColumnsRenamed({"row": "row2", "column": "column2"})
    on = (left["row"] == right["row2"]) & (left["column"] == right["column2"])
    return left.join(right, on & conj.to_column()).drop("row", "column", "column2", "row2")


def nested_loop(rels: Rels, conj: Conj) -> DataFrame:
    """Every pair is looked at; for small operands only."""
    (a, x), (b, y) = rels.items()
    return _prefixed(x.df, a).crossJoin(_prefixed(y.df, b)).where(conj.to_column())


def single_processor(rels: Rels, conj: Conj, on: list[Equal]) -> DataFrame:
    """One sweep over both whole relations in one task."""
    from .sweep import sweep_join

    return sweep_join(rels, conj, None, on)


def no_predicate(rels: Rels, conj: Conj, **kw) -> DataFrame:
    """Every spanning tuple is copied, useful or not."""
    return run_plan(plan_join(rels, conj, level="none", participate=False, **kw)).drop("pid")


def all_participate(rels: Rels, conj: Conj, **kw) -> DataFrame:
    return run_plan(plan_join(rels, conj, participate=False, **kw)).drop("pid")


def no_redundancy(rels: Rels, conj: Conj, **kw) -> DataFrame:
    return run_plan(plan_join(rels, conj, redundancy=False, **kw)).drop("pid")
