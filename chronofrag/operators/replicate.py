"""The replication phase: which tuples a partition needs, and how few."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.closure import Closure
from ..plans.participate import Interval
from ..plans.predicates import ZERO, Atom, Compare, Conj, Diff, Equal, atom_column, atom_sql, own
from ..sources.fragments import Bounds, refuse_columns

#: Columns that a completed fragment has beside the relation's own.
MARKS = ("pid", "foreign")


def state_atoms(conj: Conj, alias: str, closure: Closure | None = None, level: str = "bounds") -> list[Atom]:
    """Conditions that every useful tuple of ``alias`` meets, over its own columns.

    local: the conjuncts that mention only the alias; values: constants that
    reach it through equal columns; bounds: limits of its timestamps that follow
    from the whole condition.
    """
    out: list[Atom] = list(conj.within([alias]).atoms)
    if level in ("values", "bounds"):
        out += _constants(conj, alias)
    if level == "bounds" and closure is not None:
        for part in ("ts", "te"):
            key = (alias, part)
            out += [Diff(ZERO, key, -closure.lower(alias, part)), Diff(key, ZERO, closure.upper(alias, part))]
    return list(dict.fromkeys(out))


def state_predicate(conj: Conj, alias: str, closure: Closure | None = None, level: str = "bounds") -> list[str]:
    """The same, to read."""
    return [atom_sql(a, own) for a in state_atoms(conj, alias, closure, level)]


def _constants(conj: Conj, alias: str) -> list[Atom]:
    classes: list[set[tuple[str, str]]] = []
    for e in conj.kind(Equal):
        pair = {(e.a, e.x), (e.b, e.y)}
        joined = [c for c in classes if c & pair]
        classes = [c for c in classes if not c & pair] + [set().union(pair, *joined)]
    return [
        Compare(alias, y, c.op, c.value) for c in conj.kind(Compare) for names in classes if (c.a, c.x) in names for b, y in sorted(names) if b == alias
    ]


def qualified(df: DataFrame, conditions: list[Atom | str]) -> DataFrame:
    """Rows that meet conditions over their own columns, given as atoms or as SQL."""
    for c in conditions:
        df = df.where(c if isinstance(c, str) else atom_column(c, lambda _, column: column))
    return df


def completed(
    df: DataFrame, bounds: Bounds, layout: str = "ts", copied: bool = True, clip: Interval = None, clipped: bool = False, loose: bool = False, strict: bool = False,
    ts: str = "ts", te: str = "te",
) -> DataFrame:
    """``df`` with a row for each partition that needs the tuple: ``pid``, and ``foreign`` for the copies.

    A copied operand goes to every partition that its closed lifespan meets;
    one that isn't stays in its own. ``clip`` limits the partitions to those
    that meet an interval, before any row is multiplied. ``ts`` and ``te`` name
    the timestamps; a relation that has a column of one of the added names is refused.
    """
    refuse_columns(df, *MARKS)
    start, end = F.col(ts), F.col(te)
    first, last = bounds.column(start), bounds.column(end - 1 if strict else end)
    if loose and layout == "other":
        first = bounds.column(F.greatest(start - 1, F.lit(0).cast("bigint")))
    home = last if layout == "te" and not strict else bounds.column(end) if layout == "te" else first
    low, high = (first, last) if copied else (home, home)
    home = home if layout != "other" else F.lit(-1)
    if clipped:
        span = bounds.pids(clip)
        if not len(span):
            return df.where(F.lit(False)).withColumns({"pid": F.lit(0), "foreign": F.lit(False)})
        low, high = F.greatest(low, F.lit(span[0])), F.least(high, F.lit(span[-1]))
    df = df.where(low <= high).withColumn("pid", F.explode(F.sequence(low, high)) if copied else low)
    return df.withColumn("foreign", F.col("pid") != home)


def state_info(df: DataFrame, bounds: Bounds, layout: str = "ts", conditions: list[Atom | str] = (), loose: bool = False) -> DataFrame:
    """Only the copies: tuples of other partitions that are alive at each partition's edge."""
    return completed(qualified(df, list(conditions)), bounds, layout, loose=loose).where("foreign").drop("foreign")


def prune_with_stats(state: DataFrame, stats: DataFrame, closure: Closure, alias: str, partner: str, name=own) -> DataFrame:
    """Drop copies of ``alias`` that can't match any of the partner's local tuples in that partition.

    Every implied atom between the two is tested with the partner's timestamp
    replaced by its fragment's least or largest value. Local tuples stay, and
    an empty fragment has no partner for a copy. ``stats`` has a row for each
    partition at most; ``name`` says how ``state`` calls a column of ``alias``.
    """
    ends = {c: f"stat{c.replace('_', '')}" for c in ("ts_min", "ts_max", "te_min", "te_max")}
    refuse_columns(state, *ends.values())
    joined = state.join(F.broadcast(stats.select("pid", *[F.col(c).alias(n) for c, n in ends.items()])), "pid", "left")
    may = F.col(ends["ts_min"]).isNotNull()
    for atom in closure.between(alias, partner):
        may = may & _possible(atom, alias, ends, name)
    return joined.where(~F.col("foreign") | F.coalesce(may, F.lit(False))).drop(*ends.values())


def _possible(atom: Diff, alias: str, ends: dict[str, str], name) -> Column:
    if atom.u[0] == alias:
        return F.col(name(*atom.u)) - F.col(ends[f"{atom.v[1]}_max"]) <= atom.c
    return F.col(ends[f"{atom.u[1]}_min"]) - F.col(name(*atom.v)) <= atom.c
