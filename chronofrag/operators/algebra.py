"""Temporal join operators as conditions; their class and asymmetry are derived, never stated."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.predicates import Atom, Conj, Equal, times
from ..sources.relations import TemporalRelation
from .execute import Rels, temporal_join

X, Y = times("x"), times("y")


def _on(on) -> list[Equal]:
    return [Equal("x", c, "y", d) for c, d in (on or [])]


def contain(x: str = "x", y: str = "y") -> tuple[Atom, ...]:
    a, b = times(x), times(y)
    return (*(a.ts < b.ts), *(b.te < a.te))


def overlap(x: str = "x", y: str = "y") -> tuple[Atom, ...]:
    a, b = times(x), times(y)
    return (*(a.ts < b.ts), *(b.ts < a.te), *(a.te < b.te))


def intersect(x: str = "x", y: str = "y") -> tuple[Atom, ...]:
    a, b = times(x), times(y)
    return (*(a.ts < b.te), *(b.ts < a.te))


#: The thirteen basic relations of x to y.
BASIC = {
    "before": (X.te < Y.ts), "after": (Y.te < X.ts), "meets": (X.te == Y.ts), "met_by": (Y.te == X.ts),
    "overlaps": overlap(), "overlapped_by": overlap("y", "x"), "during": contain("y", "x"), "contains": contain(),
    "starts": (*(X.ts == Y.ts), *(X.te < Y.te)), "started_by": (*(X.ts == Y.ts), *(Y.te < X.te)),
    "finishes": (*(X.te == Y.te), *(Y.ts < X.ts)), "finished_by": (*(X.te == Y.te), *(X.ts < Y.ts)),
    "equals": (*(X.ts == Y.ts), *(X.te == Y.te)),
}


def _join(x: TemporalRelation, y: TemporalRelation, atoms, on, where, kw) -> DataFrame:
    return temporal_join({"x": x, "y": y}, Conj.of(atoms, _on(on), where or ()), **kw)


def contain_join(x, y, on=None, where=None, **kw) -> DataFrame:
    """y lies strictly inside x."""
    return _join(x, y, contain(), on, where, kw)


def overlap_join(x, y, on=None, where=None, **kw) -> DataFrame:
    """x starts first, they share a point, x ends first."""
    return _join(x, y, overlap(), on, where, kw)


def intersect_join(x, y, on=None, where=None, **kw) -> DataFrame:
    return _join(x, y, intersect(), on, where, kw)


def meet_join(x, y, on=None, where=None, by: str = "equality", **kw) -> DataFrame:
    """x ends where y starts: an equality on ticks, or fragments for comparison."""
    return _join(x, y, BASIC["meets"], on, where, {"strategy": "theta"} | kw if by == "equality" else kw)


def equal_start_join(x, y, on=None, where=None, by: str = "equality", **kw) -> DataFrame:
    return _join(x, y, (X.ts == Y.ts), on, where, {"strategy": "theta"} | kw if by == "equality" else kw)


def equal_end_join(x, y, on=None, where=None, by: str = "equality", **kw) -> DataFrame:
    return _join(x, y, (X.te == Y.te), on, where, {"strategy": "theta"} | kw if by == "equality" else kw)


def natural_time_join(x, y, on, **kw) -> DataFrame:
    """Equal values and a shared point; the lifespan of a result is the shared part."""
    return _join(x, y, intersect(), on, None, kw | {"lifespan": True})


def intersection_join(x, y, where=None, **kw) -> DataFrame:
    return _join(x, y, intersect(), None, where, kw | {"lifespan": True})


def algebra_join(x, y, relation: str, on=None, where=None, **kw) -> DataFrame:
    return _join(x, y, BASIC[relation], on, where, kw)


def clique(names: list[str]) -> tuple[Atom, ...]:
    return tuple(a for p in combinations(names, 2) for a in intersect(*p))


def common_point_join(rels: Rels, on: list[Equal], where=(), **kw) -> DataFrame:
    """m operands of which every pair shares a point (so all share one)."""
    return temporal_join(rels, Conj.of(clique(list(rels)), on, where), **kw)


def pattern(rels: Rels, shape: str = "same_time", on=(), where=(), **kw) -> DataFrame:
    """Events that all share a time ('same_time') or each overlap the next ('chain')."""
    names = list(rels)
    atoms = clique(names) if shape == "same_time" else tuple(a for p in zip(names, names[1:], strict=False) for a in intersect(*p))
    return temporal_join(rels, Conj.of(atoms, on, where), **kw)


def snapshot(rel: TemporalRelation, t: int) -> DataFrame:
    """Rows alive at tick t."""
    return rel.df.where((F.col("ts") <= t) & (F.col("te") > t))


def _at(names, t: int) -> list[Atom]:
    return [a for n in names for a in (*(times(n).ts <= t), *(times(n).te > t))]


def snapshot_join(rels: Rels, t: int, on=(), **kw) -> DataFrame:
    """The condition makes one partition take part."""
    return temporal_join(rels, Conj.of(clique(list(rels)), _at(rels, t), on), **kw)


def during(rel: TemporalRelation, a: int, b: int, mode: str = "any") -> DataFrame:
    """Rows alive at some ('any') or every ('throughout') tick of [a, b)."""
    if mode == "throughout":
        return rel.df.where((F.col("ts") <= a) & (F.col("te") >= b))
    return rel.df.where((F.col("ts") < b) & (F.col("te") > a))


def interval_join(rels: Rels, a: int, b: int, on=(), **kw) -> DataFrame:
    """Combinations that share a point and are each alive in [a, b)."""
    alive = [x for n in rels for x in (*(times(n).ts < b), *(times(n).te > a))]
    return temporal_join(rels, Conj.of(clique(list(rels)), alive, on), **kw)


