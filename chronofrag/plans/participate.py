"""Which partitions take part in a query: join and replication intervals."""

from __future__ import annotations

from dataclasses import dataclass

from .closure import Closure
from .reduce import Reduction

Interval = tuple[int, int] | None


def _span(low: int, high: int) -> Interval:
    return (low, high) if low < high else None


@dataclass(frozen=True)
class Participation:
    join: Interval
    replication: dict[str, Interval]

    def join_pids(self, bounds) -> range:
        return bounds.pids(self.join)

    def replication_pids(self, alias: str, bounds) -> range:
        return bounds.pids(self.replication[alias])


def participation(closure: Closure, layout: dict[str, str], reduction: Reduction) -> Participation:
    """Half-open intervals on the partitioning timestamps.

    The join interval bounds the timestamp that decides a result's partition;
    an operand's replication interval bounds its own partitioning timestamp
    where it can have tuples that another partition needs.
    """
    names = closure.aliases
    if not closure.sat:
        return Participation(None, dict.fromkeys(names))
    s0 = {a: closure.lower(a, "ts") for a in names}
    s1 = {a: closure.upper(a, "ts") + 1 for a in names}
    e0 = {a: closure.lower(a, "te") for a in names}
    e1 = {a: closure.upper(a, "te") + 1 for a in names}
    gone = reduction.dropped
    if reduction.owner == "ts":
        last = min(s1[a] for a in gone) if gone else max(s1.values())
        join = _span(max(s0.values()), min(last, min(e1.values())))
    else:
        first = max(e0[a] for a in gone) if gone else max(e0.values()) if len(names) == 1 else min(e0.values())
        join = _span(max(first, max(s0.values())), min(e1.values()))
    if join is None:
        return Participation(None, dict.fromkeys(names))
    spans: dict[str, Interval] = {}
    for a in names:
        others = [b for b in names if b != a]
        if a in gone:
            spans[a] = None
        elif reduction.owner == "ts" and layout[a] == "te":
            spans[a] = _span(max(e0[a], max(s0.values())), e1[a])
        elif reduction.owner == "te" and layout[a] == "ts":
            spans[a] = _span(s0[a], min(s1[a], min(e1.values())))
        elif reduction.owner == "ts":
            limit = min(s1[b] for b in gone) if gone else max((s1[b] for b in others), default=s1[a])
            spans[a] = _span(s0[a], min(s1[a], limit))
        else:
            limit = max(e0[b] for b in gone) if gone else min((e0[b] for b in others), default=e0[a])
            spans[a] = _span(max(e0[a], limit), e1[a])
    return Participation(join, spans)
