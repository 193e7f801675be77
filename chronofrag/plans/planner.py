"""Choosing a strategy by tuples moved, and explaining the choice."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..operators.baselines import TooLarge, full_replication
from ..operators.execute import Rels, TemporalPlan, empty_join, now_of, plan_join, run_plan, theta_join
from ..plans.predicates import Diff, Equal, atom_sql, own
from ..sources.fragments import MOST_PARTITIONS, Bounds, equal_width
from .cost import Stats, needed_boundaries, predicted_copies, profile


def moved_tuples(plan: TemporalPlan, stats: dict[str, Stats], sigma: dict[str, float] | None = None, fragmented: bool = False, skew: float = 1.0) -> dict[str, float]:
    """Predicted tuples moved by each strategy that can answer the query."""
    sigma = sigma or {}
    boundaries = needed_boundaries(plan.parts, plan.bounds)
    copies = sum(predicted_copies(stats[a], sigma.get(a, 1.0), boundaries) for a in plan.rels if a not in plan.reduction.dropped)
    total = sum(s.n for s in stats.values())
    out = {"fragments": copies + (0 if fragmented else total)}
    if len(plan.rels) == 2:
        out["full_replication"] = float(min(s.n for s in stats.values()) * (plan.bounds.n - 1))
    if plan.conj.kind(Equal):
        out["surrogate_hash"] = total * skew
    names = list(plan.rels)
    for part in (("ts", "ts"), ("te", "te"), ("te", "ts"), ("ts", "te")):
        u, v = ((names[0], part[0]), (names[1], part[1])) if len(names) == 2 else (("", ""), ("", ""))
        if len(names) == 2 and plan.closure.implies(Diff(u, v, 0), Diff(v, u, 0)):
            out["time_equality"] = float(total)
    return out


def choose_strategy(plan: TemporalPlan, stats: dict[str, Stats], **kw) -> str:
    moved = moved_tuples(plan, stats, **kw)
    return min(moved, key=lambda k: (moved[k], k))


def partitions_within(budget: float, stats: Stats, sigma: float = 1.0) -> int:
    """The most partitions whose predicted overhead stays within ``budget`` copies for each tuple."""
    return max(1, int(budget / max(sigma * stats.ratio, 1e-12)) + 1)


def bounds_within(budget: float, stats: dict[str, Stats], now: int, most: int = 4096) -> Bounds:
    """Equal-width bounds with as many partitions as every operand's copy budget allows."""
    n = min(partitions_within(budget, s) for s in stats.values())
    return equal_width(max(1, min(n, most, now, MOST_PARTITIONS)), now)


#: Tuples of an operand in one partition from which on a join without a value equality splits it.
CELL_ROWS = 1_000_000


def automatic_join(rels: Rels, conj, *, budget: float = 1.0, fragmented: bool = False, skew: float = 1.0, merge: str = "owner", bounds: Bounds | None = None, **options) -> DataFrame:
    """The strategy that is predicted to move the fewest tuples, with partitions from the copy budget."""
    stats = {a: profile(r) for a, r in rels.items()}
    bounds = bounds or bounds_within(budget, stats, now_of(rels))
    if not conj.kind(Equal):
        options = {"cell_rows": CELL_ROWS} | options
    plan = plan_join(rels, conj, bounds, **options)
    if plan.parts.join is None:
        return empty_join(rels)
    choice = choose_strategy(plan, stats, fragmented=fragmented, skew=skew) if merge == "owner" else "fragments"
    if choice in ("surrogate_hash", "time_equality"):
        return theta_join(rels, conj)
    if choice == "full_replication":
        try:
            return full_replication(rels, conj, min(stats, key=lambda a: stats[a].n))
        except TooLarge:
            pass  # few tuples, but long ones
    return run_plan(plan, merge).drop("pid")


def explain_temporal(plan: TemporalPlan) -> dict:
    return {
        "class": plan.kind.name,
        "satisfiable": plan.closure.sat,
        "layout": plan.layout,
        "partitions": plan.bounds.n,
        "dropped": sorted(plan.reduction.dropped),
        "owner": plan.reduction.owner,
        "join_interval": plan.parts.join,
        "join_partitions": len(plan.parts.join_pids(plan.bounds)),
        "replication_intervals": plan.parts.replication,
        "state_predicates": {a: [atom_sql(x, own) for x in atoms] for a, atoms in plan.predicates.items()},
    }
