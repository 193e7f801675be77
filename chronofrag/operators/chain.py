"""Joins whose operands overlap in a chain, and relations with many open or long tuples."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.classify import touching
from ..plans.closure import close
from ..plans.predicates import ZERO, Compare, Conj, Diff, Equal, Residual, column_name, filled, quoted
from ..sources.fragments import Bounds, equal_width, split_current
from ..sources.relations import TemporalRelation
from .execute import Rels, _prefixed, clear_names, empty_join, fresh_names, now_of, plan_join, run_plan, temporal_join


def chain_order(rels: Rels, conj: Conj) -> list[tuple[str, str | None]]:
    """(operand, the earlier one it must touch): each step follows an edge of the join graph, equalities first."""
    closure = close(conj, rels, now_of(rels))
    left, order = list(rels), []
    while left:
        edges = [(b, a) for b in left for a, _ in order if touching(closure, a, b)]
        keyed = [(b, a) for b, a in edges if any(e.aliases() == {a, b} for e in conj.kind(Equal))]
        step = (keyed or edges or [(left[0], None)])[0]
        if order and step[1] is None:
            raise ValueError("the join graph isn't connected")
        order.append(step)
        left.remove(step[0])
    return order


def chain_join(rels: Rels, conj: Conj, bounds: Bounds | None = None, n: int = 15, layout: dict[str, str] | None = None, **options) -> DataFrame:
    """Contract the join graph edge by edge.

    A step joins what is there with one more operand by fragments of the edge's
    own two lifespans: the earlier operand's timestamps stand for the whole
    intermediate row, and so does its layout. All atoms are applied as soon as
    their operands are there. ``options`` are those of ``plan_join``, for every step.
    """
    clear_names(rels)
    now = now_of(rels)
    bounds = bounds or equal_width(n, now)
    layout = layout or {}
    order = chain_order(rels, conj)
    held = fresh_names(rels, "l")[0]
    first = order[0][0]
    done = [first]
    out = _prefixed(rels[first].df, first)
    for alias, anchor in order[1:]:
        ids = tuple(column_name(a, c) for a in done for c in rels[a].row_id)
        whole = out.withColumns({"ts": F.col(column_name(anchor, "ts")), "te": F.col(column_name(anchor, "te"))})
        pair = {held: TemporalRelation(whole, ids, now), alias: rels[alias]}
        known = conj.within([*done, alias]).without(*conj.within(done).atoms)
        renamed = Conj(tuple(_moved(a, set(done), anchor, held) for a in known.atoms))
        plan = plan_join(pair, renamed, bounds, {held: layout.get(anchor, "ts"), alias: layout.get(alias, "ts")}, **({"level": "local"} | options))
        joined = empty_join(pair) if plan.parts.join is None else run_plan(plan).drop("pid")
        done.append(alias)
        own = [F.col(quoted(column_name(alias, c))) for c in rels[alias].columns]
        out = joined.select(*[F.col(quoted(column_name(held, c))).alias(c) for c in out.columns], *own)
        out = out.where(conj.within(done).to_column())
    return out


def _moved(atom, done: set[str], anchor: str, held: str):
    """An atom over the intermediate operand ``held`` in place of the ones it has."""

    def place(alias: str, name: str) -> tuple[str, str]:
        return (held, column_name(alias, name)) if alias in done else (alias, name)

    def over(aliases) -> tuple[str, ...]:
        return tuple(sorted({held if x in done else x for x in aliases}))

    if isinstance(atom, Diff):
        if {k[0] for k in (atom.u, atom.v) if k[0] in done} <= {anchor}:
            u, v = ((held, k[1]) if k[0] in done else k for k in (atom.u, atom.v))
            return Diff(u, v, atom.c)
        u, v = ("0" if k == ZERO else _hole(*place(*k)) for k in (atom.u, atom.v))
        return Residual(f"{u} - {v} <= {atom.c}", over(atom.aliases()))
    if isinstance(atom, Equal):
        return Equal(*place(atom.a, atom.x), *place(atom.b, atom.y))
    if isinstance(atom, Compare):
        return Compare(*place(atom.a, atom.x), atom.op, atom.value)
    return Residual(filled(atom, lambda a, c: _hole(*place(a, c))), over(atom.over))


def _hole(alias: str, name: str) -> str:
    return "{" + alias + "}." + quoted(name)


def hybrid_join(rels: Rels, conj: Conj, split: list[str], **options) -> DataFrame:
    """Current and past tuples of ``split`` are joined apart: open tuples are never copied to every partition.

    The union of the joins over all choices; a choice with current tuples joins
    them by value, without partitions.
    """
    parts = {}
    for a, r in rels.items():
        if a in split:
            current, past = split_current(r.df, r.now)
            parts[a] = [("history", TemporalRelation(past, r.row_id, r.now)), ("current", TemporalRelation(current, r.row_id, r.now))]
        else:
            parts[a] = [("history", r)]
    out = None
    for choice in product(*parts.values()):
        picked = {a: r for a, (_, r) in zip(parts, choice, strict=True)}
        open_ = any(kind == "current" for kind, _ in choice)
        piece = temporal_join(picked, conj, **(options | ({"strategy": "theta"} if open_ else {})))
        out = piece if out is None else out.unionByName(piece)
    return out


def by_levels(rel: TemporalRelation, widths: list[int]) -> list[tuple[int, DataFrame]]:
    """Tuples by lifespan: each level has those that fit its grid and not a finer one; the last has the rest."""
    out, low = [], 0
    for k, w in enumerate(widths):
        last = k == len(widths) - 1
        rows = rel.df.where(F.col("te") - F.col("ts") > low)
        out.append((w, rows if last else rows.where(F.col("te") - F.col("ts") <= w)))
        low = w
    return out


def level_join(rels: Rels, conj: Conj, widths: list[int], **options) -> DataFrame:
    """A union over pairs of lifespan levels, each on the coarser grid of its two, so that
    no tuple is copied more than a few times however long it lives."""
    (a, x), (b, y) = rels.items()
    now, out = now_of(rels), None
    for (w, left), (v, right) in product(by_levels(x, widths), by_levels(y, widths)):
        bounds = equal_width(max(1, -(-now // max(w, v))), now)
        pair = {a: TemporalRelation(left, x.row_id, now), b: TemporalRelation(right, y.row_id, now)}
        piece = temporal_join(pair, conj, bounds=bounds, **options)
        out = piece if out is None else out.unionByName(piece)
    return out
