"""Temporal joins: replicate, join inside partitions, merge."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.classify import QueryClass, classify, touching
from ..plans.closure import Closure, close
from ..plans.participate import Participation, participation
from ..plans.predicates import ZERO, Atom, Conj, Diff, Equal, column_name, quoted, times
from ..plans.reduce import Reduction, redundant
from ..sources.fragments import Bounds, equal_width, fragment, fragment_stats, homogeneous
from ..sources.relations import TemporalRelation
from .replicate import completed, prune_with_stats, qualified, state_atoms

Rels = dict[str, TemporalRelation]


@dataclass(frozen=True)
class Other:
    """The layout of an operand that is ranged by a partition function of its own.

    ``column``: where the stored rows have their partition, so that those that
    can't take part aren't read.
    """

    bounds: Bounds
    by: str = "ts"
    column: str | None = None


@dataclass(frozen=True)
class TemporalPlan:
    """All decisions of a fragment join, made on the driver without a job."""

    rels: Rels
    conj: Conj
    closure: Closure
    kind: QueryClass
    layout: dict[str, str]
    bounds: Bounds
    reduction: Reduction
    parts: Participation
    predicates: dict[str, list[Atom]]
    participate: bool = True
    options: dict = field(default_factory=dict)
    others: dict[str, Other] = field(default_factory=dict)

    def useful(self, alias: str) -> DataFrame:
        """The rows of an operand that meet its state predicate, from the fragments that can hold them."""
        rows = self.rels[alias].df
        other = self.others.get(alias)
        if other and other.column:
            span = other.bounds.pids((self.closure.lower(alias, other.by), self.closure.upper(alias, other.by) + 1))
            rows = rows.where(F.col(other.column).isin(list(span)) if len(span) <= 64 else F.col(other.column).between(span[0], span[-1]))
        return qualified(rows, self.predicates[alias])

    def fragment_of(self, alias: str) -> DataFrame:
        """The completed fragments of one operand, all in one lazy DataFrame: its columns as the join
        names them, which no mark can clash with, and ``pid`` and ``foreign``."""
        done = completed(
            _prefixed(self.useful(alias), alias), self.bounds, self.layout[alias], alias not in self.reduction.dropped, self.parts.join, self.participate,
            loose=self.options.get("loose", False), strict=self.options.get("strict", False), ts=column_name(alias, "ts"), te=column_name(alias, "te"),
        )
        if self.options.get("stats_pruning") and alias not in self.reduction.dropped:
            partner = next(a for a in self.rels if a != alias)
            local = fragment(self.useful(partner).select("ts", "te"), self.bounds, self.layout[partner])
            done = prune_with_stats(done, fragment_stats(local), self.closure, alias, partner, column_name)
        return done


def now_of(rels: Rels) -> int:
    nows = {r.now for r in rels.values()}
    if len(nows) != 1:
        raise ValueError(f"operands of one query share one lifespan, not {sorted(nows)}")
    return nows.pop()


def clear_names(rels: Rels) -> None:
    """Every column of the result has one origin, and no alias makes it look like a mark."""
    named = [column_name(a, c).lower() for a, r in rels.items() for c in r.columns]
    if len(set(named)) != len(named) or "" in rels:
        twice = sorted({n for n in named if named.count(n) > 1})
        raise ValueError(f"aliases and columns don't tell {twice or 'the empty alias'} apart; choose other aliases")


def _layouts(rels: Rels, layout: dict, closure: Closure, bounds: Bounds, redundancy: bool, copies) -> tuple[dict[str, str], dict[str, Other]]:
    """The layout to plan with. An operand with a partition function of its own is ranged anew where
    that saves its copies, and else is copied from where it lies."""
    others = {a: x for a, x in layout.items() if isinstance(x, Other)}
    plain = {a: layout.get(a, "ts") for a in rels}
    for a, x in others.items():
        plain[a] = x.by if homogeneous({"own": x.bounds, "common": bounds}) else "other"
    for a, x in others.items():
        if plain[a] == "other" and redundancy and a in redundant(closure, plain | {a: x.by}, copies).dropped:
            plain[a] = x.by
    return plain, others


def plan_join(
    rels: Rels, conj: Conj, bounds: Bounds | None = None, layout: dict[str, str | Other] | None = None, n: int = 15, level: str = "bounds",
    redundancy: bool = True, participate: bool = True, copies: dict[str, float] | None = None, drop: set[str] | None = None, **options,
) -> TemporalPlan:
    clear_names(rels)
    now = now_of(rels)
    closure = close(conj, rels, now)
    bounds = bounds or equal_width(n, now)
    layout, others = _layouts(rels, layout or {}, closure, bounds, redundancy, copies)
    none = Reduction(frozenset(), "te" if set(layout.values()) == {"te"} else "ts")
    reduction = redundant(closure, layout, copies) if redundancy else none
    if drop is not None:
        if not drop <= reduction.dropped:
            raise ValueError(f"{sorted(drop - reduction.dropped)} can't go without copies")
        reduction = Reduction(frozenset(drop), reduction.owner)
    if options.get("stats_pruning") and (len(rels) != 2 or len(set(layout.values())) != 1 or "other" in layout.values()):
        raise ValueError("fragment statistics prune two operands with one layout")
    if options.get("strict") and not (set(layout.values()) == {"ts"} and all(closure.implies(*(times(a).ts < times(b).te)) for a in rels for b in rels if a != b)):
        raise ValueError("the strict test is safe for layouts by start and lifespans that share a point")
    parts = participation(closure, layout, reduction)
    predicates = {a: state_atoms(conj, a, closure, level) if level != "none" else [] for a in rels}
    return TemporalPlan(rels, conj, closure, classify(closure), layout, bounds, reduction, parts, predicates, participate, options, others)


def tighten(plan: TemporalPlan) -> TemporalPlan:
    """The plan with the bounds that the operands' own data show: the least and largest timestamps of
    the rows that meet the state predicates go into the closure, and intervals and predicates follow
    from it. One row of each operand reaches the driver."""
    shown: list[Diff] = []
    for a in plan.rels:
        row = plan.useful(a).agg(*[f(c).alias(f"{c}_{f.__name__}") for c in ("ts", "te") for f in (F.min, F.max)]).first()
        if row["ts_min"] is None:
            never = Diff((a, "te"), (a, "ts"), 0)
            return replace(plan, parts=Participation(None, dict.fromkeys(plan.rels)), closure=close(Conj.of(plan.conj, never), plan.rels, plan.bounds.now))
        for c in ("ts", "te"):
            shown += [Diff(ZERO, (a, c), -row[f"{c}_min"]), Diff((a, c), ZERO, row[f"{c}_max"])]
    closure = close(Conj.of(plan.conj, shown), plan.rels, plan.bounds.now)
    if not closure.sat:
        return replace(plan, parts=Participation(None, dict.fromkeys(plan.rels)), closure=closure)
    predicates = {a: state_atoms(plan.conj, a, closure) for a in plan.rels}
    return replace(plan, closure=closure, parts=participation(closure, plan.layout, plan.reduction), predicates=predicates)


def fresh_names(columns, *wanted: str) -> list[str]:
    """Names that ``columns`` don't have."""
    taken, out = {c.lower() for c in columns}, []
    for name in wanted:
        while name in taken:
            name += "_"
        out.append(name)
        taken.add(name)
    return out


def _prefixed(df: DataFrame, alias: str) -> DataFrame:
    return df.select(*[F.col(quoted(c)).alias(column_name(alias, c)) for c in df.columns])


def join_order(rels: Rels, conj: Conj) -> list[str]:
    """Operands so that each joins the ones before by an equality where one exists."""
    left, order = list(rels), []
    while left:
        linked = [a for a in left if any({a} < e.aliases() and e.aliases() - {a} <= set(order) for e in conj.kind(Equal))]
        order.append((linked or left)[0])
        left.remove(order[-1])
    return order


def local_join(fragments: dict[str, DataFrame], conj: Conj, order: list[str], keys: list[str] = ["pid"], how: str = "inner") -> DataFrame:
    """Join completed fragments on ``keys`` and every equality; each atom is applied as soon as it can be.

    ``how``: the last step's kind; 'left_semi' keeps the rows joined before it.
    """
    done = [order[0]]
    out = fragments[order[0]].where(conj.within(done).to_column())
    for alias in order[1:]:
        right = fragments[alias]
        before = conj.within(done)
        done.append(alias)
        fresh = conj.within(done).without(*before.atoms)
        same = reduce(lambda p, q: p & q, [out[k] == right[k] for k in keys])
        last = how if alias == order[-1] else "inner"
        out = out.join(right, same & fresh.to_column(), last)
        if last == "inner":
            for k in keys:
                out = out.drop(right[k])
    return out


def with_implied(conj: Conj, closure: Closure) -> Conj:
    """``conj`` and, for operands that it links by way of others only, that their lifespans touch: an
    intermediate result holds no combination whose latest start is past its earliest end."""
    linked = {frozenset(d.aliases()) for d in conj.kind(Diff)}
    far = [p for p in combinations(closure.aliases, 2) if frozenset(p) not in linked and touching(closure, *p)]
    return Conj.of(conj, [atom for a, b in far for x, y in ((a, b), (b, a)) for atom in (times(x).ts <= times(y).te)])


def _counts(plan: TemporalPlan, pieces: dict[str, DataFrame]) -> dict[int, dict[str, int]]:
    """Rows of each completed fragment; as many values as partitions and operands."""
    out: dict[int, dict[str, int]] = {}
    for a, rows in pieces.items():
        for r in rows.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).collect():
            out.setdefault(r["pid"], {})[a] = r["n"]
    return out


def gridded(plan: TemporalPlan, pieces: dict[str, DataFrame], cell_rows: int) -> tuple[dict[str, DataFrame], list[str]]:
    """Partitions with more rows than ``cell_rows`` of an operand become grids, an axis for each operand.

    A tuple has one place on its own axis, by a hash of the row, and goes to all
    places of the others, so every combination meets in one cell. The sizes of
    the hot partitions' axes, as many as partitions, are literals of the plan.
    """
    sizes = {a: {p: -(-n[a] // cell_rows) for p, n in _counts(plan, pieces).items() if n.get(a, 0) > cell_rows} for a in pieces}
    axes = [f"axis{i}" for i in range(len(pieces))]

    def size(a: str) -> Column:
        if not sizes[a]:
            return F.lit(1)
        pairs = F.create_map(*[F.lit(x) for p in sorted(sizes[a].items()) for x in p])
        return F.coalesce(F.try_element_at(pairs, F.col("pid")), F.lit(1))

    out = {}
    for a, rows in pieces.items():
        own = F.xxhash64(*[quoted(c) for c in rows.columns if c not in ("pid", "foreign")])
        for axis, b in zip(axes, pieces, strict=True):
            # generated, so that the optimiser doesn't carry the expressions through every constraint
            places = F.array(F.pmod(own, size(b)).cast("int")) if a == b else F.sequence(F.lit(0), size(b) - 1)
            rows = rows.withColumn(axis, F.explode(places))
        out[a] = rows
    return out, ["pid", *axes]


def _owned(joined: DataFrame, plan: TemporalPlan) -> DataFrame:
    if plan.reduction.dropped:
        return joined  # an operand that sits in one partition has no duplicates
    part = plan.reduction.owner
    names = [F.col(column_name(a, part)) for a in plan.rels]
    at = names[0] if len(names) == 1 else (F.greatest if part == "ts" else F.least)(*names)
    return joined.where(plan.bounds.column(at) == F.col("pid"))


def row_ids(rels: Rels) -> list[str]:
    return [column_name(a, c) for a, r in rels.items() for c in r.row_id]


def with_lifespan(joined: DataFrame, rels: Rels) -> DataFrame:
    return joined.withColumns(
        {
            "ts": F.greatest(*[F.col(column_name(a, "ts")) for a in rels]),
            "te": F.least(*[F.col(column_name(a, "te")) for a in rels]),
        }
    )


def theta_join(rels: Rels, conj: Conj) -> DataFrame:
    """The answer as defined: a selection over the product. Spark chooses the join."""
    clear_names(rels)
    order = join_order(rels, conj)
    out = _prefixed(rels[order[0]].df, order[0])
    for k, alias in enumerate(order[1:], 2):
        fresh = conj.within(order[:k]).without(*conj.within(order[: k - 1]).atoms)
        out = out.join(_prefixed(rels[alias].df, alias), fresh.to_column())
    return out.where(conj.within(order[:1]).to_column())


def run_plan(plan: TemporalPlan, merge: str = "owner") -> DataFrame:
    """Replicate, join locally, merge: one lazy DataFrame with one shuffle for each operand."""
    order = join_order(plan.rels, plan.conj)
    pieces, keys = {a: plan.fragment_of(a).drop("foreign") for a in plan.rels}, ["pid"]
    if cell_rows := plan.options.get("cell_rows"):
        pieces, keys = gridded(plan, pieces, cell_rows)
    joined = local_join(pieces, with_implied(plan.conj, plan.closure), order, keys).drop(*keys[1:])
    if merge == "owner":
        return _owned(joined, plan)
    if merge == "distinct":
        return joined.dropDuplicates(row_ids(plan.rels))
    if merge != "none":
        raise ValueError(f"merge is owner, distinct or none, not {merge}")
    return joined  # with duplicates


def empty_join(rels: Rels) -> DataFrame:
    return theta_join(rels, Conj.of()).where(F.lit(False))


#: Ways to answer a query that ``temporal_join`` knows by name.
STRATEGIES = ("fragments", "theta", "auto")


def temporal_join(rels: Rels, conj: Conj, *, strategy: str = "fragments", merge: str = "owner", lifespan: bool = False, **plan_options) -> DataFrame:
    """All combinations of tuples that meet ``conj``, whatever the strategy.

    'auto' counts the operands (a job of one pass over each), takes as many
    partitions as the budget of copies allows, and the strategy that moves the
    fewest tuples.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy is one of {STRATEGIES}, not {strategy}")
    clear_names(rels)
    closure = close(conj, rels, now_of(rels))
    if not closure.sat:
        out = empty_join(rels)
    elif strategy == "theta" or classify(closure) is QueryClass.UNRELATED:
        out = theta_join(rels, conj)
    elif classify(closure) is QueryClass.CHAIN:
        from .chain import chain_join

        out = chain_join(rels, conj, **plan_options)
    elif strategy == "auto":
        from ..plans.planner import automatic_join

        out = automatic_join(rels, conj, merge=merge, **plan_options)
    else:
        plan = plan_join(rels, conj, **plan_options)
        out = empty_join(rels) if plan.parts.join is None else run_plan(plan, merge).drop("pid")
    return with_lifespan(out, rels) if lifespan else out


def _partnered(rels: Rels, conj: Conj, keep: str, **options) -> DataFrame:
    """Columns of ``keep``, as the join names them, of rows with a partner: once or more, never once for each pair
    of a two-way query, as its last step is a semi join."""
    mine = [quoted(column_name(keep, c)) for c in rels[keep].columns]
    closure = close(conj, rels, now_of(rels))
    order = [keep, *[a for a in join_order(rels, conj) if a != keep]]
    strategy = options.pop("strategy", "fragments")
    if not closure.sat:
        return empty_join(rels).select(*mine)
    if classify(closure) is QueryClass.CHAIN:
        return temporal_join(rels, conj, **options).select(*mine)
    if strategy == "theta" or classify(closure) is QueryClass.UNRELATED:
        pieces = {a: _prefixed(r.df, a).withColumn("pid", F.lit(0)) for a, r in rels.items()}
        return local_join(pieces, conj, order, how="left_semi").select(*mine)
    plan = plan_join(rels, conj, **options)
    if plan.parts.join is None:
        return empty_join(rels).select(*mine)
    return local_join({a: plan.fragment_of(a).drop("foreign") for a in rels}, conj, order, how="left_semi").select(*mine)


def _told_apart(rels: Rels, conj: Conj, keep: str, partnered: bool, **options) -> DataFrame:
    """Rows of ``keep`` with or without a partner, as a bag.

    A row is told by all its columns (rows that are equal in all have the same
    partners), so ids may be null or repeated. Matches and rows meet in one
    aggregation, combined before it shuffles; columns must be groupable.
    """
    columns = rels[keep].columns
    mine = [quoted(c) for c in columns]
    here, met = fresh_names(columns, "here", "met")
    rows = rels[keep].df.select(*mine, F.lit(1).cast("bigint").alias(here), F.lit(0).alias(met))
    hits = _partnered(rels, conj, keep, **options).toDF(*columns).select(*mine, F.lit(0).cast("bigint").alias(here), F.lit(1).alias(met))
    told = rows.union(hits).groupBy(*mine).agg(F.sum(here).alias(here), F.max(met).alias(met))
    told = told.where((F.col(met) == int(partnered)) & (F.col(here) > 0))
    return told.select(*mine, F.explode(F.sequence(F.lit(1), F.col(here))).alias(met)).drop(met)


def temporal_semi(rels: Rels, conj: Conj, keep: str, **options) -> DataFrame:
    """Rows of ``keep`` that take part in some result, as often as they are there."""
    return _told_apart(rels, conj, keep, True, **options)


def temporal_anti(rels: Rels, conj: Conj, keep: str, **options) -> DataFrame:
    """Rows of ``keep`` without a partner in any partition."""
    return _told_apart(rels, conj, keep, False, **options)


def temporal_outer(rels: Rels, conj: Conj, left: str, full: bool = False, **options) -> DataFrame:
    """Matches, and the rows without one filled with nulls."""
    out = temporal_join(rels, conj, **options)
    for alias in [left] + [a for a in rels if a != left and full]:
        out = out.unionByName(_prefixed(temporal_anti(rels, conj, alias, **options), alias), allowMissingColumns=True)
    return out
