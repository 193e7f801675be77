"""Numbers of results and shared ticks by key, without the results: condensed operands and sweeps over counts."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce
from itertools import combinations
from operator import mul

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.closure import close
from ..plans.predicates import Conj, Diff, Equal, Residual, column_name, quoted, times
from ..sources.fragments import Bounds, equal_width, refuse_columns
from ..sources.relations import TemporalRelation
from .execute import Rels, TemporalPlan, _counts, _prefixed, empty_join, now_of, plan_join, with_lifespan

#: How many equal rows one row of a condensed operand stands for.
COPIES = "copies"

#: Order of what happens at one tick: carriers end, others end, carriers without length, others start, carriers start.
ENDS, LEAVE, INSTANT, COME, STARTS = range(5)


class Unsummable(ValueError):
    """The condition is more than lifespans that share a point, equal values and conditions on one operand."""


def condensed(rel: TemporalRelation, *columns: str) -> TemporalRelation:
    """``rel`` as a bag of lifespans and ``columns``: a row for each that differs, and how many there are.

    A join of condensed operands gives the same totals if ``columns`` has all that its condition and its keys
    read. Its rows are bounded by ticks and values where those are few, however many tuples there are.
    """
    refuse_columns(rel.df, COPIES)
    names = list(dict.fromkeys([*columns, "ts", "te"]))
    rows = rel.df.groupBy(*[quoted(c) for c in names]).agg(F.count(F.lit(1)).alias(COPIES))
    return replace(rel, df=rows, row_id=tuple(names))


def used(alias: str, conj: Conj, keys=()) -> list[str]:
    """Columns of an operand that a condition and keys read; a residual names its columns freely, so it is refused."""
    if any(alias in r.over for r in conj.kind(Residual)):
        raise Unsummable("a residual may read any column")
    named = [a.x for a in conj.atoms if not isinstance(a, (Diff, Equal)) and a.a == alias]
    named += [c for e in conj.kind(Equal) for a, c in ((e.a, e.x), (e.b, e.y)) if a == alias]
    return list(dict.fromkeys([*named, *[k.split(".", 1)[1] for k in keys if k.split(".", 1)[0] == alias]]))


def condense(rels: Rels, conj: Conj, keys=()) -> Rels:
    return {a: condensed(r, *used(a, conj, keys)) for a, r in rels.items()}


def many(aliases) -> Column:
    """How many results a row of a join of condensed operands stands for."""
    return reduce(mul, [F.col(column_name(a, COPIES)) for a in aliases])


def weighted_totals(joined: DataFrame, aliases, *keys: str) -> DataFrame:
    """Results and shared ticks for each key, from a join of condensed operands."""
    span = with_lifespan(joined, dict.fromkeys(aliases))
    named = [F.col(column_name(*k.split("."))).alias(k.replace(".", "_")) for k in keys]
    out = span.groupBy(*named).agg(F.sum(many(aliases)).alias("n"), F.sum(many(aliases) * (F.col("te") - F.col("ts"))).cast("bigint").alias("shared"))
    return out.withColumn("n", F.coalesce("n", F.lit(0).cast("bigint")))


def _equalities(rels: Rels, conj: Conj) -> list[Equal]:
    """The equalities of a condition that a sweep over counts can answer."""
    touch = {d for a, b in combinations(rels, 2) for p, q in ((a, b), (b, a)) for d in (times(p).ts < times(q).te)}
    linked = {d for d in conj.kind(Diff) if len(d.aliases()) > 1}
    equal = conj.kind(Equal)
    if linked != touch or any(len(r.over) > 1 for r in conj.kind(Residual)) or equal and (len(rels) > 2 or any(len(e.aliases()) < 2 for e in equal)):
        raise Unsummable("only lifespans that all share a point, and values of two operands, are counted by a sweep")
    return equal


def _either(*ways: tuple[Column, Column, int]) -> Column:
    """A point for each (condition, tick, order) that holds."""
    points = [F.when(c, F.struct(tick.cast("bigint").alias("tick"), F.lit(order).alias("ord"))) for c, tick, order in ways]
    return F.explode(F.array_compact(F.array(*points)))


def _changes(rows: DataFrame, alias: str, cells: list[str], i: int, n: int) -> DataFrame:
    """tick, ord and how many of operand i come (less those that leave) and live for no tick."""
    ts, te, low, high = F.col(quoted(column_name(alias, "ts"))), F.col(quoted(column_name(alias, "te"))), F.col("low"), F.col("high")
    long, here = ts < te, (ts >= low) & (ts < high)
    rows = rows.select(
        *cells, (ts == te).alias("instant"),
        _either((here, ts, COME), (long & (ts < low) & (te > low), low, LEAVE), (long & (ts < high) & (te > low) & (te < high), te, LEAVE)).alias("point"),
        ((ts < low) & (te > low)).alias("entered"), te.alias("until"),
    )
    left = (F.col("point.ord") == LEAVE) & ~(F.col("entered") & (F.col("point.tick") < F.col("until")))
    step = F.when(F.col("instant"), 0).when(left, -1).otherwise(1)
    own = [(step if j == i else F.lit(0)).cast("bigint").alias(f"d{j}") for j in range(n)]
    own += [(F.col("instant").cast("bigint") if j == i else F.lit(0).cast("bigint")).alias(f"z{j}") for j in range(n)]
    return rows.select(*cells, "point.tick", "point.ord", *own)


def _carried(rows: DataFrame, alias: str, cells: list[str], keys: list[str]) -> DataFrame:
    """tick, ord, keys and w: how many carriers start, end in the cell (or reach its end) or are instants there."""
    ts, te, low, high = F.col(quoted(column_name(alias, "ts"))), F.col(quoted(column_name(alias, "te"))), F.col("low"), F.col("high")
    long, here = (ts < te) & (ts < high) & (te > low), (ts >= low) & (ts < high)
    point = _either((long & here, ts, STARTS), (long, F.least(te, high), ENDS), ((ts == te) & here, ts, INSTANT)).alias("point")
    rows = rows.select(*cells, *[quoted(k) for k in keys], point).select(*cells, *[quoted(k) for k in keys], "point.tick", "point.ord")
    return rows.groupBy(*cells, *[quoted(k) for k in keys], "tick", "ord").agg(F.count(F.lit(1)).alias("w"))


def _run_of_one(rows: DataFrame, upto, kind: str) -> DataFrame:
    """``alive``, ``made`` and ``held`` of one other operand, in one window: the ticks held until t are
    alive * t less the sum of the changes' ticks."""
    change = F.col("d0").cast(kind)
    rows = rows.withColumns({
        "alive": F.sum(change).over(upto).cast(kind), "moved": F.sum(change * F.col("tick").cast(kind)).over(upto).cast(kind),
        "made": F.sum(F.when(F.col("ord") == COME, change + F.col("z0")).otherwise(F.lit(0)).cast(kind)).over(upto).cast(kind),
    })
    return rows.withColumn("held", (F.col("alive") * F.col("tick").cast(kind)).cast(kind) - F.col("moved"))


def _run_of_many(rows: DataFrame, order, upto, kind: str, n: int) -> DataFrame:
    """``alive``: combinations of n other operands at a row; ``made``: those until then; ``held``: their ticks."""

    def product(names) -> Column:
        return reduce(lambda p, q: (p * q).cast(kind), names, F.lit(1).cast(kind))

    rows = rows.withColumns({f"a{i}": F.sum(f"d{i}").over(upto) for i in range(n)})
    after = [F.col(f"a{i}").cast(kind) for i in range(n)]
    before = [(F.col(f"a{i}") - F.col(f"d{i}")).cast(kind) for i in range(n)]
    instants = [F.col(f"z{i}").cast(kind) * product(x for j, x in enumerate(before) if j != i) for i in range(n)]
    fresh = reduce(lambda p, q: p + q, instants, product(after) - product(before))
    rows = rows.withColumns({"alive": product(after), "fresh": F.when(F.col("ord") == COME, fresh.cast(kind)).otherwise(F.lit(0).cast(kind))})
    lasted = F.lag("alive").over(order) * (F.col("tick") - F.lag("tick").over(order)).cast(kind)
    rows = rows.withColumn("lasted", F.coalesce(lasted.cast(kind), F.lit(0).cast(kind)))
    return rows.withColumns({"made": F.sum("fresh").over(upto).cast(kind), "held": F.sum("lasted").over(upto).cast(kind)})


def swept(
    pieces: dict[str, DataFrame], cells: list[str], now: int, carrier: str, keys: list[str] = (), *, places: Column | None = None, tasks: int | None = None,
) -> DataFrame:
    """Results and shared ticks for each value of the carrier's ``keys``, of operands whose lifespans all share a point.

    ``pieces`` have their columns as a join names them, ``cells``, which have to be equal, and ``low`` and ``high``,
    the ticks [low, high) of the cell. In a cell the others are numbers of tuples alive, changed at each tick; what a
    carrier meets is the difference between its end and its start of two running sums: combinations of the others
    made so far, and their ticks. Each combination is counted in the cell of its latest start and its ticks in the
    cells where they lie, so copies give no duplicates. Equal points are one before they are shuffled; a cell's
    sweep is a running window, which holds a row of it at a time.

    ``places``: into how many places a cell's carriers are dealt out; what the others do goes to each.
    """
    others = [a for a in pieces if a != carrier]
    steps = reduce(DataFrame.union, [_changes(pieces[a], a, cells, i, len(others)) for i, a in enumerate(others)])
    sums = [f"{c}{i}" for c in "dz" for i in range(len(others))]
    steps = steps.groupBy(*cells, "tick", "ord").agg(*[F.sum(c).alias(c) for c in sums])
    carried = pieces[carrier]
    if places is not None:
        own = F.xxhash64(*[quoted(c) for c in carried.columns if c not in (*cells, "low", "high")])
        carried = carried.withColumn("place", F.pmod(own, places).cast("int"))
        steps = steps.withColumn("place", F.explode(F.sequence(F.lit(0), (places - 1).cast("int"))))
        cells = [*cells, "place"]
    rows = _carried(carried, carrier, cells, keys).unionByName(steps, allowMissingColumns=True).fillna(0, ["w", *sums])
    if tasks:
        rows = rows.repartition(tasks) if tasks == 1 else rows.repartition(tasks, *cells)
    # products of several operands' numbers, and of numbers and fine ticks, don't fit 64 bits
    kind = "bigint" if len(others) == 1 and now < 1 << 22 else "decimal(38,0)"
    order = Window.partitionBy(*cells).orderBy("tick", "ord")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    rows = _run_of_one(rows, upto, kind) if len(others) == 1 else _run_of_many(rows, order, upto, kind, len(others))
    w, at = F.col("w").cast(kind), F.col("ord")
    n = F.when(at == ENDS, w * F.col("made")).when(at == STARTS, w * (F.col("alive") - F.col("made"))).otherwise(w * F.col("alive"))
    shared = F.when(at == ENDS, w * F.col("held")).when(at == STARTS, -w * F.col("held")).otherwise(F.lit(0).cast(kind))
    rows = rows.where(at.isin(ENDS, STARTS, INSTANT)).select(*[quoted(k) for k in keys], n.cast(kind).alias("n"), shared.cast(kind).alias("shared"))
    out = added(rows, keys)
    return out.withColumns({c: F.col(c).cast("bigint") for c in ("n", "shared")})


def added(rows: DataFrame, keys: list[str] = ()) -> DataFrame:
    """Sums by key as a join's totals are: no row for keys without a result, and no ticks of none."""
    out = rows.groupBy(*[quoted(k) for k in keys]).agg(F.coalesce(F.sum("n"), F.lit(0).cast("bigint")).alias("n"), F.sum("shared").alias("shared"))
    return out.where("n > 0") if keys else out.withColumn("shared", F.when(F.col("n") > 0, F.col("shared")))


def _spanned(rows: DataFrame, bounds: Bounds) -> DataFrame:
    """With the ticks [low, high) of each row's partition; the last one is closed at the current tick."""
    if bounds.width:
        last = F.col("pid") == bounds.n - 1
        low = F.col("pid").cast("bigint") * bounds.width
        return rows.withColumns({"low": low, "high": F.when(last, F.lit(bounds.now + 1)).otherwise(low + bounds.width)})
    ends = [*bounds.starts[1:], bounds.now + 1]
    table = [(i, s, e) for i, (s, e) in enumerate(zip(bounds.starts, ends, strict=True))]
    return rows.join(F.broadcast(rows.sparkSession.createDataFrame(table, "pid int, low bigint, high bigint")), "pid")


def _keyed(rows: DataFrame, alias: str, equal: list[Equal]) -> DataFrame:
    """With the values of the equalities as cells; null is equal to nothing."""
    same = [F.col(quoted(column_name(alias, e.x if e.a == alias else e.y))) for e in equal]
    rows = rows.where(reduce(lambda p, q: p & q, [c.isNotNull() for c in same], F.lit(True)))
    return rows.select("*", *[c.alias(f"key{i}") for i, c in enumerate(same)])


def _whole(plan: TemporalPlan) -> None:
    ends = min(plan.closure.upper(a, "te") for a in plan.rels)
    join = plan.parts.join
    if plan.reduction.dropped or plan.participate and join and plan.bounds.pids(join)[-1] < plan.bounds.pid(ends):
        raise Unsummable("a result's ticks lie outside of the partitions that take part")


def plan_totals(plan: TemporalPlan, carrier: str, keys: list[str] = (), tasks: int | None = None) -> DataFrame:
    """Totals by keys of one operand, swept in the plan's completed fragments (and keys of its equalities)."""
    equal = _equalities(plan.rels, plan.conj)
    _whole(plan)
    pieces = {a: _keyed(_spanned(plan.fragment_of(a).drop("foreign"), plan.bounds), a, equal) for a in plan.rels}
    places = None
    if cell_rows := plan.options.get("cell_rows"):
        hot = {p: -(-n[carrier] // cell_rows) for p, n in _counts(plan, {carrier: pieces[carrier]}).items() if n[carrier] > cell_rows}
        if hot:
            pairs = F.create_map(*[F.lit(x) for p in sorted(hot.items()) for x in p])
            places = F.coalesce(F.try_element_at(pairs, F.col("pid")), F.lit(1))
    cells = ["pid", *[f"key{i}" for i in range(len(equal))]]
    return swept(pieces, cells, plan.bounds.now, carrier, [column_name(carrier, k) for k in keys], places=places, tasks=tasks)


def temporal_totals(rels: Rels, conj: Conj, *keys: str, tasks: int | None = None, **plan_options) -> DataFrame:
    """Results and shared ticks of ``conj`` for each value of ``keys`` ('x.supp'), all of one operand, without the results."""
    carriers = {k.split(".", 1)[0] for k in keys} or {next(iter(rels))}
    if len(carriers) > 1:
        raise Unsummable("keys are of one operand")
    carrier, names = carriers.pop(), [k.split(".", 1)[1] for k in keys]
    _equalities(rels, conj)
    plan = plan_join(rels, conj, **plan_options) if close(conj, rels, now_of(rels)).sat else None
    if plan is None or plan.parts.join is None:
        none = with_lifespan(empty_join(rels), rels).withColumn("n", F.lit(1).cast("bigint"))
        return added(none.withColumn("shared", F.col("te") - F.col("ts")), [column_name(carrier, k) for k in names])
    return plan_totals(plan, carrier, names, tasks)


def matrix_totals(rels: Rels, conj: Conj, rows: int, columns: int, *keys: str) -> DataFrame:
    """The grid of ``baselines.matrix``, with a sweep over counts in each of its cells."""
    from .baselines import matrix_operands

    if _equalities(rels, conj):
        raise Unsummable("a grid is for conditions without equality")
    (a, left), (b, right) = matrix_operands(rels, rows, columns).items()
    now = now_of(rels)
    carrier = keys[0].split(".", 1)[0] if keys else a
    pieces = {x: df.where(conj.within([x]).to_column()).withColumns({"low": F.lit(0).cast("bigint"), "high": F.lit(now + 1).cast("bigint")}) for x, df in ((a, left), (b, right))}
    return swept(pieces, ["row", "column"], now, carrier, [column_name(*k.split(".", 1)) for k in keys])


def level_totals(rels: Rels, conj: Conj, widths: list[int], *keys: str) -> DataFrame:
    """Totals of ``chain.level_join``: a tuple goes to the pairs of its level with each of the other operand's
    and to the partitions of a pair's coarser grid, so each operand is read once for all pairs."""
    now, k = now_of(rels), len(widths)
    if len(rels) != 2 or list(widths) != sorted(widths):
        raise ValueError("levels are those of two operands, their widths rise")
    if not close(conj, rels, now).sat:
        return temporal_totals(rels, conj, *keys)
    equal = _equalities(rels, conj)
    grids = [equal_width(max(1, -(-now // w)), now) for w in widths]
    for g in grids:
        _whole(plan := plan_join(rels, conj, g))
    pieces = {}
    for first, a in enumerate(rels):
        ts, te = F.col(quoted(column_name(a, "ts"))), F.col(quoted(column_name(a, "te")))
        level = reduce(lambda p, q: p + q, [(te - ts > w).cast("int") for w in widths[:-1]], F.lit(0))
        rows = _prefixed(plan.useful(a), a).select("*", level.alias("level"), F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("other"))
        coarser = F.greatest("level", "other") + 1 if k > 1 else F.lit(1)
        width, last = (F.element_at(F.array(*[F.lit(x).cast("bigint") for x in xs]), coarser) for xs in ([g.width for g in grids], [g.n - 1 for g in grids]))
        rows = rows.withColumns({"width": width, "last": last, "pair": F.col("other") * k + F.col("level") if first else F.col("level") * k + F.col("other")})
        at = [F.least(F.floor(t / F.col("width")), F.col("last")) for t in (ts, te)]
        rows = rows.withColumn("pid", F.explode(F.sequence(*at)))
        low = F.col("pid") * F.col("width")
        rows = rows.withColumns({"low": low, "high": F.when(F.col("pid") == F.col("last"), F.lit(now + 1)).otherwise(low + F.col("width"))})
        pieces[a] = _keyed(rows.drop("level", "other", "width", "last"), a, equal)
    carrier = keys[0].split(".", 1)[0] if keys else next(iter(rels))
    return swept(pieces, ["pair", "pid", *[f"key{i}" for i in range(len(equal))]], now, carrier, [column_name(*x.split(".", 1)) for x in keys])


def single_totals(rels: Rels, conj: Conj, *keys: str) -> DataFrame:
    """Totals of one sweep over both whole relations in one task, a value of the equalities after the other."""
    return temporal_totals(rels, conj, *keys, n=1, tasks=1)
