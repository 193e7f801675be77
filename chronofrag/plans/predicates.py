"""Conjunctive conditions over the timestamps and values of aliased relations.

Time atoms all have one form, ``u - v <= c`` over whole ticks, where ``u`` or
``v`` may be the constant zero. Write them by comparing :class:`Time` objects::

    x, y = times("x"), times("y")
    Conj.of(x.ts < y.ts, y.te < x.te, Equal("x", "supp", "y", "supp"))
"""

from __future__ import annotations

import operator as op
import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from datetime import date, datetime
from functools import reduce
from types import SimpleNamespace

from pyspark.sql import Column
from pyspark.sql import functions as F

ZERO = ("", "0")


@dataclass(frozen=True)
class Diff:
    """``u - v <= c``; u and v are (alias, 'ts' or 'te') or ZERO."""

    u: tuple[str, str]
    v: tuple[str, str]
    c: int

    def aliases(self) -> set[str]:
        return {x[0] for x in (self.u, self.v)} - {""}


@dataclass(frozen=True)
class Time:
    alias: str
    part: str
    shift: int = 0

    @property
    def key(self) -> tuple[str, str]:
        return (self.alias, self.part)

    def __add__(self, n: int) -> Time:
        return Time(self.alias, self.part, self.shift + n)

    def __sub__(self, n: int) -> Time:
        return self + -n

    def _under(self, other, strict: bool) -> tuple[Diff, ...]:
        if isinstance(other, Time):
            return (Diff(self.key, other.key, other.shift - self.shift - strict),)
        return (Diff(self.key, ZERO, other - self.shift - strict),)

    def _over(self, other, strict: bool) -> tuple[Diff, ...]:
        if isinstance(other, Time):
            return other._under(self, strict)
        return (Diff(ZERO, self.key, self.shift - other - strict),)

    def __lt__(self, other):
        return self._under(other, True)

    def __le__(self, other):
        return self._under(other, False)

    def __gt__(self, other):
        return self._over(other, True)

    def __ge__(self, other):
        return self._over(other, False)

    def __eq__(self, other):  # type: ignore[override]
        return self._under(other, False) + self._over(other, False)

    def __hash__(self) -> int:
        return hash((self.alias, self.part, self.shift))


def times(alias: str) -> SimpleNamespace:
    return SimpleNamespace(ts=Time(alias, "ts"), te=Time(alias, "te"))


@dataclass(frozen=True)
class Equal:
    """Equality of two value columns, ``a.x = b.y``."""

    a: str
    x: str
    b: str
    y: str

    def aliases(self) -> set[str]:
        return {self.a, self.b}


@dataclass(frozen=True)
class Compare:
    """A value column against a constant: op is one of = <> < <= > >=.

    ``= None`` and ``<> None`` ask for null and for anything else.
    """

    a: str
    x: str
    op: str
    value: object

    def __post_init__(self) -> None:
        if self.op not in ("=", "<>") + (() if self.value is None else ("<", "<=", ">", ">=")):
            raise ValueError(f"{self.op} doesn't compare with {self.value!r}")

    def aliases(self) -> set[str]:
        return {self.a}


@dataclass(frozen=True)
class Residual:
    """Any other condition, as SQL with ``{alias}`` in front of columns, e.g. ``{x}.p <> {y}.p``."""

    sql: str
    over: tuple[str, ...]

    def aliases(self) -> set[str]:
        return set(self.over)


Atom = Diff | Equal | Compare | Residual


def column_name(alias: str, name: str) -> str:
    """Where a join keeps ``alias.name``."""
    return f"{alias}_{name}"


def quoted(name: str, mark: str = "`") -> str:
    return mark + name.replace(mark, mark * 2) + mark


#: A quoted piece of SQL, or a column with its alias in braces.
_HOLE = re.compile(r"""'(?:[^'\\]|''|\\.)*'|"(?:[^"]|"")*"|`(?:[^`]|``)*`|\{(\w+)\}\.(\w+|`(?:[^`]|``)*`)""")


def filled(atom: Residual, name: Callable[[str, str], str]) -> str:
    """The residual's SQL with ``name(alias, column)`` for its columns; literals stay as they are."""

    def put(m: re.Match) -> str:
        if m[1] is None or m[1] not in atom.over:
            return m[0]
        return name(m[1], m[2][1:-1].replace("``", "`") if m[2].startswith("`") else m[2])

    return _HOLE.sub(put, atom.sql)


def _literal(value: object) -> str:
    if value is None:
        return "NULL"
    if isinstance(value, bool):
        return "TRUE" if value else "FALSE"
    if isinstance(value, str):
        return "'" + value.replace("'", "''") + "'"
    if isinstance(value, datetime):
        return f"TIMESTAMP '{value}'"
    if isinstance(value, date):
        return f"DATE '{value}'"
    return str(value)


def _plain(name: str) -> str:
    return name if re.fullmatch(r"[A-Za-z_]\w*", name) else quoted(name, '"')


def dotted(alias: str, name: str) -> str:
    return f"{alias}.{_plain(name)}"


def own(alias: str, name: str) -> str:
    """A column of one relation, without its alias."""
    return _plain(name)


def _shifted(term: str, c: int) -> str:
    return term + (f" + {c}" if c > 0 else f" - {-c}" if c else "")


def opposite(atom: Diff) -> Diff:
    """The atom that makes an equality of this one."""
    return Diff(atom.v, atom.u, -atom.c)


def merged(atoms: Iterable[Atom]) -> list[Atom | tuple[Diff, Diff]]:
    """The atoms, with each pair that means ``u = v + c`` as one."""
    left, out = list(dict.fromkeys(atoms)), []
    while left:
        a = left.pop(0)
        twin = opposite(a) if isinstance(a, Diff) and ZERO not in (a.u, a.v) else None
        if twin in left:
            left.remove(twin)
            out.append((a, twin))
        else:
            out.append(a)
    return out


def atom_sql(atom: Atom | tuple[Diff, Diff], name: Callable[[str, str], str] = dotted) -> str:
    """Standard SQL; ``name(alias, column)`` says how a column is written."""
    if isinstance(atom, tuple):
        d = atom[0]
        return f"{name(*d.u)} = {_shifted(name(*d.v), d.c)}"
    if isinstance(atom, Diff):
        if atom.u == ZERO:
            return f"{name(*atom.v)} >= {-atom.c}"
        return f"{name(*atom.u)} <= {atom.c if atom.v == ZERO else _shifted(name(*atom.v), atom.c)}"
    if isinstance(atom, Equal):
        return f"{name(atom.a, atom.x)} = {name(atom.b, atom.y)}"
    if isinstance(atom, Compare):
        if atom.value is None:
            return f"{name(atom.a, atom.x)} IS {'NOT ' if atom.op == '<>' else ''}NULL"
        return f"{name(atom.a, atom.x)} {atom.op} {_literal(atom.value)}"
    return filled(atom, name)


_OPS = {"=": op.eq, "<>": op.ne, "<": op.lt, "<=": op.le, ">": op.gt, ">=": op.ge}


def atom_column(atom: Atom | tuple[Diff, Diff], name: Callable[[str, str], str]) -> Column:
    """The same as an expression; values are literals and never part of a text."""

    def col(alias: str, column: str) -> Column:
        return F.col(quoted(name(alias, column)))

    if isinstance(atom, tuple):
        d = atom[0]
        return col(*d.u) == (col(*d.v) + d.c if d.c else col(*d.v))
    if isinstance(atom, Diff):
        if atom.u == ZERO:
            return col(*atom.v) >= -atom.c
        right = F.lit(atom.c) if atom.v == ZERO else col(*atom.v) + atom.c if atom.c else col(*atom.v)
        return col(*atom.u) <= right
    if isinstance(atom, Equal):
        return col(atom.a, atom.x) == col(atom.b, atom.y)
    if isinstance(atom, Compare):
        left = col(atom.a, atom.x)
        if atom.value is None:
            return left.isNotNull() if atom.op == "<>" else left.isNull()
        return _OPS[atom.op](left, F.lit(atom.value))
    return F.expr(filled(atom, lambda a, c: quoted(name(a, c))))


@dataclass(frozen=True)
class Conj:
    atoms: tuple[Atom, ...] = field(default=())

    @staticmethod
    def of(*parts) -> Conj:
        out: list[Atom] = []
        for p in parts:
            if isinstance(p, Conj):
                out += p.atoms
            elif isinstance(p, Iterable) and not isinstance(p, str):
                out += p
            else:
                out.append(p)
        return Conj(tuple(dict.fromkeys(out)))

    def aliases(self) -> list[str]:
        return sorted(set().union(*(a.aliases() for a in self.atoms))) if self.atoms else []

    def within(self, aliases: Iterable[str]) -> Conj:
        """The atoms that mention no other alias."""
        have = set(aliases)
        return Conj(tuple(a for a in self.atoms if a.aliases() <= have))

    def kind(self, what: type) -> list:
        return [a for a in self.atoms if isinstance(a, what)]

    def without(self, *atoms: Atom) -> Conj:
        return Conj(tuple(a for a in self.atoms if a not in atoms))

    def to_sql(self) -> str:
        return " AND ".join(f"({atom_sql(a)})" for a in merged(self.atoms)) or "TRUE"

    def to_column(self, name: Callable[[str, str], str] = column_name) -> Column:
        """Over a join's columns, named ``alias_column``; two opposite time atoms are one equality."""
        parts = [atom_column(a, name) for a in merged(self.atoms)]
        return reduce(lambda p, q: p & q, parts) if parts else F.lit(True)
