"""Which class a query falls in, and which operands are asymmetric."""

from __future__ import annotations

from enum import Enum
from itertools import combinations

from .closure import Closure
from .predicates import times


class QueryClass(Enum):
    CLIQUE = "all operands share a time point"
    CHAIN = "lifespans overlap in a chain"
    UNRELATED = "some lifespans need not touch"


def touching(closure: Closure, a: str, b: str) -> bool:
    """The condition forces the closed lifespans to touch."""
    x, y = times(a), times(b)
    return closure.implies(*(x.ts <= y.te), *(y.ts <= x.te))


def join_graph(closure: Closure) -> set[frozenset]:
    return {frozenset(p) for p in combinations(closure.aliases, 2) if touching(closure, *p)}


def classify(closure: Closure) -> QueryClass:
    names = closure.aliases
    edges = join_graph(closure)
    if len(names) < 2:
        return QueryClass.UNRELATED
    if len(edges) == len(names) * (len(names) - 1) // 2:
        return QueryClass.CLIQUE
    reached = {names[0]}
    for _ in names:
        reached |= {b for e in edges if e & reached for b in e}
    return QueryClass.CHAIN if reached == set(names) else QueryClass.UNRELATED


def asymmetric(closure: Closure, part: str) -> set[str]:
    """Aliases that always start last (part 'ts') or always end first ('te')."""
    out = set()
    for a in closure.aliases:
        rest = [b for b in closure.aliases if b != a]
        if part == "ts" and rest and all(closure.implies(*(times(b).ts <= times(a).ts)) for b in rest):
            out.add(a)
        if part == "te" and rest and all(closure.implies(*(times(a).te <= times(b).te)) for b in rest):
            out.add(a)
    return out
