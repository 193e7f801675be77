"""Operands whose foreign tuples never need to be copied."""

from __future__ import annotations

from dataclasses import dataclass

from .classify import asymmetric
from .closure import Closure
from .predicates import times


@dataclass(frozen=True)
class Reduction:
    """``dropped``: operands kept in their own partition only; ``owner``: the
    timestamp whose partition holds each result, 'ts' (the latest start) or 'te'
    (the earliest end)."""

    dropped: frozenset
    owner: str


def redundant(closure: Closure, layout: dict[str, str], copies: dict[str, float] | None = None) -> Reduction:
    """The operands that need no copies under ``layout`` (alias to 'ts', 'te' or 'other').

    Operands laid out by start that always start last sit where the latest
    start is; those laid out by end that always end first, where the earliest
    end is. Only one side may be dropped, the one that saves more predicted
    copies, unless the condition makes both places the same.
    """
    late = {a for a in asymmetric(closure, "ts") if layout[a] == "ts"}
    early = {a for a in asymmetric(closure, "te") if layout[a] == "te"}
    if late and early:
        if all(closure.implies(*(times(x).te == times(y).ts)) for x in early for y in late):
            return Reduction(frozenset(late | early), "ts")
        gain = lambda names: sum((copies or {}).get(a, 1.0) for a in names)
        return Reduction(frozenset(late), "ts") if gain(late) >= gain(early) else Reduction(frozenset(early), "te")
    if early:
        return Reduction(frozenset(early), "te")
    return Reduction(frozenset(late), "te" if not late and set(layout.values()) == {"te"} else "ts")
