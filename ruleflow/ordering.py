"""Selection functions: which literals of a rule body are worked on next."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from .lang import Atom, Var


@dataclass(frozen=True)
class Relation:
    """Statistics of a stored relation: rows, and distinct values of each position."""

    rows: int
    ndv: tuple[int, ...]


@dataclass(frozen=True)
class Setting:
    """What a selection function may look at besides the literals."""

    levels: dict[str, int] = field(default_factory=dict)
    head: str = ""
    stats: dict[str, Relation] = field(default_factory=dict)

    def is_stored(self, a: Atom) -> bool:
        return self.levels.get(a.pred, 0) == 0

    def estimate(self, a: Atom, bound: set[Var]) -> float:
        """Rows of the relation over the distinct values of its given positions; derived ones count as huge."""
        own = self.stats.get(a.pred)
        if own is None:
            return 1e18 / 10 ** n_given(a, bound)
        out = float(own.rows)
        for t, d in zip(a.terms, own.ndv, strict=True):
            if t in bound:
                out /= max(1, d)
        return out


Ordering = Callable[[list[Atom], set[Var], Setting], list[Atom]]


def n_given(a: Atom, bound: set[Var]) -> int:
    return sum(v in bound for v in a.vars)


def as_written(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    return rest[:1]


def most_given(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    return [max(rest, key=lambda a: n_given(a, bound))]


def by_statistics(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    return [min(rest, key=lambda a: at.estimate(a, bound))]


def by_level(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    own = at.levels.get(at.head, 1)
    rank = lambda a: 0 if at.is_stored(a) else 1 if at.levels[a.pred] < own else 2
    return [min(rest, key=lambda a: (rank(a), -n_given(a, bound)))]


def grounded_part(literals: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    """Stored literals with a given argument, and those that share a variable with one of them, and so on."""
    known, part = set(bound), []
    grew = True
    while grew:
        grew = False
        for a in literals:
            if a not in part and at.is_stored(a) and any(v in known for v in a.vars):
                part.append(a)
                known.update(a.vars)
                grew = True
    return [a for a in literals if a in part]


def grounded_first(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    part = grounded_part(rest, bound, at)
    if part:
        return part
    derived = [a for a in rest if not at.is_stored(a)]
    if derived:
        return [min(derived, key=lambda a: (at.levels[a.pred], -n_given(a, bound)))]
    # nothing is grounded and only stored literals are left: the connected part with the smallest estimate
    parts, left = [], list(rest)
    while left:
        own = grounded_part(left, set(left[0].vars), at)
        parts.append(own)
        left = [a for a in left if a not in own]
    return min(parts, key=lambda p: min(at.estimate(a, bound) for a in p))


def worst_order(rest: list[Atom], bound: set[Var], at: Setting) -> list[Atom]:
    """A control: derived literals before anything is known about their arguments."""
    return next(([a] for a in rest if not at.is_stored(a)), rest[:1])


ORDERINGS: dict[str, Ordering] = {
    "as_written": as_written,
    "most_given": most_given,
    "by_statistics": by_statistics,
    "by_level": by_level,
    "grounded_first": grounded_first,
    "worst_order": worst_order,
}
