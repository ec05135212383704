"""Query patterns: literals whose variables each arrive with a value (given) or are asked for (sought)."""

from __future__ import annotations

from dataclasses import dataclass

from .lang import Atom, Const, Var, parse_atom


@dataclass(frozen=True)
class Pattern:
    """One literal, or a conjunction of stored ones.  Variables only; none is both given and sought."""

    atoms: tuple[Atom, ...]
    given: frozenset[Var]

    @staticmethod
    def of(atom: Atom | tuple[Atom, ...], given) -> Pattern:
        atoms = (atom,) if isinstance(atom, Atom) else tuple(sorted(atom, key=lambda a: a.pred))
        if any(isinstance(t, Const) for a in atoms for t in a.terms):
            raise ValueError(f"a pattern has variables only: {atoms!r}")
        own = {v for a in atoms for v in a.vars}
        return Pattern(atoms, frozenset(v for v in given if v in own))

    @staticmethod
    def parse(text: str) -> tuple[Pattern, dict[Var, object]]:
        """`p(3, Y)` or `p(X*, Y)`: constants and starred variables are given; the former with their value."""
        starred = {Var(n) for n in _starred(text)}
        atom, values, terms = parse_atom(text.replace("*", "")), {}, []
        for i, t in enumerate(atom.terms):
            if isinstance(t, Const):
                v = Var(f"G{i}")
                values[v] = t.value
                t = v
            terms.append(t)
        return Pattern.of(Atom(atom.pred, tuple(terms)), starred | set(values)), values

    @property
    def pred(self) -> str:
        return self.atoms[0].pred

    @property
    def conjunctive(self) -> bool:
        return len(self.atoms) > 1

    @property
    def vars(self) -> tuple[Var, ...]:
        return tuple(dict.fromkeys(v for a in self.atoms for v in a.vars))

    @property
    def given_vars(self) -> tuple[Var, ...]:
        return tuple(v for v in self.vars if v in self.given)

    @property
    def sought_vars(self) -> tuple[Var, ...]:
        return tuple(v for v in self.vars if v not in self.given)

    @property
    def signature(self) -> tuple:
        """Equal for patterns that differ in variable names only."""
        number = {v: i for i, v in enumerate(self.vars)}
        return tuple((a.pred, tuple((number[t], t in self.given) for t in a.terms)) for a in self.atoms)

    @property
    def binding(self) -> str:
        """Like `bf`: b for a position with a given value, f for a free one."""
        return ",".join("".join("b" if t in self.given else "f" for t in a.terms) for a in self.atoms)

    def slots(self) -> dict[Var, str]:
        """Column of each variable: g0, g1, ... for given, s0, s1, ... for sought ones, by first occurrence."""
        return {v: f"g{i}" for i, v in enumerate(self.given_vars)} | {v: f"s{i}" for i, v in enumerate(self.sought_vars)}

    def __repr__(self) -> str:
        one = lambda a: f"{a.pred}({', '.join(t.name + '*' * (t in self.given) for t in a.terms)})"
        return " & ".join(map(one, self.atoms))


def _starred(text: str) -> list[str]:
    import re

    return re.findall(r"(\w+)\*", text)


def remap(values: dict[Var, object], source: Pattern, target: Pattern) -> dict[Var, object]:
    """The values of source's variables as values of target's, for patterns of one signature."""
    if source.signature != target.signature:
        raise ValueError(f"{source!r} and {target!r} differ")
    return {t: values[s] for s, t in zip(source.vars, target.vars, strict=True) if s in values}
