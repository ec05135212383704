"""Rules as text or objects.

    reach(X, Y) <- arc(X, Y).
    reach(X, Y) <- arc(X, Z), reach(Z, Y), X < 10, not closed(Y).

Names that start with a capital are variables; numbers, quoted strings and `true`/`false` are constants.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

BUILTINS = ("eq", "ne", "lt", "le", "gt", "ge")
_INFIX = {"=": "eq", "!=": "ne", "<>": "ne", "<": "lt", "<=": "le", ">": "gt", ">=": "ge"}


@dataclass(frozen=True)
class Var:
    name: str

    def __repr__(self) -> str:
        return self.name


@dataclass(frozen=True)
class Const:
    value: object

    def __repr__(self) -> str:
        return repr(self.value)


Term = Var | Const


@dataclass(frozen=True)
class Atom:
    pred: str
    terms: tuple[Term, ...]
    negated: bool = False

    @property
    def vars(self) -> tuple[Var, ...]:
        """Distinct variables in order of first occurrence."""
        return tuple(dict.fromkeys(t for t in self.terms if isinstance(t, Var)))

    @property
    def builtin(self) -> bool:
        return self.pred in BUILTINS

    def renamed(self, names: dict[Var, Term]) -> Atom:
        return Atom(self.pred, tuple(names.get(t, t) if isinstance(t, Var) else t for t in self.terms), self.negated)

    def __repr__(self) -> str:
        return ("not " if self.negated else "") + f"{self.pred}({', '.join(map(repr, self.terms))})"


@dataclass(frozen=True)
class Rule:
    head: Atom
    body: tuple[Atom, ...]

    def __repr__(self) -> str:
        return f"{self.head!r} <- {', '.join(map(repr, self.body))}."


@dataclass(frozen=True)
class RuleSet:
    rules: tuple[Rule, ...] = field(default_factory=tuple)

    @property
    def derived(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(r.head.pred for r in self.rules))

    @property
    def stored(self) -> tuple[str, ...]:
        seen = (a.pred for r in self.rules for a in r.body if not a.builtin)
        return tuple(p for p in dict.fromkeys(seen) if p not in self.derived)

    def of(self, pred: str) -> tuple[Rule, ...]:
        return tuple(r for r in self.rules if r.head.pred == pred)

    def arity(self, pred: str) -> int:
        for r in self.rules:
            for a in (r.head, *r.body):
                if a.pred == pred:
                    return len(a.terms)
        raise KeyError(pred)


class RuleSyntaxError(ValueError):
    pass


_TOKEN = re.compile(r"""\s+|%[^\n]*|(?P<arrow><-|:-|←)|(?P<op><=|>=|!=|<>|<|>|=)|(?P<punct>[(),.])|(?P<str>'(?:[^'\\]|\\.)*'|"(?:[^"\\]|\\.)*")|(?P<num>-?\d+(?:\.\d+)?)|(?P<name>[^\W\d]\w*)""")


def _tokens(text: str) -> list[tuple[str, str]]:
    out, at = [], 0
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise RuleSyntaxError(f"unexpected {text[at : at + 12]!r}")
        if m.lastgroup:
            out.append((m.lastgroup, m[0]))
        at = m.end()
    return out


class _Reader:
    def __init__(self, text: str) -> None:
        self.tokens, self.at = _tokens(text), 0

    def peek(self) -> tuple[str, str]:
        return self.tokens[self.at] if self.at < len(self.tokens) else ("end", "")

    def take(self, value: str | None = None) -> tuple[str, str]:
        tok = self.peek()
        if tok[0] == "end" or (value is not None and tok[1] != value):
            raise RuleSyntaxError(f"expected {value or 'more'}, found {tok[1]!r}")
        self.at += 1
        return tok

    def term(self) -> Term:
        kind, text = self.take()
        if kind == "str":
            return Const(re.sub(r"\\(.)", r"\1", text[1:-1]))
        if kind == "num":
            return Const(float(text) if "." in text else int(text))
        if kind == "name":
            if text in ("true", "false"):
                return Const(text == "true")
            if text[0].isupper() or text[0] == "_":
                return Var(text)
        raise RuleSyntaxError(f"not a term: {text!r}")

    def atom(self) -> Atom:
        kind, text = self.peek()
        negated = (kind, text) == ("name", "not")
        if negated:
            self.take()
            kind, text = self.peek()
        follows = self.tokens[self.at + 1][1] if self.at + 1 < len(self.tokens) else ""
        if kind == "name" and follows == "(":
            self.take()
            self.take("(")
            terms = [self.term()]
            while self.peek()[1] == ",":
                self.take()
                terms.append(self.term())
            self.take(")")
            return Atom(text, tuple(terms), negated)
        left = self.term()
        kind, text = self.take()
        if kind != "op":
            raise RuleSyntaxError(f"expected a comparison, found {text!r}")
        return Atom(_INFIX[text], (left, self.term()), negated)

    def rule(self) -> Rule:
        head = self.atom()
        if head.negated or head.builtin:
            raise RuleSyntaxError(f"not a head: {head!r}")
        body = []
        if self.peek()[0] == "arrow":
            self.take()
            body.append(self.atom())
            while self.peek()[1] == ",":
                self.take()
                body.append(self.atom())
        self.take(".")
        return Rule(head, tuple(body))


def parse_rules(text: str) -> RuleSet:
    reader, rules = _Reader(text), []
    while reader.peek()[0] != "end":
        rules.append(reader.rule())
    out = RuleSet(tuple(rules))
    sizes: dict[str, int] = {}
    for r in out.rules:
        for a in (r.head, *r.body):
            if sizes.setdefault(a.pred, len(a.terms)) != len(a.terms):
                raise RuleSyntaxError(f"{a.pred} is used with {sizes[a.pred]} and {len(a.terms)} arguments")
    return out


def parse_atom(text: str) -> Atom:
    reader = _Reader(text)
    out = reader.atom()
    if reader.peek()[0] != "end":
        raise RuleSyntaxError(f"more than one atom: {text!r}")
    return out
