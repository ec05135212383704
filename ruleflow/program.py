"""Checks and static facts of a rule set: classes, safety, recursion levels, argument types, normal form."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import types as T

from .lang import BUILTINS, Atom, Const, Rule, RuleSet, Var


class RuleError(ValueError):
    pass


def fresh(name: Var, taken: set[str]) -> Var:
    """A variable like `name` (same stem, next free number) that is not in taken."""
    stem = name.name.rstrip("0123456789") or "V"
    n = 1
    while f"{stem}{n}" in taken:
        n += 1
    taken.add(f"{stem}{n}")
    return Var(f"{stem}{n}")


def normal_rule(rule: Rule) -> Rule:
    """Head arguments become distinct variables, constants of body literals become variables bound by eq."""
    taken = {v.name for a in (rule.head, *rule.body) for v in a.vars}
    head, tail, seen = [], [], set()
    for t in rule.head.terms:
        if isinstance(t, Var) and t not in seen:
            head.append(t)
            seen.add(t)
        else:
            own = fresh(t if isinstance(t, Var) else Var("K"), taken)
            head.append(own)
            tail.append(Atom("eq", (own, t)))
    body = []
    for a in rule.body:
        if a.builtin or not any(isinstance(t, Const) for t in a.terms):
            body.append(a)
            continue
        terms = []
        for t in a.terms:
            if isinstance(t, Const):
                own = fresh(Var("K"), taken)
                body.append(Atom("eq", (own, t)))
                t = own
            terms.append(t)
        body.append(Atom(a.pred, tuple(terms), a.negated))
    return Rule(Atom(rule.head.pred, tuple(head)), (*body, *tail))


def normalise(rules: RuleSet) -> RuleSet:
    return RuleSet(tuple(normal_rule(r) for r in rules.rules))


def classify(rules: RuleSet, stored: set[str], *, split: bool = False) -> RuleSet:
    """Stored and derived predicates must be disjoint.  With split, a predicate that is both gets a copy rule from
    `<name>_stored`; the catalog then has to hold its facts under that name."""
    both = [p for p in rules.derived if p in stored]
    if both and not split:
        raise RuleError(f"stored predicates also head rules: {', '.join(both)}")
    extra = []
    for p in both:
        args = tuple(Var(f"X{i}") for i in range(rules.arity(p)))
        extra.append(Rule(Atom(p, args), (Atom(f"{p}_stored", args),)))
    out = RuleSet((*rules.rules, *extra))
    missing = [p for p in out.stored if p not in stored and not (p.endswith("_stored") and p[:-7] in both)]
    if missing:
        raise RuleError(f"no facts and no rules for: {', '.join(missing)}")
    return out


def check_safe(rules: RuleSet) -> list[str]:
    """What is wrong: head variables, guard variables or variables of negated literals without a binding literal."""
    wrong = []
    for r in rules.rules:
        bound = {v for a in r.body if not a.builtin and not a.negated for v in a.vars}
        grew = True
        while grew:
            grew = False
            for a in r.body:
                if a.pred == "eq" and not a.negated:
                    left, right = a.terms
                    for x, y in ((left, right), (right, left)):
                        if isinstance(x, Var) and x not in bound and (isinstance(y, Const) or y in bound):
                            bound.add(x)
                            grew = True
        for v in r.head.vars:
            if v not in bound:
                wrong.append(f"{v!r} of the head of {r!r} is bound by nothing")
        for a in r.body:
            if a.builtin or a.negated:
                wrong += [f"{v!r} in {a!r} of {r!r} is bound by nothing" for v in a.vars if v not in bound]
    return wrong


def recursion_levels(rules: RuleSet) -> dict[str, int]:
    """Stored predicates 0; each mutually recursive set gets the rank of its longest chain of lower sets."""
    uses = {p: sorted({a.pred for r in rules.of(p) for a in r.body if a.pred in rules.derived}) for p in rules.derived}
    index: dict[str, int] = {}
    low: dict[str, int] = {}
    stack: list[str] = []
    sets: list[list[str]] = []

    def visit(p: str) -> None:
        index[p] = low[p] = len(index)
        stack.append(p)
        for q in uses[p]:
            if q not in index:
                visit(q)
                low[p] = min(low[p], low[q])
            elif q in stack:
                low[p] = min(low[p], index[q])
        if low[p] == index[p]:
            own = []
            while True:
                own.append(stack.pop())
                if own[-1] == p:
                    break
            sets.append(own)

    for p in rules.derived:
        if p not in index:
            visit(p)
    level = {p: 0 for p in rules.stored if p not in BUILTINS}
    for own in sets:  # lower sets come first
        below = [level[q] for p in own for q in uses[p] if q not in own]
        for p in own:
            level[p] = 1 + max(below, default=0)
    for r in rules.rules:
        for a in r.body:
            if a.negated and a.pred in rules.derived and level[a.pred] >= level[r.head.pred]:
                raise RuleError(f"{a!r} in {r!r} is negated inside its own recursion")
    return level


_WIDTH = {T.ByteType: 0, T.ShortType: 1, T.IntegerType: 2, T.LongType: 3, T.FloatType: 5, T.DoubleType: 6}


def wider(a: T.DataType | None, b: T.DataType | None, where: str) -> T.DataType | None:
    if a is None or b is None or a == b:
        return a or b
    if type(a) in _WIDTH and type(b) in _WIDTH:
        return a if _WIDTH[type(a)] >= _WIDTH[type(b)] else b
    if isinstance(a, T.DecimalType) and type(b) in _WIDTH or isinstance(b, T.DecimalType) and type(a) in _WIDTH:
        return a if isinstance(a, T.DecimalType) else b
    raise RuleError(f"types {a.simpleString()} and {b.simpleString()} meet in {where}")


def const_type(value: object) -> T.DataType:
    return T.BooleanType() if isinstance(value, bool) else T.LongType() if isinstance(value, int) else T.DoubleType() if isinstance(value, float) else T.StringType()


def infer_types(rules: RuleSet, stored: dict[str, list[T.DataType]]) -> dict[str, list[T.DataType]]:
    """The type of every argument position: stored schemas spread over rule variables until nothing changes."""
    types: dict[str, list[T.DataType | None]] = {p: list(t) for p, t in stored.items()}
    for p, kinds in types.items():
        for k in kinds:
            if isinstance(k, (T.MapType, T.VariantType)):
                raise RuleError(f"{p} has an argument of type {k.simpleString()}, which cannot be compared")
    for r in rules.rules:
        for a in (r.head, *r.body):
            if not a.builtin:
                types.setdefault(a.pred, [None] * len(a.terms))
    changed = True
    while changed:
        changed = False
        for r in rules.rules:
            own: dict[Var, T.DataType | None] = {}
            for a in (r.head, *r.body):
                if a.builtin:
                    kinds = [const_type(t.value) if isinstance(t, Const) else own.get(t) for t in a.terms]
                    if a.pred == "eq":
                        joint = wider(kinds[0], kinds[1], repr(r)) if None not in kinds else kinds[0] or kinds[1]
                        for t in a.terms:
                            if isinstance(t, Var):
                                own[t] = wider(own.get(t), joint, f"{t!r} of {r!r}")
                    continue
                for t, k in zip(a.terms, types[a.pred], strict=True):
                    if isinstance(t, Var):
                        own[t] = wider(own.get(t), k, f"{t!r} of {r!r}")
            for a in (r.head, *r.body):
                if a.builtin or a.pred in stored:
                    continue
                for i, t in enumerate(a.terms):
                    new = wider(types[a.pred][i], own.get(t), f"{t!r} of {r!r}") if isinstance(t, Var) else types[a.pred][i]
                    if new != types[a.pred][i]:
                        types[a.pred][i], changed = new, True
    return {p: [k or T.LongType() for k in kinds] for p, kinds in types.items()}


@dataclass(frozen=True)
class Program:
    """A checked rule set in normal form."""

    rules: RuleSet
    levels: dict[str, int]
    types: dict[str, list[T.DataType]]


def analyze(rules: RuleSet, schemas: dict[str, list[T.DataType]], *, split: bool = False) -> Program:
    rules = classify(rules, set(schemas), split=split)
    wrong = check_safe(rules)
    if wrong:
        raise RuleError("; ".join(wrong))
    normal = normalise(rules)
    used = {p: schemas[p] for p in schemas if p in normal.stored}
    used |= {p: schemas[p[:-7]] for p in normal.stored if p.endswith("_stored") and p not in schemas}
    return Program(normal, recursion_levels(normal), infer_types(normal, used))
