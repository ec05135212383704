"""Static compilation: a query pattern becomes a tree of subquery patterns.

Every rule of a pattern's predicate gives a branch: its literals in the order that the selection function picks,
with what each of them gets from the parent and from the literals before it.  Only the first node of each
signature (its lead) is opened.  Comparisons and negated literals are no nodes: they are steps between two nodes of
a branch, put as early as their variables allow.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from .lang import Atom, Const, Rule, Var
from .ordering import ORDERINGS, Ordering, Relation, Setting
from .pattern import Pattern
from .program import Program, fresh


@dataclass
class Node:
    id: int
    pattern: Pattern
    lead: int
    parent: int | None = None
    branch: int = 0
    position: int = 0
    stored: bool = False
    branches: list[Branch] = field(default_factory=list)


@dataclass
class Branch:
    """children in order; steps[i] run before child i, the last ones before the answer to the parent."""

    rule: Rule
    children: list[int] = field(default_factory=list)
    steps: list[list[Atom]] = field(default_factory=list)


class PlanTree:
    def __init__(self, program: Program, ordering: Ordering, stats: dict[str, Relation], conjunctive: bool, whole: bool = False) -> None:
        self.program, self.ordering, self.stats, self.conjunctive, self.whole = program, ordering, stats, conjunctive, whole
        self.nodes: list[Node] = []
        self._leads: dict[tuple, int] = {}

    # structure
    def __getitem__(self, i: int) -> Node:
        return self.nodes[i]

    def leads(self) -> list[Node]:
        return [n for n in self.nodes if n.lead == n.id]

    def led_by(self, lead: int) -> list[Node]:
        return [n for n in self.nodes if n.lead == lead]

    def branch_of(self, n: Node) -> Branch | None:
        return None if n.parent is None else self.nodes[n.parent].branches[n.branch]

    def prev(self, n: Node) -> Node | None:
        b = self.branch_of(n)
        return self.nodes[b.children[n.position - 1]] if b and n.position else None

    def next(self, n: Node) -> Node | None:
        b = self.branch_of(n)
        return self.nodes[b.children[n.position + 1]] if b and n.position + 1 < len(b.children) else None

    def is_first(self, n: Node) -> bool:
        return self.prev(n) is None

    def is_last(self, n: Node) -> bool:
        return self.next(n) is None

    def carry_vars(self, n: Node) -> tuple[Var, ...]:
        """Variables known before n whose values are still needed after it."""
        b = self.branch_of(n)
        if b is None:
            return ()
        parent = self.nodes[n.parent].pattern
        before = {v for c in b.children[: n.position] for v in self.nodes[c].pattern.sought_vars}
        for steps in b.steps[: n.position + 1]:
            before |= {v for a in steps for v in a.vars if v not in parent.given}
        later = [self.nodes[c].pattern for c in b.children[n.position + 1 :]]
        need = {v for p in later for v in p.given if v in parent.given or v in before}
        need |= {v for steps in b.steps[n.position + 1 :] for a in steps for v in a.vars if v in parent.given or v in before}
        need |= {v for v in parent.sought_vars if v in before}
        order = dict.fromkeys((*parent.vars, *(v for c in b.children for v in self.nodes[c].pattern.vars), *sorted(need, key=lambda v: v.name)))
        return tuple(v for v in order if v in need)

    def covered(self, n: Node) -> bool:
        """n is given something, but stands under a root that computes its whole relation."""
        return bool(n.pattern.given) and not self.nodes[n.lead].pattern.given

    # construction
    def _under_root(self, pattern: Pattern) -> bool:
        root = self.nodes[0].pattern if self.nodes else None
        if not self.whole or root is None or root.given or pattern.pred != root.pred or len(pattern.atoms) > 1:
            return False
        return all(isinstance(t, Var) for t in pattern.atoms[0].terms) and all(len(set(p.atoms[0].terms)) == len(p.atoms[0].terms) for p in (root, pattern))

    def add(self, pattern: Pattern, parent: int | None, branch: int, position: int) -> int:
        me = len(self.nodes)
        sig = pattern.signature
        lead = 0 if self._under_root(pattern) else self._leads.setdefault(sig, me)
        node = Node(me, pattern, lead, parent, branch, position, stored=pattern.pred not in self.program.rules.derived)
        self.nodes.append(node)
        if node.lead == me and not node.stored:
            for rule in self.program.rules.of(pattern.pred):
                self._open(node, rule)
        return me

    def _open(self, node: Node, rule: Rule) -> None:
        names: dict[Var, Var] = dict(zip(rule.head.terms, node.pattern.atoms[0].terms, strict=True))
        taken = {v.name for v in node.pattern.vars}
        for a in rule.body:
            for v in a.vars:
                if v not in names:
                    names[v] = fresh(v, taken) if v.name in taken else v
                    taken.add(names[v].name)
        body = [a.renamed(names) for a in rule.body]
        at = len(node.branches)
        branch = Branch(rule)
        node.branches.append(branch)
        setting = Setting(self.program.levels, node.pattern.pred, self.stats)
        bound = set(node.pattern.given)
        waiting = [a for a in body if a.builtin or a.negated]
        rest = [a for a in body if not (a.builtin or a.negated)]
        branch.steps.append(self._ready(waiting, bound))
        while rest:
            group = self.ordering(rest, bound, setting)
            if not self.conjunctive:
                group = group[:1]
            rest = [a for a in rest if not any(a is g for g in group)]
            pattern = Pattern.of(tuple(group) if len(group) > 1 else group[0], bound)
            branch.children.append(self.add(pattern, node.id, at, len(branch.children)))
            bound |= set(pattern.vars)
            branch.steps.append(self._ready(waiting, bound))

    @staticmethod
    def _ready(waiting: list[Atom], bound: set[Var]) -> list[Atom]:
        out, grew = [], True
        while grew:
            grew = False
            for a in list(waiting):
                free = [t for t in a.terms if isinstance(t, Var) and t not in bound]
                binds = a.pred == "eq" and not a.negated and len(free) == 1 and any(isinstance(t, Const) or t in bound for t in a.terms)
                if not free or binds:
                    waiting.remove(a)
                    bound.update(free)
                    out.append(a)
                    grew = True
        return out

    # what is printed
    def label(self, n: Node) -> str:
        carry = ", ".join(map(repr, self.carry_vars(n)))
        return f"{n.id} {n.pattern!r}" + (f" = {n.lead}" if n.lead != n.id else "") + (" stored" if n.stored else "") + (f" carry {{{carry}}}" if carry else "")

    def explain(self) -> str:
        lines: list[str] = []

        def show(i: int, depth: int) -> None:
            n = self.nodes[i]
            lines.append("  " * depth + self.label(n))
            for k, b in enumerate(n.branches):
                lines.append("  " * depth + f" - branch {k}: {b.rule!r}")
                for c in b.children:
                    show(c, depth + 2)

        show(0, 0)
        free = [n for n in self.leads() if not n.pattern.given]
        lines += [f"warning: {n.pattern!r} has no given variable and computes a whole relation" for n in free]
        return "\n".join(lines)


def compile_plan(program: Program, pattern: Pattern, ordering: str | Ordering = "grounded_first", *, stats: dict[str, Relation] | None = None, conjunctive: bool = True, whole: bool = False) -> PlanTree:
    """whole: where nothing is given, goals of the root's predicate read the relation that the root computes, whatever they are given."""
    tree = PlanTree(program, ORDERINGS[ordering] if isinstance(ordering, str) else ordering, stats or {}, conjunctive, whole)
    tree.add(pattern, None, 0, 0)
    return tree


def verify_flow(tree: PlanTree) -> list[str]:
    """Violations of the three properties that forwarding relies on (none on a sound tree)."""
    wrong = []
    for n in tree.nodes:
        if n.parent is None:
            continue
        parent, branch = tree[n.parent].pattern, tree.branch_of(n)
        made = {v for steps in branch.steps[: n.position + 1] for a in steps for v in a.vars}
        carried, own = set(tree.carry_vars(n)), set(n.pattern.given)
        before = tree.prev(n)
        if before is None:
            wrong += [f"{v!r} of first node {n.id} comes from nowhere" for v in own | carried if v not in parent.given and v not in made]
        else:
            source = set(before.pattern.sought_vars) | set(tree.carry_vars(before)) | set(before.pattern.given) | set(parent.given) | made
            wrong += [f"{v!r} of node {n.id} comes from nowhere" for v in own | carried if v not in source]
        if tree.is_last(n):
            end = set(n.pattern.vars) | carried | set(parent.given) | {v for a in branch.steps[-1] for v in a.vars}
            wrong += [f"{v!r} is sought by node {n.parent} and not known after node {n.id}" for v in parent.sought_vars if v not in end]
    return wrong
