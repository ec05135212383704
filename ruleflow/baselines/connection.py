"""A graph of rule and goal nodes that grows while solutions flow through it."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ..catalog import FactCatalog
from ..lang import Atom, Rule, Var
from ..near import Frame
from ..program import Program, analyze
from ..store import Delta, Held
from ..tree import PlanTree
from .fixpoint import BaselineResult, Fixpoint, as_rules, asked, needed, seed_frame

#: A predicate and the positions at which its goal nodes have a constant.
Form = tuple[str, tuple[int, ...]]


@dataclass
class RuleNode:
    """The rule nodes that one rule has under the goal nodes of a form, one for each of them.

    flow takes solutions of the goal nodes below to the one above.  calls are the arcs down: the form of each body literal's goal
    nodes, and the rule that makes their constants (none where a literal gets no constant: such a form has one goal node)."""

    flow: Rule
    calls: list[tuple[Form, Rule | None]] = field(default_factory=list)
    ready: bool = False


class ConnectionGraph(Fixpoint):
    """Goal nodes are subqueries (a literal with constants), rule nodes a rule under a goal node; equal subqueries are one goal node.

    A new goal node opens a rule node for each rule of its predicate, and a rule node the goal nodes of its body, all at once: what
    they get are the constants of the goal above and of the rule, never a sibling's solution.  Solutions flow from goal nodes
    to the rule nodes that asked, are joined there and flow on to the goal node above.  Nodes and solutions are rows, those of a form
    together; stored goal nodes are answered by the facts that hold their constants, as their rule node joins them."""

    def __init__(self, spark: SparkSession, program: Program, catalog: FactCatalog, max_rounds: int = 10_000) -> None:
        super().__init__(spark, Program(program.rules, program.levels, dict(program.types)), catalog, max_rounds)
        self.access.types = self.program.types
        self.rows = {}
        self.nodes: dict[Form, list[RuleNode]] = {}
        self.forms: dict[Form, None] = {}  # that have been asked for

    def names(self, form: Form) -> tuple[str, str]:
        """The relations of a form's goal nodes and of their solutions."""
        tail = "".join("b" if i in form[1] else "f" for i in range(len(self.program.types[form[0]])))
        return f"goal {form[0]}_{tail}", f"solution {form[0]}_{tail}"

    def known(self, form: Form) -> None:
        """Place for the form's goal nodes and, if it is derived, for their solutions."""
        self.forms[form] = None
        kinds = self.program.types[form[0]]
        own = {self.names(form)[0]: [kinds[i] for i in form[1]]} if form[1] else {}
        if form[0] in self.program.rules.derived:
            own[self.names(form)[1]] = kinds
        for pred, types in own.items():
            if pred not in self.rows:
                self.program.types[pred] = types
                self.rows[pred] = Held(self.spark, self.schema(pred))

    def open(self, form: Form) -> None:
        """The rule nodes of a form whose first goal nodes have come."""
        self.nodes[form] = []
        for rule in self.program.rules.of(form[0]) if form[0] in self.program.rules.derived else ():
            goal = [Atom(self.names(form)[0], tuple(rule.head.terms[i] for i in form[1]))] if form[1] else []
            bound: set[Var] = {v for a in goal for v in a.vars}
            steps = PlanTree._ready([a for a in rule.body if a.builtin or a.negated], bound)
            bound |= {v for a in steps for v in a.vars}
            body, calls = [], []
            for a in rule.body:
                if not (a.builtin or a.negated):
                    below: Form = (a.pred, tuple(i for i, v in enumerate(a.terms) if v in bound))
                    self.known(below)
                    calls.append((below, Rule(Atom(self.names(below)[0], tuple(a.terms[i] for i in below[1])), (*goal, *steps)) if below[1] else None))
                    a = Atom(self.names(below)[1], a.terms) if a.pred in self.program.rules.derived else a
                body.append(a)
            self.nodes[form].append(RuleNode(Rule(Atom(self.names(form)[1], rule.head.terms), (*goal, *body)), calls))

    def run(self, root: Form, seeds: DataFrame | None, count: bool = False) -> None:
        """Until no node and no solution is new.  seeds: constants of the root's goal nodes."""
        self.known(root)
        made = {self.names(root)[0]: [seeds]} if root[1] else {}
        waiting = [] if root[1] else [root]
        while made or waiting:
            if made and count:
                self.produced += sum(f.num_rows if isinstance(f, pa.Table) else f.count() for own in made.values() for f in own)
            delta = self.settled(made) if made else {}
            self.grow([*waiting, *(f for f in self.forms if f not in self.nodes and f[1] and (d := delta.get(self.names(f)[0])) is not None and d.count)])
            waiting = []
            made = self.work(delta)

    def grow(self, todo: list[Form]) -> None:
        """Opens forms that have their first goal nodes, and the forms without constants that their rule nodes ask."""
        while todo:
            form = todo.pop()
            if form not in self.nodes:
                self.open(form)
                todo += [below for node in self.nodes[form] for below, call in node.calls if call is None]

    def work(self, delta: dict[str, Delta]) -> dict[str, list[Frame]]:
        """One round: new goal nodes ask, and new solutions flow through rule nodes; a rule node that has just come and has no goal
        row takes all solutions that are there."""
        made: dict[str, list[Frame]] = defaultdict(list)
        for form, nodes in self.nodes.items():
            for node in nodes:
                for rule in (node.flow, *(r for _, r in node.calls if r is not None)):
                    if form[1] or (node.ready and rule is node.flow):
                        made[rule.head.pred] += self.fired(rule, delta)
                    elif not node.ready:
                        held = [self.rows.get(a.pred) if not a.negated else None for a in rule.body]
                        out = self.apply(rule, [None if h is None else (self.known_rows(h), h.count) for h in held])
                        made[rule.head.pred] += [out] if out is not None else []
                node.ready = True
        return {p: f for p, f in made.items() if f}

    def sizes(self) -> dict[str, int]:
        """Goal nodes, rule nodes and the arcs from rule nodes down to goal nodes."""
        goals = {f: self.rows[self.names(f)[0]].count if f[1] else 1 for f in self.nodes}
        return {"goal_nodes": sum(goals.values()), "rule_nodes": sum(n * len(self.nodes[f]) for f, n in goals.items()), "arcs": sum(n * len(node.calls) for f, n in goals.items() for node in self.nodes[f])}


def connection_graph(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """Rule and goal nodes made at run time; constants go down from a goal only, so siblings' values are met where solutions
    are joined (a reconstruction)."""
    pattern, seeds = asked(query, seeds)
    program = analyze(needed(as_rules(rules), pattern.pred), catalog.schemas())
    graph = ConnectionGraph(spark, program, catalog)
    terms = pattern.atoms[0].terms
    given = tuple(i for i, t in enumerate(terms) if t in pattern.given)
    root = (pattern.pred, given)
    first = seed_frame(spark, seeds, [(f"a{k}", program.types[pattern.pred][i]) for k, i in enumerate(given)], [pattern.given_vars.index(terms[i]) for i in given]) if given else None
    graph.run(root, first, metrics)
    out = graph.result(pattern, seeds, graph.names(root)[1])
    return BaselineResult(out.df, out.rounds, out.produced, out.kept, out.extra | graph.sizes())
