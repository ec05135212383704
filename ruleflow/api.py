"""The front door: Engine(...).solve(...)."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

from .catalog import FactCatalog
from .engine import EvalConfig, Evaluation, Metrics
from .lang import Atom, Rule, RuleSet, Var, parse_rules
from .pattern import Pattern
from .program import Program, analyze, fresh
from .topology import topology
from .tree import PlanTree, compile_plan


#: Up to this many seeds goals are opened for them in any case.
MANY_SEEDS = 1_000


@dataclass
class Answer:
    """df: a column for each variable of the pattern; constants of the pattern are named G<position>."""

    df: DataFrame
    tree: PlanTree
    evaluation: Evaluation

    @property
    def metrics(self) -> Metrics:
        return self.evaluation.metrics

    def metrics_frame(self) -> DataFrame:
        return self.metrics.frame(self.evaluation.spark)


class Engine:
    def __init__(self, spark: SparkSession, rules: RuleSet | str, catalog: FactCatalog, config: EvalConfig = EvalConfig(), *, split: bool = False) -> None:
        self.spark, self.catalog, self.config = spark, catalog, config
        self.rules = parse_rules(rules) if isinstance(rules, str) else rules
        self.split = split

    def _lower_strata(self) -> tuple[RuleSet, FactCatalog]:
        """Negated derived predicates are finished first and then count as stored."""
        rules, catalog = self.rules, self.catalog
        negated = dict.fromkeys(a.pred for r in rules.rules for a in r.body if a.negated and a.pred in rules.derived)
        if not negated:
            return rules, catalog
        analyze(rules, catalog.schemas(), split=self.split)  # refuses negation inside recursion
        catalog = catalog.copy()
        for pred in negated:
            own = _reachable(rules, pred)
            below = RuleSet(tuple(r for r in rules.rules if r.head.pred in own))
            args = tuple(Var(f"X{i}") for i in range(rules.arity(pred)))
            full = Engine(self.spark, below, catalog, replace(self.config, stop_at_first=False)).solve(Pattern.of(Atom(pred, args), ()))
            catalog.add(f"{pred}_done", full.df)
        renamed = []
        for r in rules.rules:
            body = tuple(Atom(f"{a.pred}_done", a.terms, True) if a.negated and a.pred in negated else a for a in r.body)
            renamed.append(type(r)(r.head, body))
        return RuleSet(tuple(renamed)), catalog

    def program(self) -> tuple[Program, FactCatalog]:
        rules, catalog = self._lower_strata()
        return analyze(rules, catalog.schemas(), split=self.split), catalog

    def compile(self, query: str | Pattern) -> PlanTree:
        program, catalog = self.program()
        pattern = Pattern.parse(query)[0] if isinstance(query, str) else query
        return self._plan(program, catalog, pattern)

    def _plan(self, program: Program, catalog: FactCatalog, pattern: Pattern, whole: bool = False) -> PlanTree:
        stats = {p: catalog.stats(p) for p in program.rules.stored if p in catalog} if self.config.ordering == "by_statistics" else {}
        return compile_plan(program, pattern, self.config.ordering, stats=stats, conjunctive=self.config.conjunctive, whole=whole)

    def solve(self, query: str | Pattern, seeds: DataFrame | list[tuple] | None = None, *, resume: str | None = None) -> Answer:
        """`p(3, Y)` carries its one seed; for `p(X*, Y)` seeds gives the values of the given variables, in order."""
        program, catalog = self.program()
        pattern, values = Pattern.parse(query) if isinstance(query, str) else (query, {})
        if resume is None and isinstance(seeds, DataFrame) and self._whole_is_less(program, catalog, pattern, seeds):
            answer = self.solve(Pattern.of(pattern.atoms[0], ()))
            own = seeds.toDF(*[v.name for v in pattern.given_vars]).dropna().distinct()
            return Answer(answer.df.join(own, own.columns, "left_semi").select(*[v.name for v in pattern.vars]), answer.tree, answer.evaluation)
        cfg = self.config
        if resume is None and cfg.tail and not self.split and cfg.inline_stored and cfg.granularity == "set" and not cfg.save_to and (own := handed_on(program.rules, pattern)) is not None:
            return Engine(self.spark, own, catalog, replace(cfg, ordering="as_written", tail=False)).solve(query, seeds)
        tree = self._plan(program, catalog, pattern, whole=True)
        run = Evaluation(self.spark, program, tree, catalog, self.config)
        schema = run.goal_schema(0)
        if resume is not None:
            run.restore(resume)
            start = None
        elif not pattern.given:
            start = self.spark.createDataFrame([(0,)], schema)
        elif isinstance(seeds, DataFrame):
            start = seeds.toDF(*schema.names).dropna()
        else:
            rows = seeds if seeds is not None else [tuple(values[v] for v in pattern.given_vars)]
            start = self.spark.createDataFrame([tuple(r) for r in rows], schema)
        run.run(start)
        df = run.root_rows()
        if isinstance(seeds, DataFrame) or resume is None and pattern.given:
            # goals that evaluation raised for itself are no answers
            own = start.distinct().toDF(*[v.name for v in pattern.given_vars])
            df = df.join(own, own.columns, "left_semi")
        return Answer(df.select(*[v.name for v in pattern.vars]), tree, run)

    def _whole_is_less(self, program: Program, catalog: FactCatalog, pattern: Pattern, seeds: DataFrame) -> bool:
        """Whether to compute the relation and pick the seeds' rows.

        Goals of several given values multiply (each value of one with each of another); if the seeds alone are more than the
        facts that the recursion starts from, next to nothing is left that does not matter."""
        cfg = self.config
        exits = {r.body[0].pred for r in program.rules.of(pattern.atoms[0].pred) if len(r.body) == 1 and r.body[0].pred in program.rules.stored}
        if len(pattern.given) < 2 or not exits or cfg.granularity != "set" or not cfg.inline_stored or cfg.stop_at_first or cfg.save_to:
            return False
        count = seeds.distinct().count()
        return count > MANY_SEEDS and count > sum(catalog.facts(p, program.types[p]).count() for p in exits)

    def solve_sql(self, pred: str, given: dict[int | str, object], view: str | None = None) -> DataFrame:
        """given: argument position to value; the answer becomes a temporary view."""
        n = self.rules.arity(pred)
        values = {int(str(k).lstrip("X")) if not isinstance(k, int) else k: v for k, v in given.items()}
        args = tuple(Var(f"X{i}") for i in range(n))
        pattern = Pattern.of(Atom(pred, args), [args[i] for i in values])
        out = self.solve(pattern, [tuple(values[i] for i in sorted(values))] if values else None).df
        out.createOrReplaceTempView(view or pred)
        return out

    def explain(self, query: str | Pattern) -> str:
        tree = self.compile(query)
        top = topology(tree)
        return tree.explain() + f"\nworkers: {top['lead']} by lead, {top['inbox']} by inbox, {top['channel']} by channel"


def handed_on(rules: RuleSet, pattern: Pattern) -> RuleSet | None:
    """Rules with the same answers for given heads, if every recursive rule of the predicate ends in it with the head's sought variables.

    An answer of the inner goal is then one of the outer goal, so a goal is handed on instead of being asked: the heads that
    each given head comes to are walked from it, and the other rules answer from there.  Goals of their own would hold the
    answers of all goals behind them, which on a chain is the square of its length.  None if the rules are not of this form."""
    pred, terms = pattern.pred, pattern.atoms[0].terms
    given, sought = [i for i, t in enumerate(terms) if t in pattern.given], [i for i, t in enumerate(terms) if t not in pattern.given]
    own = rules.of(pred)
    if not given or not sought or len(set(terms)) < len(terms) or any(not isinstance(t, Var) for t in terms):
        return None
    exits, walks = [], []
    for r in own:
        inner, others = [a for a in r.body if a.pred == pred], [a for a in r.body if a.pred != pred]
        plain = all(isinstance(t, Var) for a in (r.head, *r.body) for t in a.terms) and len(set(r.head.terms)) == len(r.head.terms)
        if not plain or not others or any(a.builtin or a.negated or a.pred in rules.derived for a in others):
            return None
        if not inner:
            exits.append(r)
            continue
        used = {v for a in others for v in a.vars}
        ends = [inner[0].terms[i] for i in given]
        if len(inner) > 1 or inner[0].negated or any(inner[0].terms[i] != r.head.terms[i] or r.head.terms[i] in used for i in sought) or not set(ends) <= used - {r.head.terms[i] for i in given} or len(set(ends)) < len(ends):
            return None
        walks.append(([r.head.terms[i] for i in given], ends, others))
    if not exits or not walks:
        return None
    name = f"{pred}_walk"
    while name in rules.derived or name in rules.stored:
        name += "_"

    def after(starts: list[Var], body: list[Atom], keep: list[Var]) -> tuple[list[Var], list[Atom]]:
        """body from where a walk has come to, and the heads that it started from."""
        taken = {v.name for a in body for v in a.vars} | {v.name for v in (*starts, *keep)}
        names = {}
        for v in starts:
            names[v] = fresh(v, taken)
            taken.add(names[v].name)
        return starts, [Atom(name, (*starts, *names.values())), *(a.renamed(names) for a in body)]

    out = []
    for starts, ends, others in walks:
        out.append(Rule(Atom(name, (*starts, *ends)), tuple(others)))
        heads, body = after(starts, others, ends)
        out.append(Rule(Atom(name, (*heads, *ends)), tuple(body)))
    for r in exits:
        out.append(r)
        _, body = after([r.head.terms[i] for i in given], list(r.body), [r.head.terms[i] for i in sought])
        out.append(Rule(r.head, tuple(body)))
    return RuleSet(tuple(out))


def _reachable(rules: RuleSet, pred: str) -> set[str]:
    out, todo = set(), [pred]
    while todo:
        p = todo.pop()
        if p in out or p not in rules.derived:
            continue
        out.add(p)
        todo += [a.pred for r in rules.of(p) for a in r.body]
    return out
