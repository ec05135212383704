"""Baselines that compile constant passing into new rules and then work bottom-up."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..catalog import BROADCAST_ROWS, FactAccess, FactCatalog, column
from ..engine import apply_steps, templates
from ..lang import Atom, Rule, RuleSet, Var
from ..pattern import Pattern
from ..program import analyze
from ..store import Delta, Held, Settler, union
from ..tree import Node, PlanTree, compile_plan
from .fixpoint import BaselineResult, Fixpoint, NotApplicable, as_rules, asked, needed, seed_frame

START = "start_"


def adorned(tree: PlanTree, lead: int) -> str:
    p = tree[lead].pattern
    return f"{p.pred}_{p.binding}_{lead}"


def _guard(tree: PlanTree, lead: int, given: tuple[Var, ...]) -> list[Atom]:
    return [Atom("need_" + adorned(tree, lead), given)] if given else []


def _literal(tree: PlanTree, n: Node) -> list[Atom]:
    """A node as body literals: stored ones as they are, derived ones under their adorned name."""
    if n.stored:
        return list(n.pattern.atoms)
    return [Atom(adorned(tree, n.lead), n.pattern.atoms[0].terms)]


def rewritten_rules(tree: PlanTree, style: str) -> RuleSet:
    """guards: one guard predicate per pattern; continuations: one more predicate per gap between two literals."""
    rules: list[Rule] = []
    root = tree[0].pattern
    if root.given:
        rules.append(Rule(Atom("need_" + adorned(tree, 0), root.given_vars), (Atom(START, root.given_vars),)))
    shape = templates(tree)
    for lead in tree.leads():
        p = lead.pattern
        head = Atom(adorned(tree, lead.id), p.atoms[0].terms)
        for b in lead.branches:
            guard = _guard(tree, lead.id, p.given_vars)
            if style == "continuations":
                body: list[Atom] = guard + b.steps[0]
                for k, c in enumerate(b.children):
                    n = tree[c]
                    live = (*n.pattern.given_vars, *shape[c].payload)
                    if live:
                        rest = Atom(f"cont_{c}", live)
                        if body:
                            rules.append(Rule(rest, tuple(body)))
                            body = [rest]
                    if not n.stored and n.pattern.given:
                        rules.append(Rule(_guard(tree, n.lead, n.pattern.given_vars)[0], tuple(body)))
                    body = body + _literal(tree, n) + b.steps[k + 1]
                rules.append(Rule(head, tuple(body)))
                continue
            body = guard + b.steps[0]
            for k, c in enumerate(b.children):
                n = tree[c]
                if not n.stored and n.pattern.given:
                    made = Rule(_guard(tree, n.lead, n.pattern.given_vars)[0], tuple(body))
                    if made.body != (made.head,):
                        rules.append(made)
                body = body + _literal(tree, n) + b.steps[k + 1]
            rules.append(Rule(head, tuple(body)))
    return RuleSet(tuple(dict.fromkeys(rules)))


def _rewritten(spark: SparkSession, rules, catalog: FactCatalog, query, seeds, style: str, ordering, metrics: bool) -> BaselineResult:
    pattern, seeds = asked(query, seeds)
    program = analyze(needed(as_rules(rules), pattern.pred), catalog.schemas())
    tree = compile_plan(program, pattern, ordering, conjunctive=False)
    own = rewritten_rules(tree, "continuations" if style == "continuations" else "guards")
    catalog = catalog.copy()
    if pattern.given:
        types = [program.types[pattern.pred][pattern.atoms[0].terms.index(v)] for v in pattern.given_vars]
        catalog.add(START, seed_frame(spark, seeds, [(f"a{i}", t) for i, t in enumerate(types)]))
    run = Fixpoint(spark, analyze(own, catalog.schemas()), catalog)
    run.seminaive(metrics)
    out = run.result(pattern, seeds, adorned(tree, 0))
    return BaselineResult(out.df, out.rounds, out.produced, out.kept, out.extra | {"predicates": len(own.derived), "guards": {k: v for k, v in out.extra["facts"].items() if k.startswith("need_")}, "tree": tree})


def magic_rewrite(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, ordering="grounded_first", metrics: bool = False) -> BaselineResult:
    return _rewritten(spark, rules, catalog, query, seeds, "guards", ordering, metrics)


def supplementary_rewrite(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, ordering="grounded_first", metrics: bool = False) -> BaselineResult:
    return _rewritten(spark, rules, catalog, query, seeds, "continuations", ordering, metrics)


def counting_rewrite(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, ordering="grounded_first", metrics: bool = False) -> BaselineResult:
    """Goals carry their depth (and the rules taken), answers climb back by depth.  Linear programs, acyclic data.

    A reconstruction: on cyclic data the depth passes the number of distinct goals, which is reported as NotApplicable."""
    pattern, seeds = asked(query, seeds)
    program = analyze(needed(as_rules(rules), pattern.pred), catalog.schemas())
    tree = compile_plan(program, pattern, ordering, conjunctive=False)
    lead, access, settler = tree[0], FactAccess(catalog, program.types), Settler(spark)
    ups = []
    for b in lead.branches:
        derived = [i for i, c in enumerate(b.children) if not tree[c].stored]
        if not derived:
            continue
        if len(derived) > 1 or tree[b.children[derived[0]]].lead != 0:
            raise NotApplicable("counting needs one recursive literal with the query's own pattern")
        after = {v for c in b.children[derived[0] + 1 :] for v in tree[c].pattern.vars} | {v for st in b.steps[derived[0] + 1 :] for a in st for v in a.vars}
        made = set(tree[b.children[derived[0]]].pattern.sought_vars)
        fresh = {v for c in b.children[derived[0] + 1 :] for v in tree[c].pattern.sought_vars}
        if (after - made - fresh) or any(v not in made | fresh for v in pattern.sought_vars):
            raise NotApplicable("what follows the recursive literal needs values from before it")
        ups.append((b, derived[0]))
    if not pattern.given:
        raise NotApplicable("nothing is given")
    given, key_types = pattern.given_vars, [program.types[pattern.pred][pattern.atoms[0].terms.index(v)] for v in pattern.given_vars]
    columns = [column(v) for v in given]
    own = [f"o{i}" for i in range(len(given))]  # the seed a goal belongs to
    schema = T.StructType([*(T.StructField(c, t) for c, t in zip(own, key_types, strict=True)), T.StructField("path", T.StringType()), *(T.StructField(c, t) for c, t in zip(columns, key_types, strict=True))])
    heads = seed_frame(spark, seeds, list(zip(columns, key_types, strict=True)))
    start = heads.select(*[F.col(c).alias(o) for c, o in zip(columns, own, strict=True)], F.lit("").alias("path"), *columns)
    levels: list[Delta] = [settler.run([{"g": start}])["g"]]
    seen = Held(spark, T.StructType(schema.fields[len(own) + 1 :]))
    derivations = levels[0].count
    while levels[-1].count:
        level = levels[-1]
        seen_rows = level.frame.select(*columns).distinct()
        if seen.count:
            seen_rows = seen_rows.join(F.broadcast(seen.frame()) if seen.count <= BROADCAST_ROWS else seen.frame(), columns, "left_anti")
        seen.append(settler.run([{"s": seen_rows}])["s"])
        if len(levels) > seen.count:
            raise NotApplicable("the data is cyclic: goals are deeper than there are distinct goals")
        downs = []
        for k, (b, at) in enumerate(ups):
            frame = apply_steps(level.frame, b.steps[0], access)
            known = set(given)
            for i, c in enumerate(b.children[:at]):
                frame = access.extend(frame, known, tree[c].pattern.atoms, level.count <= BROADCAST_ROWS and i == 0)
                known |= set(tree[c].pattern.vars)
                frame = apply_steps(frame, b.steps[i + 1], access)
            inner = tree[b.children[at]].pattern
            downs.append(frame.select(*own, F.concat("path", F.lit(f"{k}.")).alias("path"), *[F.col(column(v)).alias(c) for v, c in zip(inner.given_vars, columns, strict=True)]).distinct())
        if not downs:
            break
        levels.append(settler.run([{"g": union(downs)}])["g"])
        derivations += levels[-1].count
    sought = list(pattern.sought_vars)
    climbing: DataFrame | None = None
    rounds = len(levels)
    for level in reversed(levels):
        if not level.count:
            continue
        out = []
        for b in lead.branches:
            if any(b is u for u, _ in ups):
                continue
            frame = apply_steps(level.frame, b.steps[0], access)
            known = set(given)
            for i, c in enumerate(b.children):
                frame = access.extend(frame, known, tree[c].pattern.atoms, level.count <= BROADCAST_ROWS and i == 0)
                known |= set(tree[c].pattern.vars)
                frame = apply_steps(frame, b.steps[i + 1], access)
            out.append(frame.select(*own, "path", *[F.col(column(v)).alias(v.name) for v in sought]))
        if climbing is not None:
            for k, (b, at) in enumerate(ups):
                inner = tree[b.children[at]].pattern
                frame = climbing.filter(F.col("path").endswith(f"{k}.") & (F.length(F.regexp_replace("path", r"[^.]", "")) > 0))
                frame = frame.filter(F.element_at(F.split(F.regexp_replace("path", r"\.$", ""), r"\."), -1) == str(k))
                frame = frame.select(*own, F.regexp_replace("path", rf"(^|(?<=\.)){k}\.$", "").alias("path"), *[F.col(v.name).alias(column(w)) for v, w in zip(sought, inner.sought_vars, strict=True)])
                frame = apply_steps(frame, b.steps[at + 1], access)
                known = set(inner.sought_vars)
                for i, c in enumerate(b.children[at + 1 :], at + 1):
                    frame = access.extend(frame, known, tree[c].pattern.atoms, False)
                    known |= set(tree[c].pattern.vars)
                    frame = apply_steps(frame, b.steps[i + 1], access)
                out.append(frame.select(*own, "path", *[F.col(column(v)).alias(v.name) for v in sought]))
        d = settler.run([{"a": union(out).distinct()}])["a"]
        climbing = d.frame if d.count else None
        rounds += 1
    if climbing is None:
        climbing = spark.createDataFrame([], T.StructType([*schema.fields[: len(own) + 1], *(T.StructField(v.name, program.types[pattern.pred][pattern.atoms[0].terms.index(v)]) for v in sought)]))
    df = climbing.filter("path = ''").select(*[F.col(o).alias(v.name) for o, v in zip(own, given, strict=True)], *[v.name for v in sought]).select(*[v.name for v in pattern.vars]).distinct()
    return BaselineResult(df, rounds, derivations, seen.count, {"goals": seen.count})
