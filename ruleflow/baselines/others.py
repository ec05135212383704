"""Restarting evaluation, partitioned and duplicated parallel evaluation, graphs, and the engine's own SQL recursion."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..api import Engine
from ..catalog import BROADCAST_ROWS, FactAccess, FactCatalog, column, paired
from ..engine import EvalConfig, Evaluation, apply_steps, templates
from ..lang import Var
from ..near import NEAR_ROWS, NearFacts, as_frame, distinct, joined
from ..pattern import Pattern
from ..program import Program, analyze
from ..store import Delta, Held, Settler, union, write_out
from ..tree import compile_plan
from .fixpoint import BaselineResult, Fixpoint, NotApplicable, as_rules, asked, invariant_positions, needed, seed_frame, sized


def restart_subquery(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, ordering="grounded_first", metrics: bool = False, max_rounds: int = 10_000) -> BaselineResult:
    """Relevant facts only, but every round works all rules through again from their inputs until neither inputs nor
    answers grow."""
    pattern, seeds = asked(query, seeds)
    program = analyze(needed(as_rules(rules), pattern.pred), catalog.schemas())
    tree = compile_plan(program, pattern, ordering, conjunctive=False)
    shape, access, settler = templates(tree), FactAccess(catalog, program.types), Settler(spark)
    leads = [n for n in tree.leads() if not n.stored]
    near = NearFacts(access, tuple(program.rules.stored)) if catalog.cache and not any(steps for n in leads for b in n.branches for steps in b.steps) else None
    near = near if near is not None and near.load() else None  # few facts: rounds are joined in the driver, as far as their rows are few
    here = lambda held: near is not None and held.local and held.tail is not None
    picked = lambda rows, names: rows.select(list(names.values())).rename_columns([column(v) for v in names]) if isinstance(rows, pa.Table) else rows.select(*[F.col(c).alias(column(v)) for v, c in names.items()])
    kind = lambda n, v: next(program.types[a.pred][a.terms.index(v)] for a in n.pattern.atoms if v in a.terms)
    key_of = {n.id: T.StructType([T.StructField(c, kind(n, v)) for v, c in shape[n.id].given.items()] or [T.StructField("k0", T.IntegerType())]) for n in leads}
    row_of = {n.id: T.StructType(key_of[n.id].fields + [T.StructField(c, kind(n, v)) for v, c in shape[n.id].sought.items()]) for n in leads}
    inputs, answers = {n.id: Held(spark, key_of[n.id]) for n in leads}, {n.id: Held(spark, row_of[n.id]) for n in leads}
    start = seed_frame(spark, seeds, [(f.name, f.dataType) for f in key_of[0].fields]) if pattern.given else spark.createDataFrame([(0,)], key_of[0])
    inputs[0].append(settler.run([{"s": start.distinct()}])["s"])
    produced = rounds = 0
    while True:
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"no end after {max_rounds} rounds")
        asks, made = defaultdict(list), defaultdict(list)
        for lead in leads:
            if not inputs[lead.id].count:
                continue
            s = shape[lead.id]
            base = inputs[lead.id].table() if here(inputs[lead.id]) else inputs[lead.id].frame()
            base = picked(base, s.given) if s.given else base
            for b in lead.branches:
                frame, known, small = base if isinstance(base, pa.Table) else apply_steps(base, b.steps[0], access), set(lead.pattern.given), inputs[lead.id].count <= BROADCAST_ROWS
                for k, c in enumerate(b.children):
                    n = tree[c]
                    if n.stored:
                        got = near.extend(frame, known, n.pattern.atoms) if isinstance(frame, pa.Table) else None
                        frame = got if got is not None else access.extend(as_frame(spark, frame), known, n.pattern.atoms, small)
                    else:
                        t = shape[c]
                        asks[n.lead].append(Evaluation.shaped(frame, key_of[n.lead], {x: column(v) for v, x in t.given.items()}))
                        own = answers[n.lead]
                        if not own.count:
                            frame = None
                            break
                        on, names = [column(v) for v in n.pattern.vars if v in known], {**t.given, **t.sought}
                        got = joined(picked(own.table(), names), frame, on) if isinstance(frame, pa.Table) and here(own) and on else None
                        if got is None:
                            rows, frame = picked(own.frame(), names), as_frame(spark, frame)
                            rows = F.broadcast(rows) if own.count <= BROADCAST_ROWS else rows
                            got = frame.join(rows, on) if on else paired(frame, rows, False)
                        frame = got
                    known |= set(n.pattern.vars)
                    small = False
                    frame = frame if isinstance(frame, pa.Table) else apply_steps(frame, b.steps[k + 1], access)
                if frame is not None:
                    made[lead.id].append(Evaluation.shaped(frame, row_of[lead.id], {c: column(v) for v, c in {**s.given, **s.sought}.items()}))
        if metrics:
            produced += sum(f.num_rows if isinstance(f, pa.Table) else f.count() for own in made.values() for f in own)
        wanted, done = {}, {}
        for box, book, name, schemas in ((asks, inputs, "i", key_of), (made, answers, "a", row_of)):
            for i, frames in box.items():
                old = book[i]
                if near is not None and old.local and all(isinstance(f, pa.Table) for f in frames) and sum(f.num_rows for f in frames) <= NEAR_ROWS:
                    old.tail_rows = NEAR_ROWS
                    rows = distinct(pa.concat_tables(frames))
                    rows = rows.join(old.table(), rows.column_names, join_type="left anti") if old.count else rows
                    done[name, i] = Delta(spark, schemas[i], rows.num_rows, table=rows.combine_chunks())
                    continue
                rows = union([as_frame(spark, f) for f in frames]).distinct()
                if old.count:
                    rows = rows.join(F.broadcast(old.frame()) if old.count <= BROADCAST_ROWS else old.frame(), rows.columns, "left_anti")
                wanted[name, i] = rows
        done |= settler.run([wanted])
        for (name, i), d in done.items():
            (inputs if name == "i" else answers)[i].append(d)
        if not any(d.count for d in done.values()):
            break
    s = shape[0]
    df = answers[0].frame() if answers[0].count else spark.createDataFrame([], row_of[0])
    df = df.select(*[F.col(c).alias(v.name) for v, c in {**s.given, **s.sought}.items()])
    if pattern.given:
        df = df.join(sized(start.toDF(*[v.name for v in pattern.given_vars])), [v.name for v in pattern.given_vars], "left_semi")
    return BaselineResult(df.select(*[v.name for v in pattern.vars]).distinct(), rounds, produced, sum(h.count for h in answers.values()), {"goals": sum(h.count for h in inputs.values())})


def partitioned_local(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """Partitions that never talk: rows are dealt by an argument that recursion leaves alone, and each partition
    runs its own fixpoint over a broadcast step relation.  One linear rule only.  A step relation of over BROADCAST_ROWS rows is
    not given to every partition: the same rows are then found by rounds of joins with it."""
    rules = as_rules(rules)
    pattern, seeds = asked(query, seeds)
    own = needed(rules, pattern.pred)
    keep = sorted(invariant_positions(own, pattern.pred))
    recursive = [r for r in own.rules if any(a.pred in own.derived for a in r.body)]
    if len(recursive) != 1 or not keep:
        raise NotApplicable("needs one linear recursive rule with an argument that never changes")
    program = analyze(own, catalog.schemas())
    rule = next(r for r in program.rules.rules if any(a.pred in own.derived for a in r.body))
    inner = next(a for a in rule.body if a.pred == pattern.pred)
    moving = [i for i in range(len(inner.terms)) if i not in keep]
    others = tuple(a for a in rule.body if a is not inner)
    touched = {v for a in others for v in a.vars}
    if any(rule.head.terms[i] in touched for i in keep):
        raise NotApplicable("the step uses the argument that rows are dealt by")
    run = Fixpoint(spark, program, catalog)
    exits = union([as_frame(spark, run.apply(r, [None] * len(r.body))) for r in program.rules.rules if r is not rule])
    given = [i for i, t in enumerate(pattern.atoms[0].terms) if t in pattern.given]
    if given and set(given) <= set(keep):
        fields = [(f"a{i}", program.types[pattern.pred][i]) for i in given]
        order = [pattern.given_vars.index(pattern.atoms[0].terms[i]) for i in given]
        exits = exits.join(sized(seed_frame(spark, seeds, fields, order)), [n for n, _ in fields], "left_semi")
    start, known = None, set()
    for a in [a for a in others if not a.builtin]:
        facts = run.access.relation(a)
        on = [column(v) for v in a.vars if v in known]
        start = facts if start is None else start.join(facts, on)
        known |= set(a.vars)
    start = apply_steps(start, [a for a in others if a.builtin], run.access)
    step = start.select(*[F.col(column(inner.terms[i])).alias(f"f{i}") for i in moving], *[F.col(column(rule.head.terms[i])).alias(f"t{i}") for i in moving]).distinct()
    limit = BROADCAST_ROWS
    rows = step.limit(limit + 1).collect()  # the check of its size
    from .fixpoint import select

    if len(rows) > limit:
        rounds, whole = _stepped(spark, run.schema(pattern.pred), exits, step, moving)
        return BaselineResult(select(whole, pattern, seeds, program.types[pattern.pred]), rounds)
    m, table = len(moving), defaultdict(list)
    for r in rows:
        table[tuple(r[:m])].append(tuple(r[m:]))
    shared = spark.sparkContext.broadcast(dict(table))
    arity = len(inner.terms)

    def local(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        links = shared.value
        known: dict[tuple, set[tuple]] = defaultdict(set)
        for b in batches:
            for row in b.itertuples(index=False):
                known[tuple(row[i] for i in keep)].add(tuple(row[i] for i in moving))
        out = []
        for key, found in known.items():
            front = list(found)
            while front:
                front = [n for n in dict.fromkeys(n for f in front for n in links.get(f, ())) if n not in found]
                found.update(front)
            for f in found:
                row: list = [None] * arity
                for i, x in zip(keep, key, strict=True):
                    row[i] = x
                for i, x in zip(moving, f, strict=True):
                    row[i] = x
                out.append(row)
        yield pd.DataFrame(out, columns=[f"a{i}" for i in range(arity)])

    whole = exits.distinct().repartition(*[f"a{i}" for i in keep]).mapInPandas(local, run.schema(pattern.pred))
    return BaselineResult(select(whole, pattern, seeds, program.types[pattern.pred]), 1)


def _stepped(spark: SparkSession, schema: T.StructType, exits: DataFrame, step: DataFrame, moving: list[int]) -> tuple[int, DataFrame]:
    """Rounds, and all rows that steps (f0 .. to t0 .., at the moving positions) lead to from the exits."""
    settler, held, step = Settler(spark), Held(spark, schema), write_out(step)
    delta, rounds = settler.run([{"r": exits.distinct()}])["r"], 0
    while delta.count:
        rounds += 1
        held.append(delta)
        front = F.broadcast(delta.frame) if delta.count <= BROADCAST_ROWS else delta.frame
        met = front.join(step, [F.col(f"a{i}") == F.col(f"f{i}") for i in moving])
        made = met.select(*[F.col(f"t{i}" if i in moving else f"a{i}").alias(f"a{i}") for i in range(len(schema.fields))]).distinct()
        old = held.frame()
        made = made.join(F.broadcast(old) if held.count <= BROADCAST_ROWS else old, made.columns, "left_anti")
        delta = settler.run([{"r": made}])["r"]
    return rounds, held.frame() if held.count else spark.createDataFrame([], schema)


def rule_goal_graph(program: Program, pattern: Pattern, ordering="as_written", limit: int = 100_000) -> dict[str, int]:
    """Size of a graph that opens a goal again unless it repeats above itself on its own path (a reconstruction of
    the larger compile-time graph; numbers only)."""
    from ..ordering import ORDERINGS, Setting
    from ..program import fresh

    pick = ORDERINGS[ordering]
    counts = {"goal": 0, "rule": 0}

    def goal(p: Pattern, above: tuple) -> None:
        counts["goal"] += 1
        if counts["goal"] > limit:
            raise NotApplicable(f"more than {limit} goal nodes")
        if p.pred not in program.rules.derived or p.signature in above:
            return
        for rule in program.rules.of(p.pred):
            counts["rule"] += 1
            names = dict(zip(rule.head.terms, p.atoms[0].terms, strict=True))
            taken = {v.name for v in p.vars}
            for a in rule.body:
                for v in a.vars:
                    if v not in names:
                        names[v] = fresh(v, taken) if v.name in taken else v
                        taken.add(names[v].name)
            rest, bound = [a.renamed(names) for a in rule.body if not a.builtin], set(p.given)
            while rest:
                group = pick(rest, bound, Setting(program.levels, p.pred))[:1]
                rest = [a for a in rest if a is not group[0]]
                goal(Pattern.of(group[0], bound), (*above, p.signature))
                bound |= set(group[0].vars)

    goal(pattern, ())
    return counts


def duplicated_parallel(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, max_supersteps: int = 300, **config) -> BaselineResult:
    """The superstep engine without duplicate elimination: tickets and goals are worked on again each time they come.
    It does not end by itself on cyclic data: after max_supersteps it returns the answers so far, and extra["finished"] says so."""
    own = {k: v for k, v in config.items() if k in EvalConfig.__dataclass_fields__}
    engine = Engine(spark, as_rules(rules), catalog, EvalConfig(dedupe=False, conjunctive=False, ordering="by_level", **own))
    program, cat = engine.program()
    pattern, seeds = asked(query, seeds)
    tree = engine._plan(program, cat, pattern)
    run = Evaluation(spark, program, tree, cat, engine.config)
    goals = run.goal_schema(0)
    first = seed_frame(spark, seeds, [(f.name, f.dataType) for f in goals.fields]) if pattern.given else spark.createDataFrame([(0,)], goals)
    run.asks[0].append(run.shaped(first, run.ticket_schema(0)))
    produced, added = 0, 1
    while added and run.waiting() and run.step < max_supersteps:
        added = sum(run.superstep().values())
        produced += added
    finished = not added or not run.waiting()
    df = run.root_rows().distinct()
    if pattern.given:
        start = seed_frame(spark, seeds, [(v.name, df.schema[v.name].dataType) for v in pattern.given_vars])
        df = df.join(sized(start), start.columns, "left_semi")
    kept = sum(h.frame().distinct().count() for book in (run.tickets, run.goals, run.found) for h in book.values() if h.count)
    return BaselineResult(df.select(*[v.name for v in pattern.vars]), run.step, produced, kept, {"finished": finished})


def sequential(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, **config) -> BaselineResult:
    """One lead at a time: the single-processor ancestor of the engine."""
    answer = Engine(spark, as_rules(rules), catalog, EvalConfig(granularity="sequential", **config)).solve(query, seeds)
    return BaselineResult(answer.df, answer.evaluation.step)


def native_recursive_cte(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, prefix: str = "cte_") -> BaselineResult:
    """The SQL engine's own WITH RECURSIVE: linear rules on acyclic data only (it knows UNION ALL alone, stops at its
    level limit, without LIMIT ALL also at a million rows, and silently loses rows if the recursive name is used twice)."""
    rules = as_rules(rules)
    pattern, seeds = asked(query, seeds)
    own = needed(rules, pattern.pred)
    program = analyze(own, catalog.schemas())
    if own.derived != (pattern.pred,):
        raise NotApplicable("one recursive predicate only")
    keep = invariant_positions(own, pattern.pred)
    given = [i for i, t in enumerate(pattern.atoms[0].terms) if t in pattern.given]
    for p in program.rules.stored:
        catalog.facts(p, program.types[p]).createOrReplaceTempView(prefix + p)
    push = bool(given) and set(given) <= keep
    if given:
        order = [pattern.given_vars.index(pattern.atoms[0].terms[i]) for i in given]
        seed_frame(spark, seeds, [(f"a{i}", program.types[pattern.pred][i]) for i in given], order).createOrReplaceTempView(prefix + "start")

    def spelled(rule) -> str:
        first: dict[Var, str] = {}
        where, tables = [], []
        for k, a in enumerate(rule.body):
            if a.builtin or a.negated:
                raise NotApplicable("plain literals only")
            tables.append(f"{'walk' if a.pred == pattern.pred else prefix + a.pred} as t{k}")
            for i, t in enumerate(a.terms):
                if t in first:
                    where.append(f"t{k}.a{i} = {first[t]}")
                else:
                    first[t] = f"t{k}.a{i}"
        exits = all(a.pred != pattern.pred for a in rule.body)
        if exits and push:
            tables.append(f"{prefix}start as t_")
            where += [f"t_.a{i} = {first[rule.head.terms[i]]}" for i in given]
        head = ", ".join(f"{first[t]} as a{i}" for i, t in enumerate(rule.head.terms))
        return f"select {head} from {', '.join(tables)}" + (f" where {' and '.join(where)}" if where else "")

    exits = [r for r in program.rules.rules if all(a.pred != pattern.pred for a in r.body)]
    walks = [r for r in program.rules.rules if r not in exits]
    if len(walks) != 1:
        raise NotApplicable("one recursive rule only")
    cols = ", ".join(f"a{i}" for i in range(len(pattern.atoms[0].terms)))
    start = " union all ".join(map(spelled, exits))
    df: DataFrame = spark.sql(f"with recursive walk({cols}) as ({start} union all {spelled(walks[0])}) select * from walk limit all")
    from .fixpoint import select

    return BaselineResult(select(df, pattern, seeds, program.types[pattern.pred]), 0)
