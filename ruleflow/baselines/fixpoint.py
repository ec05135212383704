"""Bottom-up baselines: whole relations first, selection afterwards (or pushed, where that is sound)."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field
from math import prod

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..catalog import BROADCAST_ROWS, FactAccess, FactCatalog, column, paired
from ..engine import apply_steps
from ..lang import Atom, Rule, RuleSet, Var, parse_rules
from ..near import NEAR_ROWS, Frame, NearFacts, as_frame, as_literal, crossed, distinct, joined
from ..pattern import Pattern
from ..program import Program, analyze
from ..store import Delta, Held, Settler, union


class NotApplicable(ValueError):
    """The program or the data is outside the method's class."""


@dataclass
class BaselineResult:
    df: DataFrame
    rounds: int = 0
    produced: int = 0
    kept: int = 0
    extra: dict = field(default_factory=dict)

    @property
    def duplicated(self) -> float:
        """Share of derivations that were known already."""
        return 1 - self.kept / self.produced if self.produced else 0.0


def as_rules(rules: RuleSet | str) -> RuleSet:
    return parse_rules(rules) if isinstance(rules, str) else rules


def needed(rules: RuleSet, pred: str) -> RuleSet:
    """The rules that a predicate depends on."""
    own, todo = set(), [pred]
    while todo:
        p = todo.pop()
        if p not in own:
            own.add(p)
            todo += [a.pred for r in rules.of(p) for a in r.body if a.pred in rules.derived]
    return RuleSet(tuple(r for r in rules.rules if r.head.pred in own))


def asked(query: str | Pattern, seeds: DataFrame | list[tuple] | None) -> tuple[Pattern, DataFrame | list[tuple]]:
    pattern, values = Pattern.parse(query) if isinstance(query, str) else (query, {})
    if pattern.given and seeds is None:
        seeds = [tuple(values[v] for v in pattern.given_vars)]
    return pattern, [] if seeds is None else seeds


def seed_frame(spark: SparkSession, seeds: DataFrame | list[tuple], fields: list[tuple[str, T.DataType]], order: list[int] | None = None) -> DataFrame:
    """The seeds' values at the places of `order` under the given names; a DataFrame of seeds never comes to the driver."""
    order = list(range(len(fields))) if order is None else order
    if isinstance(seeds, DataFrame):
        return seeds.select(*[F.col(f"`{seeds.columns[k]}`").cast(t).alias(n) for k, (n, t) in zip(order, fields, strict=True)]).dropna().distinct()
    return spark.createDataFrame([tuple(s[k] for k in order) for s in seeds], T.StructType([T.StructField(n, t) for n, t in fields]))


def sized(df: DataFrame) -> DataFrame:
    """df, to be broadcast if it has few rows (counted, as far as needed)."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def select(df: DataFrame, pattern: Pattern, seeds: DataFrame | list[tuple], types: list[T.DataType]) -> DataFrame:
    """Rows of a relation (a0, a1, ...) that match the pattern and its seeds, a column per variable."""
    first: dict[Var, int] = {}
    for i, t in enumerate(pattern.atoms[0].terms):
        if t in first:
            df = df.filter(F.col(f"a{first[t]}") == F.col(f"a{i}"))
        else:
            first[t] = i
    df = df.select(*[F.col(f"a{i}").alias(v.name) for v, i in first.items()])
    if pattern.given:
        fields = [(v.name, types[first[v]]) for v in pattern.given_vars]
        df = df.join(sized(seed_frame(df.sparkSession, seeds, fields)), [n for n, _ in fields], "left_semi").select(*df.columns)  # the join puts the given ones first
    return df.distinct()


class Fixpoint:
    """Derived relations as growing sets; a round applies every rule to what is known.

    Over few cached facts, rules without comparisons are joined in the driver as Arrow tables (near.py) while what they make
    is few too; what is more goes by Spark jobs."""

    def __init__(self, spark: SparkSession, program: Program, catalog: FactCatalog, max_rounds: int = 10_000) -> None:
        self.spark, self.program, self.max_rounds = spark, program, max_rounds
        self.access = FactAccess(catalog, program.types)
        self.settler = Settler(spark)
        self.rows = {p: Held(spark, self.schema(p)) for p in program.rules.derived}
        self.rounds = self.produced = 0
        self._stats: dict[str, tuple[int, ...]] = {}
        self._near: NearFacts | None = None

    @property
    def near(self) -> NearFacts | None:
        """The stored facts, if they are cached and few."""
        if not self.access.catalog.cache:
            return None
        if self._near is None:
            self._near = NearFacts(self.access, tuple(self.program.rules.stored))
            self._near.load()
        return self._near if self._near.tables else None

    def known_rows(self, rows: Held | Delta) -> Frame | None:
        """The rows as a table while they are here, else as a frame."""
        if not rows.count:
            return None
        if self.near is not None and (rows.table is not None if isinstance(rows, Delta) else rows.local):
            return rows.table if isinstance(rows, Delta) else rows.table()
        return rows.frame if isinstance(rows, Delta) else rows.frame()

    def schema(self, pred: str) -> T.StructType:
        return T.StructType([T.StructField(f"a{i}", t) for i, t in enumerate(self.program.types[pred])])

    def relation(self, atom: Atom, source: DataFrame | None, small: bool) -> DataFrame | None:
        if source is None:
            return None
        first: dict[Var, int] = {}
        for i, t in enumerate(atom.terms):
            if t in first:
                source = source.filter(F.col(f"a{first[t]}") == F.col(f"a{i}"))
            else:
                first[t] = i
        out = source.select(*[F.col(f"a{i}").alias(column(v)) for v, i in first.items()])
        return F.broadcast(out) if small else out

    def fan_out(self, atom: Atom, known: set[Var], count: int | None) -> float:
        """About how many rows of a body literal one row that has the known variables meets.

        Stored literals: rows over the distinct values of the known positions; derived ones, whose rows change, as if all values were alike."""
        at = [i for i, v in enumerate(atom.terms) if v in known]
        if count is not None:
            return float(count) ** (1 - len(at) / len(atom.terms))
        if atom.pred not in self._stats:
            if self.near is not None:
                own = self.near.tables[atom.pred]
                self._stats[atom.pred] = (own.num_rows, *[pc.count_distinct(c).as_py() for c in own.columns])
            else:
                facts = self.access.catalog.facts(atom.pred, self.program.types[atom.pred])
                self._stats[atom.pred] = tuple(facts.agg(F.count("*"), *[F.approx_count_distinct(c) for c in facts.columns]).first())
        rows, *distinct = self._stats[atom.pred]
        return rows / prod(max(1, distinct[i]) for i in at)

    def _following(self, rest: list[tuple[Atom, tuple | None]], known: set[Var]) -> int:
        """Which literal to join next with rows that have the known variables."""
        near = [i for i, (a, _) in enumerate(rest) if known & set(a.vars)]
        if len({rest[i][0].pred for i in near}) > 1:  # sharing more variables can still mean meeting more rows, where they have few values
            return min(near, key=lambda i: (self.fan_out(rest[i][0], known, None if rest[i][1] is None else rest[i][1][1]), i))
        return max(range(len(rest)), key=lambda i: (sum(v in known for v in rest[i][0].vars), -i))

    def _apply_near(self, rule: Rule, sources: list[tuple[Frame | None, int] | None]) -> pa.Table | None:
        """apply() in the driver; None if its rows are not here, or too many would come of it."""
        if self.near is None or not rule.body or any(a.builtin or a.negated for a in rule.body) or any(s is not None and not isinstance(s[0], pa.Table) for s in sources):
            return None
        rest, frame, known = sorted(zip(rule.body, sources, strict=True), key=lambda x: x[1][1] if x[1] is not None else 1 << 60), None, set()
        while rest:
            atom, source = rest.pop(self._following(rest, known) if frame is not None else 0)
            rows = as_literal(self.near.tables[atom.pred] if source is None else source[0], atom)
            rows = pa.table([c.cast(pa.int64()) if pa.types.is_integer(c.type) else c for c in rows.columns], names=rows.column_names)
            on = [column(v) for v in atom.vars if v in known]
            later = {column(v) for v in (*rule.head.vars, *(v for a, _ in rest for v in a.vars))}
            wanted = [c for c in rows.column_names if c in later or c in on]
            if wanted and len(wanted) < len(rows.column_names):
                rows = distinct(rows.select(wanted))
            if frame is None:
                frame = rows
            elif on and len(on) == len(rows.column_names):
                frame = frame.join(rows, on, join_type="left semi")
            else:
                frame = joined(rows, frame, on) if on else crossed(frame, rows)
            if frame is None:
                return None
            known |= set(atom.vars)
            wanted = [c for c in frame.column_names if c in later]
            if wanted and len(wanted) < len(frame.column_names):  # values that nobody asks for would only repeat the rest
                frame = distinct(frame.select(wanted))
        types = [to_arrow_type(t) for t in self.program.types[rule.head.pred]]
        return pa.table([frame[column(v)].cast(t) for v, t in zip(rule.head.terms, types, strict=True)], names=[f"a{i}" for i in range(len(types))])

    def apply(self, rule: Rule, sources: list[tuple[Frame | None, int] | None]) -> Frame | None:
        """The head's rows; sources: for each derived body literal the rows to use and how many they are."""
        if any(s is not None and s[0] is None for s in sources):
            return None
        if (made := self._apply_near(rule, sources)) is not None:
            return made
        sources = [s if s is None else (as_frame(self.spark, s[0]), s[1]) for s in sources]
        frame, known, waiting = None, set(), [a for a in rule.body if a.builtin or a.negated]
        rest = [(a, s) for a, s in zip(rule.body, sources, strict=True) if not (a.builtin or a.negated)]
        # start from the smallest known side, then stay connected
        rest.sort(key=lambda x: x[1][1] if x[1] is not None else 1 << 60)
        from ..tree import PlanTree

        ready: list[Atom] = PlanTree._ready(waiting, known)
        if not rest:
            frame = apply_steps(self.spark.range(1), ready, self.access)
        while rest:
            atom, source = rest.pop(self._following(rest, known) if frame is not None else 0)
            facts = self.access.relation(atom) if source is None else self.relation(atom, source[0], False)
            if source is not None:
                used = {*rule.head.vars, *(v for a in rule.body if a is not atom for v in a.vars)}
                wanted = [column(v) for v in dict.fromkeys(atom.vars) if v in used]
                if wanted and len(wanted) < len(facts.columns):  # values that nobody asks for would only repeat the rest
                    facts = facts.select(*wanted).distinct()
                facts = F.broadcast(facts) if source[1] <= BROADCAST_ROWS and frame is not None else facts
            if frame is None:
                frame = apply_steps(F.broadcast(facts) if source is not None and source[1] <= BROADCAST_ROWS and rest else facts, ready, self.access)
            else:
                on = [column(v) for v in atom.vars if v in known]
                frame = frame.join(facts, on) if on else paired(frame, facts, False)
            known |= set(atom.vars)
            frame = apply_steps(frame, PlanTree._ready(waiting, known), self.access)
        return frame.select(*[F.col(column(v)).cast(t).alias(f"a{i}") for i, (v, t) in enumerate(zip(rule.head.terms, self.program.types[rule.head.pred], strict=True))])

    def _new(self, made: dict[str, list[Frame]]) -> dict[str, Delta]:
        wanted, done = {}, {}
        for pred, frames in made.items():
            held = self.rows[pred]
            if self.near is not None and held.local and all(isinstance(f, pa.Table) for f in frames) and sum(f.num_rows for f in frames) <= NEAR_ROWS:
                held.tail_rows = NEAR_ROWS
                rows = distinct(pa.concat_tables(frames))
                rows = rows.join(held.table(), rows.column_names, join_type="left anti") if held.count else rows
                done[pred] = Delta(self.spark, self.schema(pred), rows.num_rows, table=rows.combine_chunks())
                continue
            rows = union([as_frame(self.spark, f) for f in frames]).distinct()
            if held.count:
                old = held.frame()
                rows = rows.join(F.broadcast(old) if held.count <= BROADCAST_ROWS else old, rows.columns, "left_anti")
            wanted[pred] = rows
        return done | (self.settler.run([wanted]) if wanted else {})

    def fired(self, rule: Rule, delta: dict[str, Delta]) -> list[Frame]:
        """What the last round's new rows give through a rule, each with the rows it has not met yet."""
        out, derived = [], [i for i, a in enumerate(rule.body) if a.pred in self.rows and not a.negated]
        for i in derived:
            d = delta.get(rule.body[i].pred)
            if d is None or not d.count:
                continue
            sources: list = [None] * len(rule.body)
            for j in derived:
                held = self.rows[rule.body[j].pred]
                if j == i:
                    sources[j] = (self.known_rows(d), d.count)
                elif j < i:  # with the newest rows
                    sources[j] = (self.known_rows(held), held.count)
                else:  # without them
                    own = self._before.get(rule.body[j].pred)
                    sources[j] = own if own is not None else (None, 0)
            made = self.apply(rule, sources)
            if made is not None:
                out.append(made)
        return out

    def settled(self, made: dict[str, list[Frame]]) -> dict[str, Delta]:
        """The rows of a round that were not known before, now held."""
        self._before = {p: (self.known_rows(h), h.count) for p, h in self.rows.items()}
        delta = self._new(made)
        self.rounds += 1
        if self.rounds > self.max_rounds:
            raise RuntimeError(f"no fixpoint after {self.max_rounds} rounds")
        for p, d in delta.items():
            self.rows[p].append(d)
        return delta

    def seminaive(self, count: bool = False) -> None:
        delta: dict[str, Delta] = {}
        while True:
            made: dict[str, list[Frame]] = defaultdict(list)
            for rule in self.program.rules.rules:
                if any(a.pred in self.rows and not a.negated for a in rule.body):
                    made[rule.head.pred] += self.fired(rule, delta)
                elif self.rounds == 0:
                    made[rule.head.pred].append(self.apply(rule, [None] * len(rule.body)))
            made = {p: f for p, f in made.items() if f}
            if not made:
                return
            if count:
                self.produced += sum(f.num_rows if isinstance(f, pa.Table) else f.count() for own in made.values() for f in own)
            delta = self.settled(made)
            if not any(d.count for d in delta.values()):
                return

    def naive(self, count: bool = False) -> None:
        while True:
            made: dict[str, list[Frame]] = defaultdict(list)
            for rule in self.program.rules.rules:
                sources = [(self.known_rows(self.rows[a.pred]), self.rows[a.pred].count) if a.pred in self.rows and not a.negated else None for a in rule.body]
                out = self.apply(rule, sources)
                if out is not None:
                    made[rule.head.pred].append(out)
            if count:
                self.produced += sum(f.num_rows if isinstance(f, pa.Table) else f.count() for own in made.values() for f in own)
            delta = self._new(made)
            self.rounds += 1
            if self.rounds > self.max_rounds:
                raise RuntimeError(f"no fixpoint after {self.max_rounds} rounds")
            for p, d in delta.items():
                self.rows[p].append(d)
            if not any(d.count for d in delta.values()):
                return

    def whole(self, pred: str) -> DataFrame:
        held = self.rows[pred]
        return held.frame() if held.count else self.spark.createDataFrame([], self.schema(pred))

    def result(self, pattern: Pattern, seeds: list[tuple], pred: str | None = None, **extra) -> BaselineResult:
        pred = pred or pattern.pred
        df = select(self.whole(pred), pattern, seeds, self.program.types[pred])
        kept = sum(h.count for h in self.rows.values())
        return BaselineResult(df, self.rounds, self.produced, kept, {"facts": {p: h.count for p, h in self.rows.items()}, "jobs": self.settler.jobs, **extra})


def _started(spark: SparkSession, rules: RuleSet | str, catalog: FactCatalog, query, seeds) -> tuple[Fixpoint, Pattern, list[tuple]]:
    pattern, seeds = asked(query, seeds)
    program = analyze(needed(as_rules(rules), pattern.pred), catalog.schemas())
    return Fixpoint(spark, program, catalog), pattern, seeds


def lfp_then_select(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """Naive least fixpoint of the whole relation, then selection."""
    run, pattern, seeds = _started(spark, rules, catalog, query, seeds)
    run.naive(metrics)
    return run.result(pattern, seeds)


def lfp_seminaive(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """The same, each round from the last round's new rows."""
    run, pattern, seeds = _started(spark, rules, catalog, query, seeds)
    run.seminaive(metrics)
    return run.result(pattern, seeds)


def invariant_positions(rules: RuleSet, pred: str) -> set[int]:
    """Head positions that every recursive rule hands unchanged to its one recursive literal."""
    keep = set(range(rules.arity(pred)))
    for r in rules.of(pred):
        own = [a for a in r.body if a.pred in rules.derived]
        if any(a.pred != pred for a in own):
            raise NotApplicable(f"{r!r} uses another derived predicate")
        if len(own) > 1:
            raise NotApplicable(f"{r!r} is not linear")
        for a in own:
            keep &= {i for i in keep if a.terms[i] == r.head.terms[i]}
    return keep


def lfp_pushed(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """Selection moved into the start of the fixpoint, sound only if the given arguments never change."""
    rules = as_rules(rules)
    pattern, seeds = asked(query, seeds)
    own = needed(rules, pattern.pred)
    given = [i for i, t in enumerate(pattern.atoms[0].terms) if t in pattern.given]
    if not given or not set(given) <= invariant_positions(own, pattern.pred):
        raise NotApplicable(f"the given arguments of {pattern!r} change on the way")
    catalog = catalog.copy()
    types = analyze(own, catalog.schemas()).types[pattern.pred]
    order = [pattern.given_vars.index(pattern.atoms[0].terms[i]) for i in given]
    catalog.add("start_", seed_frame(spark, seeds, [(f"a{k}", types[i]) for k, i in enumerate(given)], order))
    pushed = []
    for r in own.rules:
        exits = not any(a.pred in own.derived for a in r.body)
        start = Atom("start_", tuple(r.head.terms[i] for i in given))
        pushed.append(Rule(r.head, (start, *r.body)) if exits else r)
    run = Fixpoint(spark, analyze(RuleSet(tuple(pushed)), catalog.schemas()), catalog)
    run.seminaive(metrics)
    return run.result(pattern, seeds)


def relevant_fact_expansion(spark: SparkSession, rules, catalog: FactCatalog, query, seeds=None, *, metrics: bool = False) -> BaselineResult:
    """Stored facts that hang together with the query's constants, then the fixpoint over them.

    A reconstruction: a fact is taken if it shares a constant with the constants reached so far.  A body whose
    literals do not hang together makes every fact relevant."""
    rules = as_rules(rules)
    pattern, seeds = asked(query, seeds)
    own = needed(rules, pattern.pred)
    program = analyze(own, catalog.schemas())
    access = FactAccess(catalog, program.types)
    names = list(program.rules.stored)
    connected = bool(pattern.given)
    for r in program.rules.rules:
        lits = [a for a in r.body if not a.builtin]
        seen = set(lits[0].vars) if lits else set()
        for _ in lits:
            for a in lits:
                if set(a.vars) & seen:
                    seen |= set(a.vars)
        connected &= all(set(a.vars) & seen for a in lits)
    smaller = catalog.copy()
    facts_read = {}
    if connected:
        settler = Settler(spark)
        one = lambda df: F.array(*[F.col(c).cast("string") for c in df.columns])
        facts = {p: catalog.facts(p, program.types[p]) for p in names}
        reached = Held(spark, T.StructType([T.StructField("c", T.StringType())]))
        if isinstance(seeds, DataFrame):
            front = seeds.select(F.explode(F.array(*[F.col(f"`{c}`").cast("string") for c in seeds.columns])).alias("c")).dropna().distinct()
        else:
            front = spark.createDataFrame([(str(x),) for s in seeds for x in s], "c string").distinct()
        while True:
            old = reached.frame() if reached.count else front.limit(0)
            new = front.join(F.broadcast(old) if reached.count <= BROADCAST_ROWS else old, "c", "left_anti")
            d = settler.run([{"c": new}])["c"]
            if not d.count:
                break
            reached.append(d)
            hits = [f.withColumn("all_", one(f)).withColumn("c", F.explode("all_")).join(F.broadcast(d.frame) if d.count <= BROADCAST_ROWS else d.frame, "c", "left_semi").select(F.explode("all_").alias("c")) for f in facts.values()]
            front = union(hits).distinct()
        for p, f in facts.items():
            near = reached.frame() if reached.count else front.limit(0)
            kept = f.withColumn("c", F.col("a0").cast("string")).join(F.broadcast(near) if reached.count <= BROADCAST_ROWS else near, "c", "left_semi").drop("c")
            smaller.add(p, kept)
            if metrics:
                facts_read[p] = kept.count()
    run = Fixpoint(spark, program, smaller)
    run.access = FactAccess(smaller, program.types) if connected else access
    run.seminaive(metrics)
    return run.result(pattern, seeds, facts_read=facts_read)


def tc_full(spark: SparkSession, edges: DataFrame, *, squaring: bool = False, max_rounds: int = 10_000) -> BaselineResult:
    """The whole transitive closure of a binary relation (columns x, y): step by step, or doubling path lengths."""
    settler, edges = Settler(spark), edges.select("x", "y").dropna().distinct()
    held = Held(spark, edges.schema)
    delta = settler.run([{"e": edges}])["e"]
    held.append(delta)
    rounds = 0
    while delta.count:
        rounds += 1
        if rounds > max_rounds:
            raise RuntimeError(f"no fixpoint after {max_rounds} rounds")
        left = held.frame().toDF("x", "z") if squaring else delta.frame.toDF("x", "z")
        right = held.frame().toDF("z", "y") if squaring else edges.toDF("z", "y")
        small = (held.count if squaring else delta.count) <= BROADCAST_ROWS
        made = (F.broadcast(left) if small else left).join(right, "z").select("x", "y").distinct()
        old = held.frame()
        made = made.join(F.broadcast(old) if held.count <= BROADCAST_ROWS else old, ["x", "y"], "left_anti")
        delta = settler.run([{"e": made}])["e"]
        held.append(delta)
    df = held.frame() if held.count else edges
    return BaselineResult(df, rounds, kept=held.count)
