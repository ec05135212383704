"""Named queries of the engine, its variants, the baselines and the measures; each with its SQL where it has one."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import baselines as base
from . import support
from .api import Engine
from .catalog import FactCatalog, FragmentedRelation
from .engine import EvalConfig
from .interpreter import Interpreter
from .lang import parse_rules
from .ordering import Setting, grounded_part
from .pattern import Pattern
from .program import analyze
from .relations import ctes, relation
from .store import union
from .topology import topology
from .tree import compile_plan
from .workloads import LEVELS, MUTUAL, NESTED, NONLINEAR, REACH, REACH_LEFT, TRACE_E1, TRACE_E2, WORKLOADS, nested

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def values(rows: list[tuple], *columns: str) -> str:
    spell = lambda x: f"'{x}'" if isinstance(x, str) else f"CAST({x} AS DOUBLE)" if isinstance(x, float) else f"CAST({x} AS BIGINT)"
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(spell, r)) + ')' for r in rows)}) AS v({', '.join(columns)})"


# workloads
for _name, _work in WORKLOADS.items():
    query(_name, _work.oracle())(lambda spark, sf_dir, w=_work: w.run(spark, sf_dir))


def trace_catalog(spark: SparkSession) -> FactCatalog:
    return FactCatalog(spark).from_rows("e1", "x string, y string", TRACE_E1).from_rows("e2", "x string, y string", TRACE_E2)


@query("w01_trace", values([("d",), ("f",)], "y"))
def w01_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    return Engine(spark, NESTED, trace_catalog(spark)).solve("p('a', Y)").df.select(F.col("Y").alias("y"))


_COUNTS = {"messages": 15, "accesses": 8, "facts_read": 6, "steps": 12, "busy": 14, "goals": 2, "found": 4, "tickets": 11, "pairs": 10, "duplicates": 0}


def _interpreter(spark: SparkSession, rules: str, catalog: FactCatalog, pattern: str, ordering: str = "as_written", **how) -> Interpreter:
    engine = Engine(spark, rules, catalog, EvalConfig(ordering=ordering))
    program, cat = engine.program()
    return Interpreter(program, engine.compile(pattern), cat, **how)


@query("w01_trace_messages", values(list(_COUNTS.items()), "measure", "value"))
def w01_trace_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    run = _interpreter(spark, NESTED, trace_catalog(spark), "p(X*, Y)")
    run.run(("a",))
    return spark.createDataFrame(list(run.counts().items()), "measure string, value bigint")


TRACE_STEPS = [
    (1, 0, "ask", "a;root;-"), (2, 1, "ask", "a;n1;a"), (2, 2, "ask", "a;n2;a"), (3, 0, "ask", "b;n3;a"), (4, 1, "ask", "b;n1;b"), (4, 2, "ask", "b;n2;b"), (5, 0, "ask", "a;n3;b"), (5, 0, "reply", "(b, c)"),
    (6, 2, "ask", "c;n4;a"), (7, 0, "reply", "(a, d)"), (8, 2, "ask", "d;n4;b"), (9, 0, "reply", "(b, e)"), (10, 2, "ask", "e;n4;a"), (11, 0, "reply", "(a, f)"), (12, 2, "ask", "f;n4;b"),
]


@query("w01_trace_steps", values(TRACE_STEPS, "step", "lead", "kind", "message"))
def w01_trace_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    run = _interpreter(spark, NESTED, trace_catalog(spark), "p(X*, Y)")
    run.run(("a",))
    return spark.createDataFrame(run.trace, "step bigint, lead bigint, kind string, message string")


#: Inboxes of reach(3, Y) over the tree of parts: a goal of depth d is asked at step 1 + 2d and asks the store twice at the
#: next; a part of depth j answers the goal of depth i above it at step 3j - i.
_BOXES = f"""WITH RECURSIVE {ctes('part_tree')}, r(x, d) AS (SELECT CAST(3 AS BIGINT), CAST(0 AS BIGINT) UNION ALL SELECT e.y, r.d + 1 FROM r JOIN part_tree e ON e.x = r.x),
  depths AS (SELECT d, count(*) AS n FROM r GROUP BY d),
  boxes AS (SELECT step, lead, kind, sum(n)::BIGINT AS n FROM (
    SELECT 1 + 2 * d AS step, CAST(0 AS BIGINT) AS lead, 'ask' AS kind, n FROM depths UNION ALL SELECT 2 + 2 * d, 1, 'ask', 2 * n FROM depths
    UNION ALL SELECT 3 * j.d - i.d, 0, 'reply', j.n FROM depths i JOIN depths j ON i.d < j.d) q GROUP BY step, lead, kind)
"""
_COUNTED = {"asks": "sum(n) FROM boxes WHERE kind = 'ask'", "replies": "sum(n) FROM boxes WHERE kind = 'reply'", "busy": "count(DISTINCT (step, lead)) FROM boxes", "facts_read": "sum(n) FROM depths WHERE d > 0", "accesses": "count(*) FROM depths", "supersteps": "max(step) FROM boxes"}


@query("w01_superstep_counts", _BOXES + " UNION ALL ".join(f"SELECT '{k}' AS measure, (SELECT {v})::BIGINT AS value" for k, v in _COUNTED.items()))
def w01_superstep_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same accounting, taken from the superstep engine over the tree of parts."""
    m = WORKLOADS["w04_reach_bf"].solve(spark, sf_dir, inline_stored=False, conjunctive=False, metrics="full").metrics
    return spark.createDataFrame([(k, int(m.total(k))) for k in _COUNTED], "measure string, value bigint")


@query("m_inbox_sizes", _BOXES + "SELECT step, lead, kind, n AS rows_waiting FROM boxes")
def m_inbox_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size of every inbox at every superstep over the tree of parts, from the superstep engine."""
    m = WORKLOADS["w04_reach_bf"].solve(spark, sf_dir, inline_stored=False, conjunctive=False, metrics="full").metrics
    sizes: dict[tuple, int] = {}
    for step, lead, _, measure, value in m.rows:
        if measure in ("asks", "replies") and value:
            key = (step, lead, "ask" if measure == "asks" else "reply")
            sizes[key] = sizes.get(key, 0) + int(value)
    return spark.createDataFrame([(*k, v) for k, v in sorted(sizes.items())], "step bigint, lead bigint, kind string, rows_waiting bigint")


_W2, _W12 = WORKLOADS["w02_nested_path_bf"], WORKLOADS["w12_mutual_bbf"]


@query("w17_fragments", _W12.oracle())
def w17_fragments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mutual recursion over horizontal pieces of two relations and vertical pieces of a third."""
    catalog = FactCatalog(spark, cache=True)
    for pred, name in _W12.facts.items():
        whole = relation(spark, sf_dir, name)
        if pred in "bd":
            catalog.add(pred, FragmentedRelation(horizontal=[whole.filter(f"pmod(x, 3) = {k}") for k in range(3)]))
        elif pred == "f":
            keyed = whole.withColumn("k", F.concat_ws("/", "x", "y", "z"))
            catalog.add(pred, FragmentedRelation(vertical=[keyed.select("k", "x"), keyed.select("k", "y"), keyed.select("k", "z")], key="k").whole().select("x", "y", "z"))
        else:
            catalog.add(pred, whole)
    seeds = _W12.seed_rows(spark, sf_dir)
    try:
        return _W12.named(Engine(spark, MUTUAL, catalog, EvalConfig(inline_stored=True)).solve(_W12.query, seeds).df)
    finally:
        catalog.release()


# variants: the same answers whatever the schedule
_SMALL, _W12F = WORKLOADS["w05_reach_fb"], WORKLOADS["w12_mutual_fff"]
for _g, _work, _how in (("set", _W2, {}), ("batch", _W2, {"batch": 256}), ("tuple", _SMALL, {}), ("sequential", _W2, {})):  # one row a superstep: the few answers of w05
    query(f"g_{_g}", _work.oracle())(lambda spark, sf_dir, g=_g, w=_work, how=_how: w.run(spark, sf_dir, granularity=g, inline_stored=False, **how))
for _p in ("lead", "inbox", "channel", "fused"):
    query(f"p_{_p}", _W2.oracle())(lambda spark, sf_dir, p=_p: _W2.run(spark, sf_dir, parallelism=p, inline_stored=False))
for _o in ("as_written", "most_given", "by_statistics", "by_level", "grounded_first"):
    query(f"o_{_o.removeprefix('by_') if _o != 'grounded_first' else 'grounded'}", _W12F.oracle())(lambda spark, sf_dir, o=_o: _W12F.run(spark, sf_dir, ordering=o))
_ASIDE = {"inline_stored": False, "conjunctive": False}
for _x, _work, _how in (
    ("memo", _W2, {"memo": True, "inline_stored": False}), ("no_memo", _W2, {"memo": False, "inline_stored": False}), ("composed", _W2, {"compose": True, "inline_stored": False}), ("conjunctive", _W2, {"conjunctive": True}),
    ("scheduler", _W2, {"scheduler": "est_rows", "max_concurrent": 1, "overlap": False, "inline_stored": False}), ("overlap", _W2, {"scheduler": "most_asks", "max_concurrent": 2, "inline_stored": False}),
    ("shared_scans", _W12F, {"share_scans": True, **_ASIDE}), ("inline", _W2, {"inline_stored": True}), ("separate", _SMALL, {"compose": False, "inline_stored": False}),
):
    query(f"x_{_x}", _work.oracle())(lambda spark, sf_dir, w=_work, how=_how: w.run(spark, sf_dir, **how))


@query("x_exists", "WITH RECURSIVE " + ctes("part_pair", "part_tree") + ",\n" + nested("part_pair", "part_tree", "x = 3 AND y IN (SELECT min(y) FROM part_pair WHERE x = 3)").replace("SELECT x, y FROM r", "SELECT count(*) > 0 AS found FROM r"))
def x_exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Membership stops as soon as the root goal has its answer."""
    return WORKLOADS["w02_nested_path_bb"].solve(spark, sf_dir, stop_at_first=True).df.agg((F.count("*") > 0).alias("found"))


# granularities message by message: the driver holds messages and answers, the store keeps the facts
for _g in ("set", "tuple", "batch", "sequential"):

    def _by_message(spark: SparkSession, sf_dir: str, g=_g) -> DataFrame:
        catalog = _W2.catalog(spark, sf_dir)
        try:
            run = _interpreter(spark, NESTED, catalog, "p(X*, Y)", granularity=g, batch=16, tracing=False)
            found = run.run((3,))
        finally:
            catalog.release()
        return spark.createDataFrame([(3, y) for (y,) in found], "x bigint, y bigint")

    query(f"i_{_g}", _W2.oracle())(_by_message)


# baselines
def _baseline(name: str, work: str, method: Callable, query_text: str | None = None, rules: str | None = None, sql: str | None = None, **how) -> None:
    w = WORKLOADS[work]

    @query(name, sql or w.oracle())
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        catalog = w.catalog(spark, sf_dir)
        seeds = w.seed_rows(spark, sf_dir)
        try:
            result = method(spark, rules or w.rules, catalog, query_text or w.query, seeds, **how)
            if not result.extra.get("finished", True):
                raise RuntimeError(f"{name} was cut off before its end")
            return w.named(result.df)
        finally:
            catalog.release()


_baseline("b01_naive", "w04_reach_bf", base.lfp_then_select)
_baseline("b02_seminaive", "w02_nested_path_bf", base.lfp_seminaive)
_baseline("b02_seminaive_mutual", "w12_mutual_fff", base.lfp_seminaive)
_baseline("b02_seminaive_nonlinear", "w13_nonlinear_fff", base.lfp_seminaive)
_baseline("b03_pushed", "w04_reach_bf", base.lfp_pushed, rules=REACH_LEFT)
_baseline("b04_connection_graph", "w02_nested_path_bf", base.connection_graph)
_baseline("b05_relevant_facts", "w11_cycle_bf", base.relevant_fact_expansion)
_baseline("b06_restart", "w11_cycle_bf", base.restart_subquery)
_baseline("b06_restart_mutual", "w12_mutual_bbf", base.restart_subquery)
_baseline("b07_magic", "w02_nested_path_bf", base.magic_rewrite)
_baseline("b07_magic_mutual", "w12_mutual_bbf", base.magic_rewrite)
_baseline("b08_supplementary", "w04_reach_bf", base.supplementary_rewrite)
_baseline("b09_counting", "w04_reach_bf", base.counting_rewrite)
_baseline("b09_counting_nested", "w02_nested_path_bf", base.counting_rewrite)
_baseline("b11_partitioned", "w04_reach_bf", base.partitioned_local, rules=REACH_LEFT)
_baseline("b13_duplicated", "w05_reach_fb", base.duplicated_parallel)
_baseline("b14_sequential", "w05_reach_fb", base.sequential)
_baseline("b15_native_cte", "w04_reach_bf", base.native_recursive_cte)
for _s in (False, True):

    @query(f"b10_closure_{'squaring' if _s else 'plain'}", WORKLOADS["w11_cycle_ff"].oracle())
    def _closure(spark: SparkSession, sf_dir: str, s=_s) -> DataFrame:
        return base.tc_full(spark, relation(spark, sf_dir, "supp_link"), squaring=s).df


_CYCLIC = f"""WITH RECURSIVE {ctes('prio_next')}, r(x, y) AS (SELECT x, y FROM prio_next UNION SELECT r.x, e.y FROM r JOIN prio_next e ON r.y = e.x),
  met AS (SELECT y AS x FROM r WHERE x = 1 UNION SELECT 1)
"""


@query("b_refusals", _CYCLIC + "SELECT 'counting_cyclic' AS case_name, (SELECT count(*) > 0 FROM r WHERE x = y AND x IN (SELECT x FROM met))::BIGINT AS refused UNION ALL SELECT 'partitioned_nested', 1 UNION ALL SELECT 'pushed_nested', 1")
def b_refusals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Restricted methods refuse what is outside their class instead of answering wrongly: counting, cycles in the priorities
    of customers' orders; the other two, nested rules."""
    catalog = FactCatalog(spark, cache=True).add("b", relation(spark, sf_dir, "prio_next"))
    for pred, name in _W2.facts.items():
        catalog.add(pred, relation(spark, sf_dir, name))
    out = []
    for name, call in (
        ("counting_cyclic", lambda: base.counting_rewrite(spark, REACH, catalog, "a(1, Y)")),
        ("partitioned_nested", lambda: base.partitioned_local(spark, NESTED, catalog, "p(3, Y)")),
        ("pushed_nested", lambda: base.lfp_pushed(spark, NESTED, catalog, "p(3, Y)")),
    ):
        try:
            call()
            out.append((name, 0))
        except base.NotApplicable:
            out.append((name, 1))
    catalog.release()
    return spark.createDataFrame(out, "case_name string, refused bigint")


@query("b07_guard_rows", f"WITH RECURSIVE {ctes('part_tree')}, r(x, y) AS (SELECT x, y FROM part_tree WHERE x = 3 UNION SELECT r.x, e.y FROM r JOIN part_tree e ON r.y = e.x), n AS (SELECT count(*) + 1 AS n FROM r) SELECT side, n::BIGINT AS held FROM n, (VALUES ('guards'), ('goals')) AS s(side)")
def b07_guard_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rewritten rules' guards hold exactly the engine's goals: the seed and whatever it reaches."""
    w = WORKLOADS["w04_reach_bf"]
    catalog = w.catalog(spark, sf_dir)
    guards = sum(base.magic_rewrite(spark, w.rules, catalog, w.query).extra["guards"].values())
    goals = Engine(spark, w.rules, catalog, w.config(tail=False)).solve(w.query).evaluation.goals[0].count
    catalog.release()
    return spark.createDataFrame([("guards", int(guards)), ("goals", int(goals))], "side string, held bigint")


# static facts of compiled trees
EXAMPLES = {"ex2": (NESTED, "p(X*, Y)"), "ex3": (MUTUAL, "a1(X*, Y*, Z)"), "ex4": (NONLINEAR, "s(X*, Y, Z)")}


def facts_sql(names: tuple[str, ...]) -> str:
    """How many facts some relations hold together."""
    return "(" + " + ".join(f"(SELECT count(*) FROM {n})" for n in names) + ")::BIGINT" if names else "CAST(NULL AS BIGINT)"


def beside_facts(rows: list[tuple], columns: tuple[str, ...], stored: list[tuple[str, ...]], name: str = "facts") -> str:
    """Rows known from the rules, each beside the count of some stored facts (none: null)."""
    spell = lambda x: f"'{x}'" if isinstance(x, str) else f"CAST({x} AS BIGINT)"
    lines = [f"SELECT {', '.join(f'{spell(x)} AS {c}' for x, c in zip(r, columns, strict=True))}, {facts_sql(names)} AS {name}" for r, names in zip(rows, stored, strict=True)]
    return f"WITH {ctes(*dict.fromkeys(n for names in stored for n in names))} {' UNION ALL '.join(lines)}"


def facts_held(spark: SparkSession, sf_dir: str, stored: list[tuple[str, ...]]) -> list[int | None]:
    """The same counts through Spark, one job for all."""
    names = list(dict.fromkeys(n for own in stored for n in own))
    counts = [relation(spark, sf_dir, n).agg(F.lit(n).alias("n"), F.count("*").alias("k")) for n in names]
    held = {r.n: r.k for r in union(counts).collect()}
    return [sum(held[n] for n in own) if own else None for own in stored]


#: What the examples run on: predicate to relation.
STORED = {ex: WORKLOADS[w].facts for ex, w in (("ex2", "w02_nested_path_bf"), ("ex3", "w12_mutual_bbf"), ("ex4", "w13_nonlinear_bff"))}


def compiled_over(spark: SparkSession, sf_dir: str, ex: str, ordering: str):
    """An example's tree, compiled for the given tables."""
    rules, pattern = EXAMPLES[ex]
    catalog = FactCatalog(spark)
    for pred, name in STORED[ex].items():
        catalog.add(pred, relation(spark, sf_dir, name))
    return Engine(spark, rules, catalog, EvalConfig(ordering=ordering, conjunctive=False)).compile(pattern)


def _behind(ex: str, pred: str | None = None) -> tuple[str, ...]:
    """The relation behind a predicate of an example (none if it is derived), or all of them."""
    return tuple(n for p, n in STORED[ex].items() if pred in (None, p))


def compiled(rules: str, pattern: str, ordering: str):
    parsed = parse_rules(rules)
    program = analyze(parsed, {p: [T.LongType()] * parsed.arity(p) for p in parsed.stored})
    return compile_plan(program, Pattern.parse(pattern)[0], ordering, conjunctive=False)


_TOPOLOGY = [("ex2", "as_written", 5, 3, 4, 6), ("ex2", "most_given", 5, 3, 4, 6), ("ex3", "most_given", 8, 6, 8, 14), ("ex3", "as_written", 20, 13, 18, 34), ("ex4", "as_written", 6, 4, 5, 9), ("ex4", "most_given", 11, 7, 9, 18)]


@query("t_topology", beside_facts(_TOPOLOGY, ("example", "ordering", "nodes", "by_lead", "by_inbox", "by_channel"), [_behind(r[0]) for r in _TOPOLOGY]))
def t_topology(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Workers of each tree, compiled for the given tables, and the stored facts that they share among them."""
    rows = []
    held = facts_held(spark, sf_dir, [_behind(r[0]) for r in _TOPOLOGY])
    for (ex, ordering, *_), facts in zip(_TOPOLOGY, held, strict=True):
        tree = compiled_over(spark, sf_dir, ex, ordering)
        top = topology(tree)
        rows.append((ex, ordering, len(tree.nodes), top["lead"], top["inbox"], top["channel"], facts))
    return spark.createDataFrame(rows, "example string, ordering string, nodes bigint, by_lead bigint, by_inbox bigint, by_channel bigint, facts bigint")


_NODES = [("ex3", 0, 0, "a1(X*, Y*, Z)"), ("ex3", 1, 1, "e(X*, Y*, Z)"), ("ex3", 2, 2, "b(X*, Z1)"), ("ex3", 3, 3, "c1(Z1*, T, Y*)"), ("ex3", 4, 4, "f(Z1*, T, Y*)"), ("ex3", 5, 5, "d(Z1*, Z2)"), ("ex3", 6, 0, "a1(Z2*, Y*, T)"), ("ex3", 7, 0, "a1(T*, Z1*, Z)")]


@query("t_tree_nodes", beside_facts(_NODES, ("example", "node", "lead", "pattern"), [_behind("ex3", r[3].split("(")[0]) for r in _NODES]))
def t_tree_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The nodes of a tree compiled for the given tables, the stored ones with the facts that they ask."""
    tree = compiled_over(spark, sf_dir, "ex3", "most_given")
    held = facts_held(spark, sf_dir, [_behind("ex3", n.pattern.pred) for n in tree.nodes])
    return spark.createDataFrame([("ex3", n.id, n.lead, repr(n.pattern), k) for n, k in zip(tree.nodes, held, strict=True)], "example string, node bigint, lead bigint, pattern string, facts bigint")


_CARRY = [("ex3", 2, "Y"), ("ex3", 3, "Z1"), ("ex3", 5, "Y"), ("ex4", 2, "X"), ("ex4", 3, "X,Y"), ("ex4", 4, "W,X,Y"), ("ex4", 5, "Y")]
_CARRIERS = [("ex3", "b"), ("ex3", "c1"), ("ex3", "d"), ("ex4", "q"), ("ex4", "s"), ("ex4", "s"), ("ex4", "t")]


@query("t_carry", beside_facts(_CARRY, ("example", "node", "carry"), [_behind(*c) for c in _CARRIERS]))
def t_carry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What asks carry past the nodes of trees compiled for the given tables, with the facts that stored nodes hold against it."""
    rows, stored = [], []
    for ex, ordering in (("ex2", "as_written"), ("ex3", "most_given"), ("ex4", "as_written")):
        tree = compiled_over(spark, sf_dir, ex, ordering)
        for n in tree.nodes:
            if tree.carry_vars(n):
                rows.append((ex, n.id, ",".join(sorted(v.name for v in tree.carry_vars(n)))))
                stored.append(_behind(ex, n.pattern.pred))
    held = facts_held(spark, sf_dir, stored)
    return spark.createDataFrame([(*r, k) for r, k in zip(rows, held, strict=True)], "example string, node bigint, carry string, facts bigint")


_LEVELS = [("a1", 1), ("b", 0), ("c1", 1), ("d", 0), ("e", 0), ("f", 0), ("same", 2), ("tc", 1), ("arc", 0)]
_LEVEL_FACTS = STORED["ex3"] | {"arc": "supp_link"}


@query("t_levels", beside_facts(_LEVELS, ("pred", "level"), [(_LEVEL_FACTS[p],) if p in _LEVEL_FACTS else () for p, _ in _LEVELS]))
def t_levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recursion levels of two programs over the given tables; level 0 is what the tables hold."""
    from .program import recursion_levels

    levels = recursion_levels(parse_rules(MUTUAL)) | recursion_levels(parse_rules(LEVELS.replace("b(", "arc(")))
    held = facts_held(spark, sf_dir, [(_LEVEL_FACTS[p],) if p in _LEVEL_FACTS else () for p in levels])
    return spark.createDataFrame([(*r, k) for r, k in zip(levels.items(), held, strict=True)], "pred string, level bigint, facts bigint")


_GROUNDED = [("ex3", "b"), ("ex4", "q"), ("ex4", "t")]


@query("t_grounded", beside_facts(_GROUNDED, ("example", "literal"), [_behind(*r) for r in _GROUNDED]))
def t_grounded(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stored literals that hang on a given argument, in the recursive rules of two examples, and the facts that they have."""
    rows = []
    for ex, (rules, pattern) in (("ex3", EXAMPLES["ex3"]), ("ex4", EXAMPLES["ex4"])):
        parsed = parse_rules(rules)
        p = Pattern.parse(pattern)[0]
        body = list(max((r for r in parsed.of(p.pred)), key=lambda r: len(r.body)).body)
        program = analyze(parsed, {q: [f.dataType for f in relation(spark, sf_dir, name).schema.fields] for q, name in STORED[ex].items()})
        rows += [(ex, a.pred) for a in grounded_part(body, set(p.given), Setting(program.levels, p.pred))]
    held = facts_held(spark, sf_dir, [_behind(*r) for r in rows])
    return spark.createDataFrame([(*r, k) for r, k in zip(rows, held, strict=True)], "example string, literal string, facts bigint")


_GRAPHS = [("ex2", 5, 1), ("ex3", 8, 1), ("ex4", 6, 1)]


@query("t_graph_size", beside_facts(_GRAPHS, ("example", "tree_nodes", "graph_larger"), [_behind(r[0]) for r in _GRAPHS]))
def t_graph_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The graph that opens goals again is larger than the tree with one lead per pattern, whatever facts lie under both."""
    rows = []
    for ex, ordering in (("ex2", "as_written"), ("ex3", "most_given"), ("ex4", "as_written")):
        tree = compiled_over(spark, sf_dir, ex, ordering)
        size = base.rule_goal_graph(tree.program, tree[0].pattern, ordering)
        rows.append((ex, len(tree.nodes), int(size["goal"] + size["rule"] > len(tree.nodes))))
    held = facts_held(spark, sf_dir, [_behind(r[0]) for r in rows])
    return spark.createDataFrame([(*r, k) for r, k in zip(rows, held, strict=True)], "example string, tree_nodes bigint, graph_larger bigint, facts bigint")


# measures
@query("m_relevance", f"WITH RECURSIVE {ctes('part_tree')}, r(x, y) AS (SELECT x, y FROM part_tree WHERE x = 3 UNION SELECT r.x, e.y FROM r JOIN part_tree e ON r.y = e.x) SELECT (SELECT count(*) FROM r)::BIGINT AS facts_read, (SELECT count(*) FROM part_tree)::BIGINT AS facts_stored")
def m_relevance(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Facts taken from the store against facts stored; in a tree each fact below the seed is read once."""
    w = WORKLOADS["w04_reach_bf"]
    answer = w.solve(spark, sf_dir, inline_stored=False)
    stored = relation(spark, sf_dir, "part_tree").count()
    return spark.createDataFrame([(int(answer.metrics.total("facts_read")), stored)], "facts_read bigint, facts_stored bigint")


@query("m_accesses", values([("composed_fewer", 1), ("worst_order_reads_all", 1), ("same_answers", 1)], "claim", "holds"))
def m_accesses(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Composed access asks the store less often; a bad order reads everything."""
    w = WORKLOADS["w05_reach_fb"]
    one, many = w.solve(spark, sf_dir, inline_stored=False), w.solve(spark, sf_dir, inline_stored=False, compose=False)
    bad = WORKLOADS["w06_bad_order"].solve(spark, sf_dir)
    stored = relation(spark, sf_dir, "part_tree").count()
    rows = [("composed_fewer", one.metrics.total("accesses") <= many.metrics.total("accesses")), ("worst_order_reads_all", bad.metrics.total("facts_read") >= stored), ("same_answers", {tuple(r) for r in one.df.collect()} == {tuple(r) for r in many.df.collect()})]
    return spark.createDataFrame([(k, int(v)) for k, v in rows], "claim string, holds bigint")


@query("m_duplicates", values([("restart_repeats_more", 1), ("tickets_pair_once", 1)], "claim", "holds"))
def m_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Restarting derives known answers again; remembered tickets meet each answer once."""
    w = WORKLOADS["w11_cycle_bf"]
    catalog = w.catalog(spark, sf_dir)
    seeds = w.seed_rows(spark, sf_dir)
    restart = base.restart_subquery(spark, w.rules, catalog, w.query, seeds, metrics=True)
    run = _interpreter(spark, REACH, catalog, "a(X*, Y)")
    run.run(tuple(seeds.first()))
    catalog.release()
    pairs_possible = sum(len(g.found) * len([t for t in g.tickets if run.tree[t.node].parent is not None]) for goals in run.memory.values() for g in goals.values())
    out = [("restart_repeats_more", restart.produced - restart.kept > run.duplicates), ("tickets_pair_once", run.pairs == pairs_possible)]
    return spark.createDataFrame([(k, int(v)) for k, v in out], "claim string, holds bigint")


_STYLES = [("w02", 2, 2 + 4), ("w12", 4, 4 + 7)]


@query("m_predicates", beside_facts(_STYLES, ("workload", "guard_style", "continuation_style"), [_behind(ex) for ex in ("ex2", "ex3")]))
def m_predicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Derived predicates after rewriting with guards, and with one more for each node but the root, over the facts they start from."""
    rows = []
    for name, ex, ordering in (("w02", "ex2", "as_written"), ("w12", "ex3", "most_given")):
        tree = compiled_over(spark, sf_dir, ex, ordering)
        rows.append((name, len(base.rewritten_rules(tree, "guards").derived), len(base.rewritten_rules(tree, "continuations").derived)))
    held = facts_held(spark, sf_dir, [_behind(ex) for ex in ("ex2", "ex3")])
    return spark.createDataFrame([(*r, k) for r, k in zip(rows, held, strict=True)], "workload string, guard_style bigint, continuation_style bigint, facts bigint")


def _work_sql(name: str, edge: str, seed: int) -> str:
    """Goals: the seed and what it reaches; answers: what any goal reaches; a goal sends three asks, an answer one reply."""
    return f"""SELECT '{name}' AS workload, * FROM (WITH RECURSIVE {ctes(edge)}, r(x, y) AS (SELECT x, y FROM {edge} WHERE x = {seed} UNION SELECT r.x, e.y FROM r JOIN {edge} e ON r.y = e.x),
      g AS (SELECT {seed} AS x UNION SELECT y FROM r), c(x, y) AS (SELECT x, y FROM {edge} WHERE x IN (SELECT x FROM g) UNION SELECT c.x, e.y FROM c JOIN {edge} e ON c.y = e.x)
      SELECT (SELECT count(*) FROM g)::BIGINT AS goals, (SELECT count(*) FROM c)::BIGINT AS answers, ((SELECT count(*) FROM c) + 3 * (SELECT count(*) FROM g))::BIGINT AS messages) q"""


@query("m_branching", _work_sql("w07_order_chain", "order_next", 0) + " UNION ALL " + _work_sql("w10_branch_k32", "part_tree_k32", 1))
def m_branching(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages of a chain grow with the square of its length, those of a branching relation with its rows."""
    rows = []
    for name in ("w07_order_chain", "w10_branch_k32"):
        run = WORKLOADS[name].solve(spark, sf_dir, inline_stored=False, conjunctive=False, metrics="full")
        held = run.evaluation
        rows.append((name, held.goals[0].count, held.found[0].count, int(run.metrics.total("asks") + run.metrics.total("replies"))))
    return spark.createDataFrame(rows, "workload string, goals bigint, answers bigint, messages bigint")


@query("m_times")
def m_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time in the store against time in the evaluation, and the speed-up of whole supersteps over one lead at a time.

    A chain (one child at most) and a branching relation; seconds are this machine's, so there is no SQL beside it."""
    rows, alone = [], {}
    for name in ("w07_order_chain", "w10_branch_k8"):
        for mode, how in (("sequential", {"granularity": "sequential"}), ("set_fused", {}), ("set_by_lead", {"parallelism": "lead"}), ("set_inline", {"inline_stored": True})):
            m = WORKLOADS[name].solve(spark, sf_dir, **({"inline_stored": False, "conjunctive": False} | how)).metrics
            whole, store = m.total("seconds"), m.total("access_seconds")
            alone.setdefault(name, whole)
            rows.append((name, mode, int(m.total("supersteps")), int(m.total("accesses")), whole, store, whole - store, alone[name] / whole))
    return spark.createDataFrame(rows, "workload string, mode string, supersteps bigint, accesses bigint, seconds double, access_seconds double, evaluation_seconds double, speed_up double")


_RACE = {
    "w02_nested_path_bf": ("seminaive", "magic", "supplementary", "connection_graph", "counting", "restart"),
    "w04_reach_bf": ("seminaive", "naive", "magic", "supplementary", "connection_graph", "counting", "restart", "relevant_facts"),
    "w11_cycle_bf": ("seminaive", "naive", "magic", "supplementary", "connection_graph", "restart", "relevant_facts"),
    "w12_mutual_bbf": ("seminaive", "magic", "restart"),
}
_METHODS = {
    "naive": base.lfp_then_select, "seminaive": base.lfp_seminaive, "magic": base.magic_rewrite, "supplementary": base.supplementary_rewrite, "connection_graph": base.connection_graph,
    "counting": base.counting_rewrite, "restart": base.restart_subquery, "relevant_facts": base.relevant_fact_expansion,
}


def shootout(spark: SparkSession, sf_dir: str, workers: int = 1) -> list[tuple]:
    """(workload, method, answers, rounds, rows kept, seconds) of every method on every workload it is meant for.

    Methods of a workload share its cached facts.  workers: how many run side by side (seconds are then not a method's own)."""
    import time

    def raced(name: str, method: str) -> tuple:
        w, (catalog, seeds), start = WORKLOADS[name], given[name], time.time()
        if method == "engine":
            own = Engine(spark, w.rules, catalog, w.config()).solve(w.query, seeds)
            got = (own.df.count(), own.evaluation.step, sum(h.count for h in own.evaluation.found.values()))
        else:
            r = _METHODS[method](spark, w.rules, catalog, w.query, seeds)
            got = (r.df.count(), r.rounds, r.kept)
        return (name, method, *map(int, got), time.time() - start)

    given = {name: (WORKLOADS[name].catalog(spark, sf_dir), WORKLOADS[name].seed_rows(spark, sf_dir)) for name in _RACE}
    for catalog, _ in given.values():
        for pred, types in catalog.schemas().items():
            catalog.facts(pred, types)  # one cached frame for the copies that methods make of the catalog
    try:
        with ThreadPoolExecutor(workers) as pool:
            # what goes by jobs takes longest, so it is first in line; then the last workload
            races = [(name, method) for name, methods in (*list(_RACE.items())[-1:], *list(_RACE.items())[:-1]) for method in ("engine", *methods)]
            runs = {race: pool.submit(raced, *race) for race in sorted(races, key=lambda race: race[1] not in ("counting", "relevant_facts"))}
            return [runs[name, method].result() for name, methods in _RACE.items() for method in ("engine", *methods)]
    finally:
        for catalog, _ in given.values():
            catalog.release()


def _race_sql() -> str:
    """Every method's answers are counted by the workload's own SQL."""
    parts = []
    for name, methods in _RACE.items():
        for method in ("engine", *methods):
            parts.append(f"SELECT '{name}' AS workload, '{method}' AS method, (SELECT count(*) FROM ({WORKLOADS[name].oracle()}) q)::BIGINT AS answers")
    return " UNION ALL ".join(parts)


@query("m_shootout", _race_sql())
def m_shootout(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All methods against each other on nested, right-linear, cyclic and mutual recursion: the same answers from each.  shootout() has their rounds, rows and seconds."""
    return spark.createDataFrame([r[:3] for r in shootout(spark, sf_dir, workers=8)], "workload string, method string, answers bigint")


@query("w14_mutual_many_seeds", WORKLOADS["w12_mutual_fff"].oracle().rsplit("SELECT x, y, z FROM r", 1)[0] + "SELECT x, y, z FROM r WHERE k = 'a' AND (x, y) IN (SELECT (x, y) FROM e3 UNION SELECT (x, z) FROM (SELECT b.x AS x, f.z AS z FROM b3 b JOIN f3 f ON f.x = b.y))")
def w14_mutual_many_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every head that a stored fact allows, as seeds of the mutual recursion in one evaluation."""
    b, f = relation(spark, sf_dir, "b3"), relation(spark, sf_dir, "f3")
    climbs = b.select("x", F.col("y").alias("k")).join(f.select(F.col("x").alias("k"), F.col("z").alias("y")), "k").select("x", "y")
    seeds = relation(spark, sf_dir, "e3").select("x", "y").union(climbs).distinct()
    w = replace(_W12, seeds=None)
    catalog = w.catalog(spark, sf_dir)
    try:
        return w.named(Engine(spark, w.rules, catalog, w.config()).solve("a1(X*, Y*, Z)", seeds).df)
    finally:
        catalog.release()


QUERIES |= support.QUERIES
SQL |= support.SQL
