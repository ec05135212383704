"""Evaluation: the worked trace, equal answers in every schedule, edge cases."""

import random

import pytest

from ruleflow import baselines as base
from ruleflow.api import Engine
from ruleflow.catalog import FactCatalog, FragmentedRelation
from ruleflow.engine import EvalConfig, Overflow
from ruleflow.interpreter import Interpreter
from ruleflow.program import RuleError
from ruleflow.queries import TRACE_STEPS, trace_catalog
from ruleflow.relations import relation
from ruleflow.streaming import StandingQuery
from ruleflow.workloads import LEVELS, MUTUAL, NESTED, NONLINEAR, REACH, REACH_LEFT


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def brute(rules, facts, pred):
    """Least fixpoint by trying all rule instances (small data)."""
    from ruleflow.lang import parse_rules

    rules = parse_rules(rules)
    known = {p: set(r) for p, r in facts.items()} | {p: set() for p in rules.derived}
    grew = True
    while grew:
        grew = False
        for rule in rules.rules:
            envs = [{}]
            for a in rule.body:
                envs = [e | dict(zip(a.terms, row, strict=True)) for e in envs for row in known[a.pred] if all(e.get(t, x) == x for t, x in zip(a.terms, row, strict=True)) and len({(t, x) for t, x in zip(a.terms, row, strict=True)}) == len(set(a.terms))]
            new = {tuple(e[t] for t in rule.head.terms) for e in envs} - known[rule.head.pred]
            if new:
                known[rule.head.pred] |= new
                grew = True
    return known[pred]


def catalog_of(spark, facts):
    out = FactCatalog(spark)
    for p, r in facts.items():
        n = len(next(iter(r))) if r else 2
        out.from_rows(p, ", ".join(f"c{i} bigint" for i in range(n)), sorted(r))
    return out


def interpreter(spark, rules, catalog, pattern, ordering="as_written", **how):
    engine = Engine(spark, rules, catalog, EvalConfig(ordering=ordering))
    program, cat = engine.program()
    return Interpreter(program, engine.compile(pattern), cat, **how)


def test_trace_message_by_message(spark):
    run = interpreter(spark, NESTED, trace_catalog(spark), "p(X*, Y)")
    assert run.run(("a",)) == {("d",), ("f",)}
    assert sorted(run.trace) == sorted(TRACE_STEPS)
    c = run.counts()
    assert (c["messages"], c["steps"], c["busy"], c["accesses"], c["facts_read"]) == (15, 12, 14, 8, 6)
    goals = run.memory[0]
    assert set(goals) == {("a",), ("b",)}
    assert set(goals["a",].found) == {("d",), ("f",)} and len(goals["a",].tickets) == 2
    assert set(goals["b",].found) == {("c",), ("e",)} and len(goals["b",].tickets) == 1
    assert run.quiet() and run.why(("a",), ("d",))[0].startswith("p(X, Y) <- e2")


def test_trace_in_supersteps(spark):
    answer = Engine(spark, NESTED, trace_catalog(spark), EvalConfig(metrics="full")).solve("p('a', Y)")
    m = answer.metrics
    assert rows(answer.df) == [("a", "d"), ("a", "f")]
    assert (m.total("asks"), m.total("replies"), m.total("busy"), m.total("supersteps"), m.total("accesses"), m.total("facts_read")) == (11, 4, 14, 12, 8, 6)
    run = answer.evaluation
    assert rows(run.book("goals", 0)) == [("a",), ("b",)]
    assert rows(run.book("tickets", 3)) == [("a", "b"), ("b", "a")]
    assert rows(answer.metrics_frame().groupBy("measure").count().filter("measure = 'busy'").select("count")) == [(14,)]


SCHEDULES = [
    {}, {"inline_stored": True}, {"granularity": "tuple"}, {"granularity": "batch", "batch": 3}, {"granularity": "sequential"}, {"parallelism": "lead"}, {"parallelism": "inbox"}, {"parallelism": "channel"}, {"memo": False}, {"compose": False},
    {"scheduler": "most_asks", "max_concurrent": 1}, {"scheduler": "est_rows", "max_concurrent": 1, "overlap": False}, {"local_rows": 3}, {"conjunctive": False, "ordering": "by_level"}, {"ordering": "by_statistics"}, {"keep_stored_tickets": False}, {"compact_every": 1, "local_rows": 2},
]


@pytest.mark.parametrize("how", SCHEDULES, ids=str)
def test_every_schedule_gives_the_least_model(spark, how):
    r = random.Random(7)
    facts = {"e1": {(r.randrange(6), r.randrange(6)) for _ in range(5)}, "e2": {(r.randrange(6), r.randrange(6)) for _ in range(8)}}
    want = sorted(x for x in brute(NESTED, facts, "p") if x[0] == 1)
    assert rows(Engine(spark, NESTED, catalog_of(spark, facts), EvalConfig(**how)).solve("p(1, Y)").df) == want


@pytest.mark.parametrize("rules,sizes,query", [(MUTUAL, {"e": 3, "f": 3, "b": 2, "d": 2}, "a1(X, Y, Z)"), (NONLINEAR, {"p": 3, "q": 3, "t": 4}, "s(X, Y, Z)"), (LEVELS, {"b": 2}, "same(X, Y)")])
def test_mutual_and_nonlinear_rules(spark, rules, sizes, query):
    r = random.Random(3)
    facts = {p: {tuple(r.randrange(4) for _ in range(n)) for _ in range(12)} for p, n in sizes.items()}
    want = sorted(brute(rules, facts, query.split("(")[0]))
    catalog = catalog_of(spark, facts)
    assert rows(Engine(spark, rules, catalog, EvalConfig(inline_stored=True, ordering="as_written")).solve(query).df) == want
    free = len(query.split(","))
    for g in ("set", "tuple", "sequential"):
        assert sorted(interpreter(spark, rules, catalog, query, granularity=g).run(())) == want, (g, free)
    assert rows(base.lfp_seminaive(spark, rules, catalog, query).df) == want


def test_binding_patterns(spark):
    facts = {"b": {(1, 2), (2, 3), (3, 1), (4, 4)}}
    full = brute(REACH, facts, "a")
    catalog = catalog_of(spark, facts)
    engine = Engine(spark, REACH, catalog)
    assert rows(engine.solve("a(1, Y)").df.select("Y")) == sorted((y,) for x, y in full if x == 1)
    assert rows(engine.solve("a(X, 3)").df.select("X")) == sorted((x,) for x, y in full if y == 3)
    assert len(rows(engine.solve("a(1, 3)").df)) == 1 and not rows(engine.solve("a(1, 4)").df)
    assert rows(engine.solve("a(X, Y)").df) == sorted(full)
    assert rows(engine.solve("a(X, X)").df) == sorted((x,) for x, y in full if x == y)
    assert not rows(engine.solve("a(99, Y)").df)
    assert rows(engine.solve("a(X*, Y)", [(1,), (4,)]).df) == sorted(p for p in full if p[0] in (1, 4))
    assert rows(engine.solve_sql("a", {0: 4})) == [(4, 4)] and spark.table("a").count() == 1
    assert "workers: 2 by lead" in engine.explain("a(X*, Y)")


def test_edge_programs(spark):
    c = FactCatalog(spark).from_rows("q", "x int, y bigint", [(1, 2), (2, None), (None, 3), (3, 3)]).from_rows("r", "x bigint", [(2,), (3,)]).from_rows("none_", "x bigint, y bigint", [])
    c.from_rows("w", "a string, b string, c string, d string", [("é'", "b", "c\"", "ü"), ("é'", "x", "c\"", "ü")])
    solve = lambda rules, query, **how: rows(Engine(spark, rules, c, EvalConfig(**how)).solve(query).df)
    assert solve("p(X, Y) <- q(X, Y), r(Y).", "p(X, Y)") == [(1, 2), (3, 3)]
    assert solve("p(X) <- q(X, Y).", "p(X)") == [(1,), (3,)]
    assert solve("p(X, Y) <- none_(X, Y). p(X, Y) <- none_(X, Z), p(Z, Y).", "p(1, Y)") == []
    assert solve("p(Y) <- q(3, Y).", "p(Y)") == [(3,)]
    assert solve("p(X, 7) <- r(X).", "p(X, Y)") == [(2, 7), (3, 7)]
    assert solve("p(X, X) <- r(X).", "p(2, Y)") == [(2, 2)]
    assert solve("p(X) <- q(X, X).", "p(X)") == [(3,)]
    assert solve("p(A, D) <- w(A, B, C, D), B != 'x'.", "p(A, D)") == [("é'", "ü")]
    assert solve("p(X, Y) <- r(X), r(Y), X < Y.", "p(X, Y)") == [(2, 3)]
    assert solve("p(X) <- r(X), not q(X, X).", "p(X)") == [(2,)]
    assert solve("odd(X) <- q(X, Y), r(Y). p(X) <- r(X), not odd(X).", "p(X)", conjunctive=False) == [(2,)]
    assert solve("p(X, Z) <- r(X), r(Z).", "p(X, Z)", conjunctive=False) == [(2, 2), (2, 3), (3, 2), (3, 3)]
    with pytest.raises(RuleError):
        solve("p(X, Y) <- r(X).", "p(X, Y)")
    with pytest.raises(RuleError):
        solve("r(X) <- q(X, Y).", "r(X)")
    assert rows(Engine(spark, "r(X) <- q(X, Y).", c, split=True).solve("r(X)").df) == [(1,), (2,), (3,)]


def test_guards_raise_instead_of_cutting(spark):
    c = catalog_of(spark, {"b": {(i, i + 1) for i in range(12)}})
    with pytest.raises(Overflow):
        Engine(spark, REACH, c, EvalConfig(max_supersteps=3)).solve("a(0, Y)")
    with pytest.raises(Overflow):
        Engine(spark, REACH, c, EvalConfig(max_rows=5)).solve("a(0, Y)")
    with pytest.raises(ValueError):
        Interpreter(*_parts(spark, c), c, max_facts=3)


def _parts(spark, c):
    engine = Engine(spark, REACH, c)
    return engine.program()[0], engine.compile("a(X*, Y)")


def test_chain_costs(spark):
    c = catalog_of(spark, {"b": {(i, i + 1) for i in range(8)}})
    plain = Engine(spark, REACH, c, EvalConfig(metrics="full")).solve("a(0, Y)")
    assert plain.metrics.total("supersteps") == 24
    assert plain.metrics.total("asks") + plain.metrics.total("replies") == 63
    assert plain.evaluation.goals[0].count == 9 and plain.evaluation.found[0].count == 36
    assert Engine(spark, REACH, c, EvalConfig(inline_stored=True)).solve("a(0, Y)").metrics.total("supersteps") == 16


def test_memo_and_composition_save_accesses(spark):
    c = catalog_of(spark, {"e1": {(1, 2), (2, 3)}, "e2": {(1, 2), (2, 1), (2, 2)}})
    one = Engine(spark, NESTED, c, EvalConfig()).solve("p(1, Y)").metrics.total("accesses")
    each = Engine(spark, NESTED, c, EvalConfig(compose=False)).solve("p(1, Y)").metrics.total("accesses")
    assert one <= each


def test_fragments(spark):
    df = spark.createDataFrame([(i, i + 1) for i in range(6)], "x bigint, y bigint")
    halves = FragmentedRelation(horizontal=[df.filter("x < 3"), df.filter("x >= 3")])
    keyed = df.withColumn("k", df["x"])
    columns = FragmentedRelation(vertical=[keyed.select("k", "x"), keyed.select("k", "y")], key="k")
    assert rows(halves.whole()) == rows(df) == rows(columns.whole().select("x", "y"))
    with pytest.raises(ValueError):
        FragmentedRelation().whole()
    c = FactCatalog(spark).add("b", halves)
    assert len(rows(Engine(spark, REACH, c).solve("a(0, Y)").df)) == 6


def test_standing_query_and_resume(spark, tmp_path):
    early, late = [(0, 1), (2, 3)], [(1, 2), (3, 4)]
    c = FactCatalog(spark).from_rows("b", "x bigint, y bigint", early)
    answer = Engine(spark, REACH, c, EvalConfig(conjunctive=False)).solve("a(0, Y)")
    assert rows(answer.df.select("Y")) == [(1,)]
    standing = StandingQuery(answer.evaluation, "b")
    standing.on_batch(spark.createDataFrame(late[:1], "x bigint, y bigint"), 0)
    standing.on_batch(spark.createDataFrame(late[1:], "x bigint, y bigint"), 1)
    got = sorted(r[1] for r in standing.answers().collect() if r[0] == 0)
    assert got == [1, 2, 3, 4]
    with pytest.raises(ValueError):
        Engine(spark, REACH, c, EvalConfig(inline_stored=True)).solve("a(0, Y)").evaluation.add_facts("b", c.frame("b"))
    # a run that stops half way goes on from what it saved
    whole = FactCatalog(spark).from_rows("b", "x bigint, y bigint", early + late)
    engine = Engine(spark, REACH, whole, EvalConfig())
    half = engine.solve("a(0, Y)").evaluation
    from ruleflow.engine import Evaluation

    program, cat = engine.program()
    run = Evaluation(spark, program, engine.compile("a(X*, Y)"), cat, EvalConfig())
    run.asks[0].append(run.shaped(spark.createDataFrame([(0,)], run.goal_schema(0)), run.ticket_schema(0)))
    for _ in range(4):
        run.superstep()
    run.save(str(tmp_path / "ledger"))
    again = engine.solve("a(X*, Y)", resume=str(tmp_path / "ledger"))
    assert rows(again.df) == rows(half.root_rows())


def test_baselines_agree_or_refuse(spark):
    facts = {"b": {(1, 2), (2, 3), (3, 4), (1, 5), (5, 4)}}
    c, want = catalog_of(spark, facts), [(1, 2), (1, 3), (1, 4), (1, 5)]
    for method in (base.lfp_then_select, base.lfp_seminaive, base.relevant_fact_expansion, base.magic_rewrite, base.supplementary_rewrite, base.connection_graph, base.counting_rewrite, base.restart_subquery, base.duplicated_parallel, base.sequential, base.native_recursive_cte):
        assert rows(method(spark, REACH, c, "a(1, Y)").df) == want, method.__name__
    for method in (base.lfp_pushed, base.partitioned_local):
        assert rows(method(spark, REACH_LEFT, c, "a(1, Y)").df) == want
        with pytest.raises(base.NotApplicable):
            method(spark, NESTED, catalog_of(spark, {"e1": {(1, 2)}, "e2": {(1, 1)}}), "p(1, Y)")
    for squaring in (False, True):
        assert rows(base.tc_full(spark, c.frame("b").toDF("x", "y"), squaring=squaring).df) == sorted(brute(REACH, facts, "a"))
    with pytest.raises(base.NotApplicable):
        base.counting_rewrite(spark, REACH, catalog_of(spark, {"b": {(1, 2), (2, 1)}}), "a(1, Y)")


def test_connection_graph_makes_its_nodes_while_it_runs(spark):
    c = catalog_of(spark, {"b": {(1, 2), (2, 3), (3, 1), (7, 8)}})
    run = base.connection_graph(spark, REACH, c, "a(1, Y)")
    # the goal with 1 opens a goal without a constant, which is its own below: a sibling's value never comes down
    assert rows(run.df) == [(1, 1), (1, 2), (1, 3)]
    assert {k: run.extra[k] for k in ("goal_nodes", "rule_nodes", "arcs")} == {"goal_nodes": 4, "rule_nodes": 4, "arcs": 6}
    assert run.extra["facts"]["solution a_ff"] == 10 and run.extra["facts"]["solution a_bf"] == 3
    two = base.connection_graph(spark, REACH, c, "a(X*, Y)", [(1,), (7,), (1,)])
    assert {k: two.extra[k] for k in ("goal_nodes", "rule_nodes", "arcs")} == {"goal_nodes": 6, "rule_nodes": 6, "arcs": 9}
    # an argument that goes on unchanged, and a rule's own constant, are constants of the goals below
    left = base.connection_graph(spark, REACH_LEFT, c, "a(1, Y)")
    assert rows(left.df) == rows(run.df) and "solution a_ff" not in left.extra["facts"]
    fixed = base.connection_graph(spark, REACH + " from(Y) <- a(2, Y), Y > 1. from(Y) <- a(9, Y).", c, "from(Y)")
    assert rows(fixed.df) == [(2,), (3,)] and fixed.extra["facts"]["goal a_bf"] == 2
    none = base.connection_graph(spark, REACH, c, "a(X, Y)")
    assert rows(none.df) == sorted(brute(REACH, {"b": {(1, 2), (2, 3), (3, 1), (7, 8)}}, "a"))


def test_connection_graph_on_all_kinds_of_recursion(spark):
    rnd = random.Random(11)
    facts = {p: {tuple(rnd.randrange(5) for _ in range(n)) for _ in range(k)} for p, n, k in (("e", 3, 8), ("b", 2, 6), ("f", 3, 8), ("d", 2, 6), ("e1", 2, 5), ("e2", 2, 6), ("p", 3, 8), ("q", 3, 8), ("t", 4, 40))}
    for rules, pred, query in ((NESTED, "p", "p(X*, Y)"), (MUTUAL, "c1", "c1(X, Y, Z*)"), (NONLINEAR, "s", "s(X*, Y, Z)")):
        c = catalog_of(spark, {p: r for p, r in facts.items() if p != pred})
        want = brute(rules, facts, pred)
        at = [t.endswith("*") for t in query[query.index("(") + 1 : -1].split(", ")].index(True)
        seeds = sorted({r[at] for r in want})[:2]
        assert set(rows(base.connection_graph(spark, rules, c, query, [(s,) for s in seeds]).df)) == {r for r in want if r[at] in seeds}, query


def test_rewriting_mirrors_goals_and_tickets(spark):
    c = catalog_of(spark, {"b": {(1, 2), (2, 3), (3, 4), (1, 5)}})
    run = Engine(spark, REACH, c, EvalConfig(conjunctive=False)).solve("a(1, Y)").evaluation
    magic = base.magic_rewrite(spark, REACH, c, "a(1, Y)")
    assert sum(magic.extra["guards"].values()) == run.goals[0].count
    more = base.supplementary_rewrite(spark, REACH, c, "a(1, Y)")
    assert more.extra["predicates"] > magic.extra["predicates"]
    assert more.extra["facts"]["cont_3"] == run.tickets[3].count


def test_duplicated_work(spark):
    c = catalog_of(spark, {"b": {(1, 2), (2, 1), (2, 3)}})
    again = base.restart_subquery(spark, REACH, c, "a(1, Y)", metrics=True)
    assert again.duplicated > 0.4
    assert base.duplicated_parallel(spark, REACH, c, "a(1, Y)", max_supersteps=12).duplicated > 0.3


@pytest.mark.parametrize("name,n", [("part_tree", 199), ("part_pair", 188), ("supp_link", 8), ("e3", 6), ("t4", 107), ("page_hop", 24), ("event_next", 985)])
def test_relations_at_the_smallest_size(spark, name, n):
    assert relation(spark, "/root/testdata/sf0.001", name).count() == n


def test_entry_point_without_corpus_operators(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 10
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_fixpoint_joins_the_literal_that_meets_fewest_rows(spark):
    """A literal that shares two variables of one value each comes after one that shares a key."""
    from ruleflow.baselines.fixpoint import Fixpoint
    from ruleflow.lang import parse_rules
    from ruleflow.program import analyze

    n = 400
    rules = "s(X, Y, Z) <- p(X, Y, Z). s(X, Y, Z) <- q(X, Y, T), s(T, U, W), s(U, V, R), t(W, R, X, Z)."
    catalog = FactCatalog(spark).from_rows("p", "x bigint, y bigint, z bigint", [(i, (i + 1) % n, 1) for i in range(n)])
    catalog.from_rows("q", "x bigint, y bigint, t bigint", [(i, i + n, (i + 1) % n) for i in range(n)]).from_rows("t", "w bigint, r bigint, x bigint, z bigint", [(1, 1, i, 1) for i in range(n)])
    run = Fixpoint(spark, analyze(parse_rules(rules), catalog.schemas()), catalog)
    joined = []
    relation = run.access.relation
    run.access.relation = lambda atom, *more: joined.append(atom.pred) or relation(atom, *more)
    run.seminaive()
    assert run.rows["s"].count == 2 * n
    assert joined.index("q") < joined.index("t")


def test_fixpoint_drops_values_that_nobody_asks_for(spark):
    """Far ends that the head does not name do not multiply the rows of a join."""
    catalog = FactCatalog(spark).from_rows("p", "x bigint, y bigint", [(x, y) for x in range(5) for y in range(100, 160)] + [(9, x) for x in range(5)])
    result = base.lfp_seminaive(spark, "s(X, Y) <- p(X, Y). s(X, X) <- p(X, U), s(U, V).", catalog, "s(X, Y)", metrics=True)
    assert sorted(map(tuple, result.df.collect())) == sorted([(x, y) for x in range(5) for y in range(100, 160)] + [(9, x) for x in range(5)] + [(9, 9)])
    assert result.produced <= 305 + 5 + 1


def test_native_recursion_has_no_row_limit(spark):
    catalog = FactCatalog(spark).from_rows("b", "x bigint, y bigint", [(i, i + 1) for i in range(40)])
    spark.conf.set("spark.sql.cteRecursionRowLimit", 10)
    try:
        assert base.native_recursive_cte(spark, REACH_LEFT, catalog, "a(0, Y)").df.count() == 40
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_partitioned_with_a_step_relation_too_large_to_share(spark, monkeypatch):
    from ruleflow.baselines import others

    arcs = [(i, 2 * i + k) for i in range(1, 16) for k in (0, 1)] + [(31, 3), (40, 1)]
    catalog = FactCatalog(spark).from_rows("b", "x bigint, y bigint", arcs)
    for query in ("a(3, Y)", "a(X, 30)"):
        want = sorted(map(tuple, base.partitioned_local(spark, REACH_LEFT, catalog, query).df.collect()))
        monkeypatch.setattr(others, "BROADCAST_ROWS", 5)
        assert sorted(map(tuple, base.partitioned_local(spark, REACH_LEFT, catalog, query).df.collect())) == want
        monkeypatch.undo()
        assert len(want) > 2


def test_deduplicated_stream_stays_off_the_driver(spark, monkeypatch):
    """Every first row is counted, and none of them goes through a sink in the driver's memory."""
    from ruleflow import streaming, support

    monkeypatch.setattr(streaming, "run_to_table", lambda *a, **k: pytest.fail("a memory sink holds all rows"))
    data = "/root/testdata/sf0.001"
    assert support.QUERIES["s_stream_dedupe"](spark, data).first().n == spark.read.parquet(f"{data}/events.parquet").select("event_id").distinct().count()


@pytest.mark.parametrize("granularity", ["set", "batch", "tuple", "sequential"])
def test_interpreter_asks_the_store_seldom_and_for_what_matters(spark, granularity, monkeypatch):
    far = {(i, i + 1) for i in range(1_000_000, 1_000_500)}
    c = catalog_of(spark, {"b": {(i // 2, i) for i in range(2, 400)} | far})
    run = interpreter(spark, REACH, c, "a(X*, Y)", granularity=granularity, batch=7, tracing=False)
    asked, fetch = [], Interpreter._facts
    monkeypatch.setattr(Interpreter, "_facts", lambda self, pred, at, keys: asked.append(own := fetch(self, pred, at, keys)) or own)
    assert run.run((1,)) == {(i,) for i in range(2, 400)}
    assert len(asked) < 40  # 399 goals
    assert {r for own in asked for rows in own.values() for r in rows}.isdisjoint(far)
    assert run.counts()["facts_read"] == 398 and run.trace == []


def test_interpreter_holds_more_facts_than_it_is_asked_for(spark):
    from pyspark.sql import functions as F

    many = spark.range(1, 250_001).select((F.col("id") * 10).alias("x"), (F.col("id") * 10 + 1).alias("y"))
    run = interpreter(spark, REACH, FactCatalog(spark).add("b", many), "a(X*, Y)")
    assert run.run((10,)) == {(11,)}


def test_counting_is_refused_for_cycles_in_the_orders_only(spark, tmp_path):
    from ruleflow.queries import QUERIES

    for t in ("part", "lineitem"):
        (tmp_path / f"{t}.parquet").symlink_to(f"/root/testdata/sf0.001/{t}.parquet")
    for k, priorities in enumerate((("1-URGENT", "2-HIGH", "5-LOW"), ("1-URGENT", "2-HIGH", "1-URGENT"))):
        orders = spark.createDataFrame([(i, 7, f"2000-01-0{i}", p) for i, p in enumerate(priorities, 1)], "o_orderkey bigint, o_custkey bigint, o_orderdate string, o_orderpriority string")
        orders.write.mode("overwrite").parquet(f"{tmp_path}/orders.parquet")
        assert rows(QUERIES["b_refusals"](spark, str(tmp_path))) == [("counting_cyclic", k), ("partitioned_nested", 1), ("pushed_nested", 1)]


@pytest.mark.parametrize("name", [
    "t_tree_nodes",
    "t_topology",
    "t_levels",
    "t_grounded",
    "t_graph_size",
    "t_carry",
    "m_predicates",
    "m_inbox_sizes",
    "w01_superstep_counts",
])
def test_moved_queries_read_the_given_tables(spark, name):
    from ruleflow.queries import QUERIES, SQL

    duckdb = pytest.importorskip("duckdb")
    got = {}
    for sf in ("0.001", "0.01"):
        at = f"/root/testdata/sf{sf}"
        con = duckdb.connect()
        for t in ("part", "lineitem", "orders"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}/{t}.parquet'")
        got[sf] = sorted(map(repr, map(tuple, QUERIES[name](spark, at).collect())))
        assert got[sf] == sorted(map(repr, con.execute(SQL[name]).fetchall()))
    assert got["0.001"] != got["0.01"]


@pytest.mark.parametrize(("ordering", "how"), [("as_written", {}), ("as_written", {"local_rows": 0, "inline_stored": True}), ("most_given", {"inline_stored": True})])
def test_nothing_given_opens_the_roots_predicate_once(spark, ordering, how):
    rnd = random.Random(7)
    facts = {p: {tuple(rnd.randrange(6) for _ in range(n)) for _ in range(14)} for p, n in (("e", 3), ("b", 2), ("d", 2), ("f", 3))}
    c = catalog_of(spark, facts)
    answer = Engine(spark, MUTUAL, c, EvalConfig(ordering=ordering, **how)).solve("a1(X, Y, Z)")
    assert set(rows(answer.df)) == brute(MUTUAL, facts, "a1")
    assert [n.id for n in answer.tree.leads() if n.pattern.pred == "a1"] == [0]
    assert answer.evaluation.goals[0].count == 1


def test_more_seeds_than_facts_to_start_from(spark):
    rnd = random.Random(3)
    facts = {p: {tuple(rnd.randrange(6) for _ in range(n)) for _ in range(14)} for p, n in (("e", 3), ("b", 2), ("d", 2), ("f", 3))}
    c = catalog_of(spark, facts)
    seeds = spark.range(4 * 300).selectExpr("id % 4 as x", "id div 4 as y")
    answer = Engine(spark, MUTUAL, c, EvalConfig(inline_stored=True)).solve("a1(X*, Y*, Z)", seeds)
    assert set(rows(answer.df)) == {r for r in brute(MUTUAL, facts, "a1") if r[0] < 4}
    assert not answer.tree[0].pattern.given


def cached(spark, facts):
    out = catalog_of(spark, facts)
    out.cache = True
    return out


@pytest.mark.parametrize("how", [{"granularity": "batch", "batch": 5}, {"granularity": "tuple"}, {"granularity": "sequential"}, {}, {"inline_stored": True}, {"conjunctive": False, "keep_stored_tickets": False}])
def test_few_facts_and_messages_need_no_jobs(spark, how):
    rnd = random.Random(11)
    facts = {p: {tuple(rnd.randrange(5) for _ in range(n)) for _ in range(10)} for p, n in (("e", 3), ("b", 2), ("d", 2), ("f", 3))}
    for query, own in (("a1(X*, Y*, Z)", [next(iter(sorted(facts["e"])))[:2]]), ("a1(X, Y, Z)", None)):
        c = cached(spark, facts)
        answer = Engine(spark, MUTUAL, c, EvalConfig(**how)).solve(query, own)
        c.release()
        assert set(rows(answer.df)) == {r for r in brute(MUTUAL, facts, "a1") if own is None or r[:2] == own[0]}
        assert answer.evaluation.step > 3 and answer.evaluation.settler.jobs <= 2  # the seeds


@pytest.mark.parametrize(("near_rows", "near_facts"), [(6, 10_000), (10_000, 0)])
@pytest.mark.parametrize("how", [{"granularity": "batch", "batch": 40}, {"inline_stored": True}, {}])
def test_what_grows_too_large_for_the_driver_goes_on_as_dataframes(spark, how, near_rows, near_facts, monkeypatch):
    from ruleflow import engine, near

    monkeypatch.setattr(engine, "NEAR_ROWS", near_rows)
    monkeypatch.setattr(near, "NEAR_ROWS", near_rows)
    monkeypatch.setattr(near, "NEAR_FACTS", near_facts)
    facts = {"e1": {(i, i + 100) for i in range(12)} | {(3, 104)}, "e2": {(i // 2, i) for i in range(1, 12)} | {(i + 100, i + 99) for i in range(1, 12)}}
    c = cached(spark, facts)
    answer = Engine(spark, NESTED, c, EvalConfig(**how)).solve("p(X*, Y)", [(1,)])
    assert set(rows(answer.df)) == {r for r in brute(NESTED, facts, "p") if r[0] == 1}
    assert answer.evaluation.settler.jobs > 1
    c.release()


def test_a_chain_is_walked_without_a_goal_for_each_link(spark):
    long = 120
    c = cached(spark, {"b": {(i, i + 1) for i in range(long)}})
    answer = Engine(spark, REACH, c, EvalConfig(inline_stored=True, tail=True)).solve("a(X*, Y)", spark.createDataFrame([(0,), (long - 2,)], "x bigint"))
    c.release()
    run = answer.evaluation
    assert rows(answer.df) == [(0, i) for i in range(1, long + 1)] + [(long - 2, long - 1), (long - 2, long)]
    assert sum(h.count for book in (run.tickets, run.goals, run.found) for h in book.values()) < 10 * long and run.step < 2 * long


@pytest.mark.parametrize("cache", [False, True])
def test_goals_are_handed_on_where_rules_end_in_their_head(spark, cache):
    from ruleflow.api import handed_on
    from ruleflow.lang import parse_rules
    from ruleflow.pattern import Pattern

    rules = "a(X, U, Y) <- e(X, U, Y). a(X, U, Y) <- f(X, U, Z, V), g(V, W), a(Z, W, Y). a(X, U, Y) <- g(X, U), e(U, X, Y). a(X, U, Y) <- g(X, Z), g(U, W), a(W, Z, Y)."
    rnd = random.Random(5)
    facts = {p: {tuple(rnd.randrange(5) for _ in range(n)) for _ in range(k)} for p, n, k in (("e", 3, 6), ("f", 4, 30), ("g", 2, 5))}
    c = cached(spark, facts) if cache else catalog_of(spark, facts)
    want = brute(rules, facts, "a")
    heads = sorted({r[:2] for r in want})[:3]
    for tail in (True, False):
        answer = Engine(spark, rules, c, EvalConfig(inline_stored=True, tail=tail)).solve("a(X*, U*, Y)", heads)
        assert set(rows(answer.df)) == {r for r in want if r[:2] in heads}, tail
    c.release()
    kept_out = ((REACH, "a(X, Y*)"), (REACH, "a(X, Y)"), (REACH, "a(X*, Y*)"), (REACH_LEFT, "a(X*, Y)"), (NESTED, "p(X*, Y)"), (MUTUAL, "a1(X*, Y*, Z)"), (NONLINEAR, "s(X*, Y, Z)"))
    more = "a(X, U, Y) <- e(X, U, Y). a(X, U, Y) <- g(U, W), a(X, W, Y)."  # X goes on unchanged
    assert [handed_on(parse_rules(r), Pattern.parse(q)[0]) for r, q in (*kept_out, (more, "a(X*, U*, Y)"), (REACH + " a(X, Y) <- b(X, Y), X < 3.", "a(X*, Y)"))] == [None] * 9
    assert handed_on(parse_rules(REACH), Pattern.parse("a(X*, Y)")[0]) is not None


def test_methods_race_side_by_side_over_shared_facts(spark, monkeypatch):
    import threading

    from ruleflow import queries

    meet = threading.Barrier(2, timeout=60)
    catalogs = []

    def met(method):
        def run(spark, rules, catalog, query, seeds):
            catalogs.append(catalog)
            meet.wait()
            return method(spark, rules, catalog, query, seeds)

        return run

    monkeypatch.setattr(queries, "_RACE", {"w04_reach_bf": ("seminaive",), "w10_branch_k32": ("magic",)})
    monkeypatch.setattr(queries, "_METHODS", {k: met(queries._METHODS[k]) for k in ("seminaive", "magic")})
    got = queries.m_shootout(spark, "/root/testdata/sf0.001").collect()
    assert [tuple(r)[:2] for r in got] == [("w04_reach_bf", "engine"), ("w04_reach_bf", "seminaive"), ("w10_branch_k32", "engine"), ("w10_branch_k32", "magic")]
    assert got[0].answers == got[1].answers > 0 and got[2].answers == got[3].answers > 0
    assert len({id(c) for c in catalogs}) == 2 and not any(c._ready for c in catalogs)


def test_rounds_over_few_facts_need_no_jobs(spark):
    rnd = random.Random(3)
    facts = {p: {tuple(rnd.randrange(6) for _ in range(n)) for _ in range(k)} for p, n, k in (("e", 3, 12), ("b", 2, 9), ("f", 3, 12), ("d", 2, 9))}
    c = cached(spark, facts)
    want = brute(MUTUAL, facts, "a1")
    seeds = sorted({r[:2] for r in want})[:2]
    for method in (base.lfp_then_select, base.lfp_seminaive, base.magic_rewrite, base.supplementary_rewrite, base.connection_graph, base.restart_subquery):
        run = method(spark, MUTUAL, c, "a1(X*, Y*, Z)", seeds)
        assert set(rows(run.df)) == {r for r in want if r[:2] in seeds}, method.__name__
        if "jobs" in run.extra:
            assert run.extra["jobs"] == (method is base.connection_graph), method.__name__  # its seeds
    c.release()


@pytest.mark.parametrize(("near_rows", "near_facts"), [(5, 10_000), (10_000, 3)])
@pytest.mark.parametrize("method", [base.lfp_seminaive, base.restart_subquery])
def test_rounds_too_large_for_the_driver_go_by_jobs(spark, monkeypatch, method, near_rows, near_facts):
    from ruleflow import near
    from ruleflow.baselines import fixpoint, others

    for module in (near, fixpoint, others):
        monkeypatch.setattr(module, "NEAR_ROWS", near_rows)
    monkeypatch.setattr(near, "NEAR_FACTS", near_facts)
    facts = {"b": {(1, 2), (2, 3), (3, 1), (3, 4)}}
    c = cached(spark, facts)
    assert rows(method(spark, REACH, c, "a(1, Y)").df) == sorted(r for r in brute(REACH, facts, "a") if r[0] == 1)
    c.release()


def test_rounds_in_the_driver_keep_types_and_repeated_variables(spark):
    rules = "a(X, Y) <- n(X, Y). a(X, Y) <- a(X, Z), w(Z, Y). loop(X) <- a(X, X). name(S) <- loop(X), s(X, S)."
    c = FactCatalog(spark, cache=True).add("n", spark.createDataFrame([(1, 2), (5, 6)], "x int, y int")).add("w", spark.createDataFrame([(2, 1), (6, 7), (None, 1)], "x bigint, y bigint"))
    c.add("s", spark.createDataFrame([(1, "one"), (5, "five")], "x smallint, s string"))
    run = base.lfp_seminaive(spark, rules, c, "name(S)")
    assert rows(run.df) == [("one",)] and run.extra["jobs"] == 0
    whole = base.lfp_seminaive(spark, rules, c, "a(X, Y)").df
    assert rows(whole) == [(1, 1), (1, 2), (5, 6), (5, 7)] and [f.dataType.simpleString() for f in whole.schema.fields] == ["int", "bigint"]
    c.release()


def test_index_of_a_growing_table_joins_as_a_join(monkeypatch):
    import pyarrow as pa

    from ruleflow import near

    rnd = random.Random(8)
    rows_ = [(rnd.randrange(9_000), i) for i in range(45_000)]
    index = {}
    for size in (21_000, 30_000, 31_000, 45_000):
        table = pa.concat_tables([pa.table({"k": [k for k, _ in part], "a": [a for _, a in part]}) for part in (rows_[:size // 2], rows_[size // 2 : size])])
        few = [(rnd.randrange(-5, 9_010), i) for i in range(40)] + [(rows_[size - 1][0], 99)]
        small = pa.table({"b": [b for _, b in few], "k": [k for k, _ in few]})
        got = near.indexed(index, "t", table, small, ["k"]).select(["k", "a", "b"])
        assert sorted(zip(*(c.to_pylist() for c in got.columns), strict=True)) == sorted((k, a, b) for k, b in few for x, a in rows_[:size] if x == k)
        assert near.indexed(index, "t", table, small.slice(0, 0), ["k"]).num_rows == 0
    assert list(index) == [("t", "k")] and len(index["t", "k"].keys) == 45_000
    monkeypatch.setattr(near, "NEAR_ROWS", 3)
    assert near.indexed(index, "t", table, small, ["k"]) is None


def test_batches_are_taken_from_the_front_of_inboxes_sifted_as_they_grow(spark, monkeypatch):
    import pyarrow as pa

    from ruleflow import engine

    monkeypatch.setattr(engine, "LOCAL_ROWS", 20)
    c = cached(spark, {"b": {(i, i + 1) for i in range(30)}})
    e = Engine(spark, REACH, c, EvalConfig(granularity="batch", batch=5))
    program, cat = e.program()
    run = engine.Evaluation(spark, program, e.compile("a(X*, Y)"), cat, e.config)
    assert run.near.load()
    names = run.found_schema(0).names
    table = lambda rows: pa.table(dict(zip(names, map(list, zip(*rows, strict=True)), strict=True)))
    few = [table([(9, 1), (8, 1), (7, 1)]), table([(6, 1), (5, 1), (4, 1), (3, 1)])]
    _, taken = run._take({}, {0: few}, 5)
    assert [r for f in taken[0] for r in f["g0"].to_pylist()] == [9, 8, 7, 6, 5] and [r for f in run.replies.pop(0) for r in f["g0"].to_pylist()] == [4, 3]
    run.held(run.found, 0, run.found_schema(0)).append(engine.Delta(spark, run.found_schema(0), 2, table=table([(1, 1), (2, 1)])))
    _, taken = run._take({}, {0: [table([(i % 12, 1) for i in range(60)])]}, 5)
    waiting = [r for f in (*taken[0], *run.replies.pop(0)) for r in f["g0"].to_pylist()]
    assert sorted(waiting) == [0, *range(3, 12)]
    c.release()
