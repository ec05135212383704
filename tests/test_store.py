"""Large deltas, store access, periodic saves."""

from pyspark.sql import functions as F

from ruleflow import baselines as base
from ruleflow import ops
from ruleflow.api import Engine
from ruleflow.catalog import FactAccess, FactCatalog
from ruleflow.engine import EvalConfig
from ruleflow.store import Settler, remove_out
from ruleflow.workloads import NESTED, REACH


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_large_deltas_are_written_by_many_tasks(spark):
    settler = Settler(spark, local_rows=10)
    wide = spark.range(0, 4000, 1, 4).select(F.col("id").alias("a"), (F.col("id") * 2).alias("b"))
    done = settler.run([{"x": wide, "y": wide.select("a").filter("a < 100"), "none": wide.filter("a < 0")}])
    assert (done["x"].count, done["y"].count, done["none"].count) == (4000, 100, 0)
    assert rows(done["x"].frame) == [(i, 2 * i) for i in range(4000)] and rows(done["y"].frame) == [(i,) for i in range(100)]
    files = [f for f in done["x"].frame.inputFiles() if "/tag=0/" in f]
    assert len(files) >= 4  # one task would leave one file
    assert not settler.expect_small
    remove_out(done["x"].frame)


def test_known_values_reach_the_scan(spark, tmp_path):
    links = spark.range(0, 1000).select(F.col("id").alias("x"), (F.col("id") + 1).alias("y"))
    ops.save_sorted(links, str(tmp_path / "links"), ["x"], 8)
    catalog = FactCatalog(spark).from_parquet("b", str(tmp_path / "links"))
    engine = Engine(spark, REACH, catalog, EvalConfig(inline_stored=True))
    program, cat = engine.program()
    tree = engine.compile("a(X*, Y)")
    access, atom = FactAccess(cat, program.types), next(n.pattern.atoms[0] for n in tree.nodes if n.stored)
    for own, wanted in (([3, 5], "In(x, [3,5])"), (list(range(40, 90)), "LessThanOrEqual(x,89)")):
        plan = access.pushed(access.relation(atom), atom, {atom.terms[0]: own})._jdf.queryExecution().executedPlan().toString()
        assert wanted in plan, plan
    assert len(rows(engine.solve("a(980, Y)").df)) == 20
    assert rows(Engine(spark, REACH, catalog, EvalConfig()).solve("a(X*, Y)", [(990,), (995,)]).df) == rows(Engine(spark, REACH, FactCatalog(spark, cache=True).add("b", links), EvalConfig()).solve("a(X*, Y)", [(990,), (995,)]).df)


def test_store_queries_overlap_and_share_scans(spark):
    c = FactCatalog(spark).from_rows("e1", "x bigint, y bigint", [(1, 2), (2, 3), (4, 7)]).from_rows("e2", "x bigint, y bigint", [(1, 2), (2, 1), (2, 4), (3, 5), (5, 6), (7, 8)])
    want = rows(Engine(spark, NESTED, c, EvalConfig()).solve("p(1, Y)").df)
    for how in ({"max_concurrent": 2}, {"max_concurrent": 1, "scheduler": "most_asks"}, {"max_concurrent": 1, "overlap": False}, {"share_scans": True, "conjunctive": False}):
        answer = Engine(spark, NESTED, c, EvalConfig(**how)).solve("p(1, Y)")
        assert rows(answer.df) == want, how
        assert answer.metrics.total("concurrent_accesses") <= how.get("max_concurrent", 9)
    both = "r(X, Y) <- b(X, Y). r(X, Y) <- b(X, Z), s(Z, Y). s(X, Y) <- b(Y, X)."
    c = FactCatalog(spark).from_rows("b", "x bigint, y bigint", [(1, 2), (2, 1), (3, 2), (2, 5)])
    plain = Engine(spark, both, c, EvalConfig(conjunctive=False)).solve("r(1, Y)")
    shared = Engine(spark, both, c, EvalConfig(conjunctive=False, share_scans=True)).solve("r(1, Y)")
    assert rows(shared.df) == rows(plain.df) and shared.metrics.total("accesses") <= plain.metrics.total("accesses")


def test_saves_on_the_way(spark, tmp_path):
    c = FactCatalog(spark).from_rows("b", "x bigint, y bigint", [(i, i + 1) for i in range(4)])
    whole = Engine(spark, REACH, c, EvalConfig(save_to=str(tmp_path), save_every=3)).solve("a(X*, Y)", [(0,)])
    steps = sorted(p.name for p in tmp_path.iterdir())
    assert steps[0] == "step-00000003" and len(steps) >= 2
    again = Engine(spark, REACH, c, EvalConfig()).solve("a(X*, Y)", resume=str(tmp_path / steps[0]))
    assert rows(again.df.filter("X = 0")) == [(0, y) for (y,) in rows(whole.df.select("Y"))]


def test_seeds_as_frames_and_pairs_without_a_shared_variable(spark):
    c = FactCatalog(spark).from_rows("b", "x bigint, y bigint", [(1, 2), (2, 3), (3, 4), (1, 5), (5, 4)])
    seeds = spark.createDataFrame([(1,), (3,), (3,), (None,)], "s bigint")
    want = [(1, 2), (1, 3), (1, 4), (1, 5), (3, 4)]
    for method in (base.lfp_seminaive, base.relevant_fact_expansion, base.magic_rewrite, base.supplementary_rewrite, base.counting_rewrite, base.restart_subquery, base.duplicated_parallel, base.sequential, base.native_recursive_cte):
        assert rows(method(spark, REACH, c, "a(X*, Y)", seeds).df.select("X", "Y")) == want, method.__name__
    c = FactCatalog(spark).from_rows("b", "x bigint", [(1,), (2,)]).from_rows("d", "x bigint", [(7,), (8,)])
    assert rows(Engine(spark, "q(X, Y) <- b(X), d(Y).", c, EvalConfig(inline_stored=True, conjunctive=False)).solve("q(X, Y)").df) == [(1, 7), (1, 8), (2, 7), (2, 8)]


def test_unfinished_duplicated_evaluation_says_so(spark):
    c = FactCatalog(spark).from_rows("b", "x bigint, y bigint", [(1, 2), (2, 1)])
    assert not base.duplicated_parallel(spark, REACH, c, "a(1, Y)", max_supersteps=6).extra["finished"]
