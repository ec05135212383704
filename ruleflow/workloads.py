"""The recursive workloads: rules, stored relations, query, seeds, and the same in SQL."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .api import Answer, Engine
from .catalog import FactCatalog
from .engine import EvalConfig
from .relations import ctes, relation

NESTED = "p(X, Y) <- e1(X, Y). p(X, Y) <- e2(X, Z), p(Z, T), e2(T, Y)."
REACH = "a(X, Y) <- b(X, Y). a(X, Y) <- b(X, Z), a(Z, Y)."
REACH_LEFT = "a(X, Y) <- b(X, Y). a(X, Y) <- a(X, Z), b(Z, Y)."
MUTUAL = """
a1(X, Y, Z) <- e(X, Y, Z).
a1(X, Y, Z) <- b(X, Z1), a1(T, Z1, Z), c1(Z1, T, Y).
c1(X, Y, Z) <- f(X, Y, Z).
c1(X, Y, Z) <- d(X, Z1), a1(Z1, Z, Y).
"""
NONLINEAR = "s(X, Y, Z) <- p(X, Y, Z). s(X, Y, Z) <- q(X, Y, T), s(T, U, W), s(U, V, R), t(W, R, X, Z)."
LEVELS = REACH.replace("a(", "tc(") + " same(X, Y) <- tc(X, Z), tc(Y, Z)."

TRACE_E1 = [("b", "c"), ("d", "g")]
TRACE_E2 = [("a", "b"), ("b", "a"), ("c", "d"), ("d", "e"), ("e", "f"), ("g", "h")]


@dataclass(frozen=True)
class Workload:
    """facts: predicate to relation; seeds: SQL over the relations for the given values (none: the query has them)."""

    rules: str
    facts: dict[str, str]
    query: str
    sql: str
    seeds: str | None = None
    ordering: str = "grounded_first"
    inline: bool = True
    columns: tuple[str, ...] = ()
    extra: tuple[str, ...] = field(default=())

    def config(self, **changes) -> EvalConfig:
        return EvalConfig(**({"ordering": self.ordering, "inline_stored": self.inline, "tail": True} | changes))

    def catalog(self, spark: SparkSession, sf_dir: str, cache: bool = True) -> FactCatalog:
        out = FactCatalog(spark, cache=cache)
        for pred, name in self.facts.items():
            out.add(pred, relation(spark, sf_dir, name))
        return out

    def seed_rows(self, spark: SparkSession, sf_dir: str) -> DataFrame | None:
        if self.seeds is None:
            return None
        names = sorted({*self.facts.values(), *self.extra}, key=len, reverse=True)
        text = self.seeds
        frames = {}
        for n in names:
            if re.search(rf"\b{n}\b", text):
                text = re.sub(rf"\b{n}\b", "{" + f"r{len(frames)}" + "}", text)
                frames[f"r{len(frames)}"] = relation(spark, sf_dir, n) if n != "supplier" and n != "part" else spark.read.parquet(f"{sf_dir}/{n}.parquet")
        return spark.sql(text, **frames)

    def solve(self, spark: SparkSession, sf_dir: str, query: str | None = None, **changes) -> Answer:
        catalog = self.catalog(spark, sf_dir)
        try:
            answer = Engine(spark, self.rules, catalog, self.config(**changes)).solve(query or self.query, self.seed_rows(spark, sf_dir))
        finally:
            catalog.release()
        return answer

    def run(self, spark: SparkSession, sf_dir: str, **changes) -> DataFrame:
        return self.named(self.solve(spark, sf_dir, **changes).df)

    def named(self, df: DataFrame) -> DataFrame:
        return df.toDF(*(self.columns or ("x", "y", "z")[: len(df.columns)]))

    def oracle(self) -> str:
        return f"WITH RECURSIVE {ctes(*dict.fromkeys(n for n in (*self.facts.values(), *self.extra) if n not in ('supplier', 'part')))},\n{self.sql}"


def closure(edge: str, where: str) -> str:
    """Pairs reachable from the edges that `where` picks."""
    return f"r(x, y) AS (SELECT x, y FROM {edge} WHERE {where} UNION SELECT r.x, e.y FROM r JOIN {edge} e ON r.y = e.x)\nSELECT x, y FROM r"


def backwards(edge: str, where: str) -> str:
    return f"r(x, y) AS (SELECT x, y FROM {edge} WHERE {where} UNION SELECT e.x, r.y FROM r JOIN {edge} e ON e.y = r.x)\nSELECT x, y FROM r"


def nested(e1: str, e2: str, where: str) -> str:
    return f"r(x, y) AS (SELECT x, y FROM {e1} UNION SELECT a.x, b.y FROM {e2} a JOIN r ON a.y = r.x JOIN {e2} b ON b.x = r.y)\nSELECT x, y FROM r WHERE {where}"


_MUTUAL_SQL = """r(k, x, y, z, o) USING KEY (k, x, y, z) AS (
  SELECT * FROM (SELECT 'a' AS k, x, y, z, 1 AS o FROM e3 UNION ALL SELECT 'c', x, y, z, 1 FROM f3)
  UNION
  SELECT n.k, n.x, n.y, n.z, 1 FROM (
    SELECT 'a' AS k, b.x AS x, c.z AS y, a.z AS z FROM b3 b JOIN recurring.r c ON c.k = 'c' AND c.x = b.y JOIN recurring.r a ON a.k = 'a' AND a.x = c.y AND a.y = b.y
    UNION
    SELECT 'c', d.x, a.z, a.y FROM d3 d JOIN recurring.r a ON a.k = 'a' AND a.x = d.y) n
  WHERE NOT EXISTS (SELECT 1 FROM recurring.r q WHERE q.k = n.k AND q.x = n.x AND q.y = n.y AND q.z = n.z))
"""
_NONLINEAR_SQL = """r(x, y, z, o) USING KEY (x, y, z) AS (
  SELECT x, y, z, 1 FROM p4
  UNION
  SELECT n.x, n.y, n.z, 1 FROM (
    SELECT DISTINCT q.x AS x, q.y AS y, t.z AS z FROM q4 q JOIN recurring.r a ON a.x = q.t JOIN recurring.r b ON b.x = a.y JOIN t4 t ON t.w = a.z AND t.r = b.z AND t.x = q.x) n
  WHERE NOT EXISTS (SELECT 1 FROM recurring.r q WHERE q.x = n.x AND q.y = n.y AND q.z = n.z))
"""
_ABC = {"e": "e3", "b": "b3", "f": "f3", "d": "d3"}
_PQT = {"p": "p4", "q": "q4", "t": "t4"}
_TREE2 = {"e1": "part_pair", "e2": "part_tree"}

WORKLOADS: dict[str, Workload] = {
    "w02_nested_path_bf": Workload(NESTED, _TREE2, "p(3, Y)", nested("part_pair", "part_tree", "x = 3")),
    "w02_nested_path_fb": Workload(NESTED, _TREE2, "p(X, 24)", nested("part_pair", "part_tree", "y = 24")),
    "w02_nested_path_ff": Workload(NESTED, _TREE2, "p(X, Y)", nested("part_pair", "part_tree", "true")),
    "w02_nested_path_bb": Workload(NESTED, _TREE2, "p(X*, Y*)", nested("part_pair", "part_tree", "x = 3 AND y IN (SELECT min(y) FROM part_pair WHERE x = 3)"), seeds="SELECT x, min(y) AS y FROM part_pair WHERE x = 3 GROUP BY x"),
    "w03_nested_path_cyclic": Workload(NESTED, {"e1": "supp_nation_pair", "e2": "supp_link"}, "p(X*, Y)", nested("supp_nation_pair", "supp_link", "x = (SELECT min(x) FROM supp_nation_pair)"), seeds="SELECT min(x) FROM supp_nation_pair"),
    "w04_reach_bf": Workload(REACH, {"b": "part_tree"}, "a(3, Y)", closure("part_tree", "x = 3")),
    "w05_reach_fb": Workload(REACH, {"b": "part_tree"}, "a(X, Y*)", backwards("part_tree", "y = (SELECT max(p_partkey) FROM part)"), seeds="SELECT max(y) FROM part_tree"),
    "w06_bad_order": Workload(REACH, {"b": "part_tree"}, "a(3, Y)", closure("part_tree", "x = 3"), ordering="worst_order", inline=False),
    "w07_order_chain": Workload(REACH, {"b": "order_next"}, "a(0, Y)", closure("order_next", "x = 0")),
    "w08_event_chain": Workload(REACH, {"b": "event_next"}, "a(0, Y)", closure("event_next", "x = 0")),
    "w09_turn_chain": Workload(REACH, {"b": "turn_next"}, "a(X*, Y)", closure("turn_next", "x = (SELECT min(x) FROM turn_next)"), seeds="SELECT min(x) FROM turn_next"),
    "w10_branch_k2": Workload(REACH, {"b": "part_tree_k2"}, "a(1, Y)", closure("part_tree_k2", "x = 1")),
    "w10_branch_k8": Workload(REACH, {"b": "part_tree"}, "a(1, Y)", closure("part_tree", "x = 1")),
    "w10_branch_k32": Workload(REACH, {"b": "part_tree_k32"}, "a(1, Y)", closure("part_tree_k32", "x = 1")),
    "w11_cycle_bf": Workload(REACH, {"b": "supp_link"}, "a(X*, Y)", closure("supp_link", "x = (SELECT min(x) FROM supp_link)"), seeds="SELECT min(x) FROM supp_link"),
    "w11_cycle_ff": Workload(REACH, {"b": "supp_link"}, "a(X, Y)", closure("supp_link", "true")),
    "w12_mutual_bbf": Workload(MUTUAL, _ABC, "a1(X*, Y*, Z)", _MUTUAL_SQL + "SELECT x, y, z FROM r WHERE k = 'a' AND (x, y) = (SELECT (x, y) FROM e3 ORDER BY x, y LIMIT 1)", seeds="SELECT x, y FROM e3 ORDER BY x, y LIMIT 1"),
    "w12_mutual_fff": Workload(MUTUAL, _ABC, "a1(X, Y, Z)", _MUTUAL_SQL + "SELECT x, y, z FROM r WHERE k = 'a'"),
    "w12_mutual_c1": Workload(MUTUAL, _ABC, "c1(X, Y, Z)", _MUTUAL_SQL + "SELECT x, y, z FROM r WHERE k = 'c'"),
    "w13_nonlinear_bff": Workload(NONLINEAR, _PQT, "s(X*, Y, Z)", _NONLINEAR_SQL + "SELECT x, y, z FROM r WHERE x = (SELECT min(x) FROM p4)", seeds="SELECT min(x) FROM p4", ordering="as_written"),
    "w13_nonlinear_fff": Workload(NONLINEAR, _PQT, "s(X, Y, Z)", _NONLINEAR_SQL + "SELECT x, y, z FROM r", ordering="as_written"),
    "w14_many_seeds": Workload(REACH, {"b": "supp_link"}, "a(X*, Y)", closure("supp_link", "x IN (SELECT s_suppkey FROM supplier WHERE s_nationkey < 10)"), seeds="SELECT s_suppkey FROM supplier WHERE s_nationkey < 10", extra=("supplier",)),
    "w14_many_seeds_tree": Workload(REACH, {"b": "part_tree"}, "a(X*, Y)", closure("part_tree", "x IN (SELECT p_partkey FROM part WHERE p_brand = 'Brand#4')"), seeds="SELECT p_partkey FROM part WHERE p_brand = 'Brand#4'", extra=("part",)),
    "w16_levels": Workload(LEVELS, {"b": "supp_link"}, "same(X*, Y)", "r(x, y) AS (SELECT x, y FROM supp_link UNION SELECT r.x, e.y FROM r JOIN supp_link e ON r.y = e.x)\nSELECT DISTINCT a.x, b.x AS y FROM r a JOIN r b ON a.y = b.y WHERE a.x = (SELECT min(x) FROM supp_link)", seeds="SELECT min(x) FROM supp_link"),
    "w16_levels_ff": Workload(LEVELS, {"b": "supp_link"}, "same(X, Y)", "r(x, y) AS (SELECT x, y FROM supp_link UNION SELECT r.x, e.y FROM r JOIN supp_link e ON r.y = e.x)\nSELECT DISTINCT a.x, b.x AS y FROM r a JOIN r b ON a.y = b.y"),
    "w19_links": Workload(REACH, {"b": "page_hop"}, "a(X*, Y)", closure("page_hop", "x = (SELECT min(x) FROM page_hop)"), seeds="SELECT min(x) FROM page_hop"),
}
