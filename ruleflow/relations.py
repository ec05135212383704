"""Stored relations over the given tables, in SQL that Spark and other engines read alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

BASE = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "pages", "conversations")


def _tree(k: int) -> str:
    return f"SELECT CAST(floor(p_partkey / {float(k)}) AS BIGINT) AS x, p_partkey AS y FROM part WHERE p_partkey > 0"


RELATIONS: dict[str, str] = {
    "part_tree": _tree(8),
    "part_tree_k2": _tree(2),
    "part_tree_k32": _tree(32),
    "part_pair": "SELECT DISTINCT a.l_partkey AS x, b.l_partkey AS y FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber = b.l_linenumber - 1 AND a.l_partkey <> b.l_partkey WHERE a.l_returnflag = 'R' AND a.l_quantity >= 40",
    "order_next": "SELECT x, y FROM (SELECT o_orderkey AS x, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS y FROM orders) q WHERE y IS NOT NULL",
    "event_next": "SELECT x, y FROM (SELECT event_id AS x, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS y FROM events) q WHERE y IS NOT NULL",
    "prio_next": "SELECT DISTINCT x, y FROM (SELECT CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS x, lead(CAST(substr(o_orderpriority, 1, 1) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS y FROM orders) q WHERE y IS NOT NULL",
    "turn_next": "SELECT c.conv_id * 1000 + c.turn AS x, d.conv_id * 1000 + d.turn AS y FROM conversations c JOIN conversations d ON d.conv_id = c.conv_id AND d.turn = c.turn + 1",
    "supply": "SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND l_quantity >= 49",
    "supp_link": "SELECT DISTINCT a.s AS x, b.s AS y FROM supply a JOIN supply b ON a.p = b.p AND a.s <> b.s",
    "supp_nation_pair": "SELECT a.s_suppkey AS x, b.s_suppkey AS y FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey <> b.s_suppkey",
    "li46": "SELECT * FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND l_quantity >= 46",
    "b3": "SELECT DISTINCT l_suppkey AS x, l_partkey AS y FROM li46 WHERE l_linenumber <= 3",
    "d3": "SELECT DISTINCT l_partkey AS x, l_suppkey AS y FROM li46 WHERE l_linenumber > 3",
    "e3": "SELECT DISTINCT a.l_suppkey AS x, a.l_partkey AS y, b.l_suppkey AS z FROM li46 a JOIN li46 b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey <> b.l_suppkey",
    "f3": "SELECT DISTINCT a.l_partkey AS x, a.l_suppkey AS y, b.l_partkey AS z FROM li46 a JOIN li46 b ON a.l_orderkey = b.l_orderkey AND a.l_partkey <> b.l_partkey",
    "ol44": "SELECT l.l_orderkey, l.l_suppkey, l.l_linenumber, l.l_shipdate, l.l_partkey, CAST(substr(o.o_orderpriority, 1, 1) AS INT) AS prio FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey WHERE l.l_returnflag = 'R' AND l.l_linestatus = 'F' AND l.l_quantity >= 44",
    "p4": "SELECT DISTINCT a.l_suppkey AS x, b.l_suppkey AS y, a.prio AS z FROM ol44 a JOIN ol44 b ON a.l_orderkey = b.l_orderkey AND a.l_linenumber < b.l_linenumber AND a.l_suppkey <> b.l_suppkey",
    "q4": "SELECT DISTINCT a.l_suppkey AS x, b.l_suppkey AS y, c.l_suppkey AS t FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 JOIN lineitem c ON c.l_orderkey = a.l_orderkey AND c.l_linenumber = a.l_linenumber + 2 WHERE a.l_returnflag = 'R' AND a.l_linestatus = 'F' AND a.l_quantity >= 45",
    "t4": "SELECT DISTINCT w, r, x, z FROM (SELECT prio AS w, lead(prio, 1) OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey) AS r, l_suppkey AS x, lead(prio, 2) OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey) AS z FROM ol44) q WHERE z IS NOT NULL",
    "page_link": "SELECT DISTINCT page_id AS x, href AS h FROM page_href",
    "page_hop": "SELECT DISTINCT x, y FROM (SELECT x, lead(x) OVER (PARTITION BY h ORDER BY x) AS y FROM page_link) q WHERE y IS NOT NULL",
}
#: The one relation whose spelling differs between the engines: one row per link of a page.
HREF_SPARK = "SELECT page_id, href FROM pages LATERAL VIEW explode(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) e AS href"
HREF_SQL = "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS href FROM pages"
_NEEDS = {"supp_link": ("supply",), "b3": ("li46",), "d3": ("li46",), "e3": ("li46",), "f3": ("li46",), "p4": ("ol44",), "t4": ("ol44",), "page_link": ("page_href",), "page_hop": ("page_href", "page_link")}


def needs(*names: str) -> list[str]:
    """The relations and what they are made from, in an order in which they can be defined."""
    out: list[str] = []
    for n in names:
        for m in (*needs(*_NEEDS.get(n, ())), n):
            if m not in out:
                out.append(m)
    return out


def ctes(*names: str) -> str:
    """Definitions for a WITH clause of plain SQL."""
    return ",\n".join(f"{n} AS ({HREF_SQL if n == 'page_href' else RELATIONS[n]})" for n in needs(*names))


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A relation as a DataFrame; base tables are named by path, so no view is left behind."""
    chain = needs(name)
    spelled = {n: HREF_SPARK if n == "page_href" else RELATIONS[n] for n in chain}
    text = " ".join(spelled.values())
    base = [b for b in BASE if f" {b}" in text]
    parts = [f"{b} AS (SELECT * FROM parquet.`{sf_dir}/{b}.parquet`)" for b in base] + [f"{n} AS ({spelled[n]})" for n in chain]
    return spark.sql(f"WITH {', '.join(parts)} SELECT * FROM {name}")
