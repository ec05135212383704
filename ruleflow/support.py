"""Queries of the supporting relational surface, each with plain SQL beside it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import ops, streaming
from .api import Engine
from .catalog import FactCatalog, FragmentedRelation
from .engine import EvalConfig
from .relations import ctes, relation
from .workloads import REACH, WORKLOADS

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return keep


def t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ops.read(spark, f"{sf_dir}/{name}.parquet")


def simple(name: str, sql: str, table: str):
    """For queries over one table: the decorated function takes that table."""
    def keep(f):
        query(name, sql)(lambda spark, sf_dir: f(t(spark, sf_dir, table)))
        return f

    return keep




# scans, fragments, projection, filters
simple("s_scan_all_types", "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority FROM orders", "orders")(lambda o: o.select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"))


@query("s_fragment_union", "SELECT l_returnflag, count(*) AS n FROM lineitem GROUP BY l_returnflag")
def s_fragment_union(spark, sf_dir):
    li = t(spark, sf_dir, "lineitem").select("l_returnflag", "l_orderkey")
    flags = [li.filter(F.col("l_returnflag") == f) for f in ("A", "N", "R")]
    return FragmentedRelation(horizontal=flags).whole().groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("s_fragment_join", "SELECT o_orderkey, o_orderdate, o_totalprice FROM orders")
def s_fragment_join(spark, sf_dir):
    o = t(spark, sf_dir, "orders")
    return FragmentedRelation(vertical=[o.select("o_orderkey", "o_orderdate"), o.select("o_orderkey", "o_totalprice")], key="o_orderkey").whole()


simple("s_project_filter", "SELECT p_partkey, p_size * 2 AS twice FROM part WHERE p_size > 25", "part")(lambda p: p.filter("p_size > 25").select("p_partkey", (F.col("p_size") * 2).alias("twice")))
simple("s_isin", "SELECT c_custkey FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')", "customer")(lambda c: c.filter(F.col("c_mktsegment").isin("BUILDING", "MACHINERY")).select("c_custkey"))
simple("s_like", "SELECT p_partkey FROM part WHERE p_brand LIKE 'Brand#1%'", "part")(lambda p: p.filter(F.col("p_brand").like("Brand#1%")).select("p_partkey"))
simple("s_between", "SELECT p_partkey FROM part WHERE p_size BETWEEN 10 AND 20", "part")(lambda p: p.filter(F.col("p_size").between(10, 20)).select("p_partkey"))
simple("s_null_tests", "SELECT count(*) FILTER (c_name IS NULL) AS nulls, count(*) FILTER (c_name IS NOT NULL) AS present FROM customer", "customer")(lambda c: c.agg(F.count_if(F.col("c_name").isNull()).alias("nulls"), F.count_if(F.col("c_name").isNotNull()).alias("present")))


@query("s_guard_lt", f"WITH {ctes('part_tree')} SELECT DISTINCT a.x, b.y FROM part_tree a JOIN part_tree b ON a.y = b.x WHERE b.y < 100 AND a.x <> b.y")
def s_guard_lt(spark, sf_dir):
    catalog = FactCatalog(spark).add("b", relation(spark, sf_dir, "part_tree"))
    return Engine(spark, "two(X, Y) <- b(X, Z), b(Z, Y), Y < 100, X != Y.", catalog, EvalConfig(inline_stored=True)).solve("two(X, Y)").df.toDF("x", "y")


@query("s_constant_in_rule", f"WITH {ctes('part_tree')} SELECT DISTINCT y FROM part_tree WHERE x = 3")
def s_constant_in_rule(spark, sf_dir):
    catalog = FactCatalog(spark).add("b", relation(spark, sf_dir, "part_tree"))
    return Engine(spark, "under(Y) <- b(3, Y).", catalog).solve("under(Y)").df.toDF("y")


# joins
_J = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"
for _n, _s in {"broadcast": "broadcast", "sortmerge": "merge", "shufflehash": "shuffle_hash"}.items():

    @query(f"s_join_{_n}", _J)
    def _join(spark, sf_dir, s=_s):
        o, c = t(spark, sf_dir, "orders"), t(spark, sf_dir, "customer")
        return ops.join(o, c, o["o_custkey"] == c["c_custkey"], "inner", s).select("o_orderkey", "c_mktsegment")


for _n, _h, _q in (("semi", "left_semi", "IN"), ("anti", "left_anti", "NOT IN")):

    @query(f"s_join_{_n}", f"SELECT c_custkey FROM customer WHERE c_custkey {_q} (SELECT o_custkey FROM orders)")
    def _half(spark, sf_dir, h=_h):
        c, o = t(spark, sf_dir, "customer"), t(spark, sf_dir, "orders")
        return ops.join(c, o, c["c_custkey"] == o["o_custkey"], h).select("c_custkey")


for _n, _h in (("left", "left"), ("full", "full")):

    @query(f"s_join_{_n}", f"SELECT n_name, s_suppkey, c_custkey FROM nation {_h.upper()} JOIN supplier ON n_nationkey = s_nationkey {_h.upper()} JOIN customer ON s_suppkey = c_custkey")
    def _outer(spark, sf_dir, h=_h):
        n, s, c = t(spark, sf_dir, "nation"), t(spark, sf_dir, "supplier"), t(spark, sf_dir, "customer")
        homes = ops.join(n, s, n["n_nationkey"] == s["s_nationkey"], h)
        return ops.join(homes, c, s["s_suppkey"] == c["c_custkey"], h).select("n_name", "s_suppkey", "c_custkey")


@query("s_join_cross", "SELECT r_name, n_name FROM region, nation")
def s_join_cross(spark, sf_dir):
    """Two fixed tables of 5 and 25 rows."""
    return t(spark, sf_dir, "region").crossJoin(t(spark, sf_dir, "nation")).select("r_name", "n_name")


@query("s_join_theta", "SELECT a.r_name AS low, b.r_name AS high FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey")
def s_join_theta(spark, sf_dir):
    a, b = t(spark, sf_dir, "region").alias("a"), t(spark, sf_dir, "region").alias("b")
    return a.join(b, F.col("a.r_regionkey") < F.col("b.r_regionkey")).select(F.col("a.r_name").alias("low"), F.col("b.r_name").alias("high"))


@query("s_join_range", "SELECT l_orderkey, l_linenumber, l_partkey, o_orderkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY")
def s_join_range(spark, sf_dir):
    li = t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.unix_timestamp("l_shipdate").alias("at"), F.col("l_orderkey").alias("k"))
    o = t(spark, sf_dir, "orders").select("o_orderkey", F.col("o_orderkey").alias("k"), F.unix_timestamp("o_orderdate").alias("low"), (F.unix_timestamp("o_orderdate") + 30 * 86400).alias("high"))
    return ops.range_join(li, o, "at", "low", "high", 15 * 86400.0, ["k"]).select("l_orderkey", "l_linenumber", "l_partkey", "o_orderkey")


@query("s_join_interval", "SELECT a.event_id AS error_id, b.event_id AS near_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_id <> a.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 10 MINUTE")
def s_join_interval(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    a = e.filter("event_type = 'error'").select("user_id", F.col("event_id").alias("error_id"), F.col("ts").alias("t0"))
    b = e.select("user_id", F.col("event_id").alias("near_id"), F.col("ts").alias("t1"))
    near = (F.col("t1") >= F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("interval 10 minutes"))
    return a.join(b, "user_id").filter(near & (F.col("error_id") != F.col("near_id"))).select("error_id", "near_id")


@query("s_join_asof", "SELECT event_id, seen FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM events) q WHERE event_type = 'purchase'")
def s_join_asof(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    return ops.as_of(e, "user_id", ["ts", "event_id"], F.col("event_type") == "view", F.col("event_id"), "seen").filter("event_type = 'purchase'").select("event_id", "seen")


@query("s_conjunctive", "SELECT DISTINCT s_suppkey AS x, p_size AS y FROM supplier JOIN lineitem ON l_suppkey = s_suppkey JOIN part ON p_partkey = l_partkey WHERE s_nationkey = 3")
def s_conjunctive(spark, sf_dir):
    """One conjunctive access for a body of stored literals."""
    catalog = FactCatalog(spark)
    catalog.add("home", t(spark, sf_dir, "supplier").select("s_nationkey", "s_suppkey"))
    catalog.add("sells", t(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").distinct())
    catalog.add("size", t(spark, sf_dir, "part").select("p_partkey", "p_size"))
    return Engine(spark, "offer(N, S, Z) <- home(N, S), sells(S, P), size(P, Z).", catalog, EvalConfig(inline_stored=True)).solve("offer(3, S, Z)").df.select(F.col("S").alias("x"), F.col("Z").alias("y"))


# aggregates
simple("s_agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS qty, min(l_shipdate) AS first, max(l_discount) AS most FROM lineitem GROUP BY ALL", "lineitem")(lambda li: li.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("qty"), F.min("l_shipdate").alias("first"), F.max("l_discount").alias("most")))
simple("s_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY ALL", "lineitem")(lambda li: li.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts")))
query("s_agg_approx")(lambda spark, sf_dir: t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts")))
simple("s_agg_percentile", "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS mid FROM lineitem GROUP BY ALL", "lineitem")(lambda li: li.groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("mid")))
simple("s_agg_collections", "SELECT o_orderstatus, array_to_string(list_sort(list(DISTINCT o_orderpriority)), '|') AS seen, arg_max(o_orderkey, o_orderkey) AS last FROM orders GROUP BY ALL", "orders")(lambda o: o.groupBy("o_orderstatus").agg(F.array_join(F.array_sort(F.collect_set("o_orderpriority")), "|").alias("seen"), F.max_by("o_orderkey", "o_orderkey").alias("last")))
simple("s_agg_salted", "SELECT l_returnflag, sum(l_linenumber)::BIGINT AS total FROM lineitem GROUP BY ALL", "lineitem")(lambda li: ops.salted_sum(li, ["l_returnflag"], "l_linenumber", "total", F.col("l_orderkey")))
_O = "o_orderstatus, o_orderpriority"
simple("s_rollup", f"SELECT {_O}, count(*) AS n FROM orders GROUP BY ROLLUP ({_O})", "orders")(lambda o: o.rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
simple("s_cube", f"SELECT {_O}, count(*) AS n FROM orders GROUP BY CUBE ({_O})", "orders")(lambda o: o.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
simple("s_grouping_sets", f"SELECT {_O}, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", "orders")(lambda o: o.groupingSets([[F.col("o_orderstatus")], [F.col("o_orderpriority")], []], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))


@query("s_agg_reach_count", f"WITH RECURSIVE {ctes('part_tree')}, r(x, y) AS (SELECT x, y FROM part_tree WHERE x BETWEEN 1 AND 7 UNION SELECT r.x, e.y FROM r JOIN part_tree e ON r.y = e.x) SELECT x, count(*) AS n FROM r GROUP BY x")
def s_agg_reach_count(spark, sf_dir):
    """An aggregate above a finished derived relation."""
    catalog = FactCatalog(spark).add("b", relation(spark, sf_dir, "part_tree"))
    answer = Engine(spark, REACH, catalog, EvalConfig(inline_stored=True)).solve("a(X*, Y)", [(i,) for i in range(1, 8)])
    return answer.df.groupBy(F.col("X").alias("x")).agg(F.count("*").alias("n"))


# windows
simple("s_win_rank", "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS d, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n, ntile(3) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS k FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderpriority)", "orders")(
    lambda o: o.select(
        "o_orderkey",
        F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("bigint").alias("r"),
        F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).cast("bigint").alias("d"),
        F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).cast("bigint").alias("n"),
        F.ntile(3).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).cast("bigint").alias("k"),
    )
)
simple("s_win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)", "events")(lambda e: e.select("event_id", F.lag("event_id").over(_we := Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_id").over(_we).alias("after")))
simple("s_win_running", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS total FROM events", "events")(lambda e: e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)).alias("n"), F.sum("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("total")))
simple("s_win_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS n FROM part", "part")(lambda p: p.select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 0)).alias("n")))

# order, sets, negation
simple("s_topk", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10", "orders")(lambda o: ops.top_k(o, 10, F.desc("o_totalprice"), F.col("o_orderkey")).select("o_orderkey"))
simple("s_sort_limit", "SELECT p_partkey, p_size FROM part ORDER BY p_size, p_partkey LIMIT 25", "part")(lambda p: p.select("p_partkey", "p_size").orderBy("p_size", "p_partkey").limit(25))
for _n, _m, _q in (("union", lambda a, b: a.union(b).distinct(), "UNION"), ("union_all", lambda a, b: a.union(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("except", lambda a, b: a.exceptAll(b).distinct(), "EXCEPT")):

    @query(f"s_{_n}", f"SELECT l_partkey AS n FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 49 {_q} SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A' AND l_quantity >= 49")
    def _sets(spark, sf_dir, m=_m, q=_q):
        li = t(spark, sf_dir, "lineitem")
        a, b = li.filter("l_returnflag = 'R' and l_quantity >= 49").select(F.col("l_partkey").alias("n")), li.filter("l_returnflag = 'A' and l_quantity >= 49").select("l_partkey")
        return a.subtract(b) if q == "EXCEPT" else m(a, b)


@query("s_strat_negation", f"WITH RECURSIVE {ctes('supp_link')}, r(x, y) AS (SELECT x, y FROM supp_link UNION SELECT r.x, e.y FROM r JOIN supp_link e ON r.y = e.x) SELECT s_suppkey AS y FROM supplier WHERE s_suppkey NOT IN (SELECT y FROM r WHERE x = (SELECT min(x) FROM supp_link))")
def s_strat_negation(spark, sf_dir):
    """Suppliers that the least linked supplier does not reach: negation over a finished lower level."""
    links = relation(spark, sf_dir, "supp_link")
    catalog = FactCatalog(spark).add("b", links).add("start", links.agg(F.min("x").alias("x"))).add("supplier", t(spark, sf_dir, "supplier").select("s_suppkey"))
    rules = REACH + " reached(Y) <- start(X), a(X, Y). apart(Y) <- supplier(Y), not reached(Y)."
    return Engine(spark, rules, catalog, EvalConfig(inline_stored=True, conjunctive=False)).solve("apart(Y)").df.toDF("y")


# scalar functions
simple("s_string", "SELECT p_partkey, lower(p_type) AS kind, substr(p_name, 1, 4) AS start, concat_ws('/', p_brand, p_type) AS both FROM part", "part")(lambda p: p.select("p_partkey", F.lower("p_type").alias("kind"), F.substring("p_name", 1, 4).alias("start"), F.concat_ws("/", "p_brand", "p_type").alias("both")))
query("s_regex_links", f"WITH {ctes('page_link')} SELECT x, h FROM page_link")(lambda spark, sf_dir: relation(spark, sf_dir, "page_link"))
simple("s_split", "SELECT page_id, split_part(url, '/', 3) AS host FROM pages", "pages")(lambda p: p.select("page_id", F.split_part("url", F.lit("/"), F.lit(3)).alias("host")))
simple("s_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month, date_diff('day', DATE '1992-01-01', o_orderdate::DATE)::INT AS days FROM orders", "orders")(lambda o: o.select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("month"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days")))
simple("s_math", "SELECT p_partkey, floor(p_partkey / 8.0)::BIGINT AS parent, (p_partkey % 8)::BIGINT AS child FROM part", "part")(lambda p: p.select("p_partkey", F.floor(F.col("p_partkey") / 8.0).alias("parent"), (F.col("p_partkey") % 8).alias("child")))
simple("s_array", "SELECT conv_id, list_contains(list(role), 'system') AS has_system, count(*) AS n FROM conversations GROUP BY conv_id", "conversations")(lambda c: c.groupBy("conv_id").agg(F.array_contains(F.collect_list("role"), "system").alias("has_system"), F.count("*").alias("n")))
simple("s_map", "SELECT conv_id, max(text) FILTER (role = 'user' AND turn = 0) AS first_user FROM conversations GROUP BY conv_id", "conversations")(
    lambda c: c.groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("/", "role", "turn"), "text"))).alias("m")).select("conv_id", F.try_element_at("m", F.lit("user/0")).alias("first_user"))
)
simple("s_json", "SELECT event_id, (props->>'k')::BIGINT AS k FROM events", "events")(lambda e: e.select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
simple("s_higher_order", "SELECT vec_id, len(list_filter(embedding, lambda v: v > 0))::BIGINT AS positive FROM embeddings", "embeddings")(lambda e: e.select("vec_id", F.size(F.filter("embedding", lambda v: v > 0)).cast("bigint").alias("positive")))

# time windows
simple("s_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL", "events")(lambda e: e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n"))
simple("s_sliding", "SELECT time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start, count(*) AS n FROM events, (SELECT unnest(range(2)) AS k) GROUP BY ALL", "events")(lambda e: e.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"))
simple("s_session", "WITH m AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM m) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k", "events")(lambda e: ops.session_bounds(e, "user_id", "ts", "2 hours").select("user_id", F.col("session_window.start").alias("start"), F.col("count").alias("n")))


# sinks and sources of files, as the engine's stored facts
def _stored(form: str):
    def run(spark, sf_dir):
        from .store import shared_dir

        links, path = relation(spark, sf_dir, "part_tree"), f"{shared_dir(spark).rstrip('/')}/facts-{uuid.uuid4().hex}"
        if form == "sorted":
            ops.save_sorted(links, path, ["x"], 8)
            catalog = FactCatalog(spark).from_parquet("b", path)
        else:
            ops.write(links, path, form, mode="overwrite")
            shape = {} if form == "orc" else {"schema": "x bigint, y bigint"}
            catalog = FactCatalog(spark).from_files("b", path, form, **shape)
        return Engine(spark, REACH, catalog, EvalConfig(inline_stored=True)).solve("a(3, Y)").df.toDF("x", "y")

    return run


for _f in ("csv", "json", "orc", "sorted"):
    query(f"s_facts_{_f}", WORKLOADS["w04_reach_bf"].oracle())(_stored(_f))


# streams
@query("s_stream_standing", WORKLOADS["w04_reach_bf"].oracle())
def s_stream_standing(spark, sf_dir):
    """A reachability query is kept while the whole relation arrives as a stream of several files, the far ends of its
    paths before their beginnings: tickets make up for what comes late."""
    from .store import shared_dir

    links = relation(spark, sf_dir, "part_tree")
    catalog = FactCatalog(spark).add("b", links.limit(0))
    answer = Engine(spark, REACH, catalog, EvalConfig(conjunctive=False)).solve("a(3, Y)")
    path = f"{shared_dir(spark).rstrip('/')}/arrive-{uuid.uuid4().hex}"
    links.repartitionByRange(4, F.desc("y")).write.parquet(path)
    standing = streaming.StandingQuery(answer.evaluation, "b")
    standing.start(spark.readStream.schema("x bigint, y bigint").option("maxFilesPerTrigger", 1).parquet(path)).awaitTermination()
    return standing.answers().toDF("x", "y").filter("x = 3")


query("s_stream_late")(lambda spark, sf_dir: streaming.run_to_table(streaming.late_counts(streaming.event_stream(spark, sf_dir), "1 hour", "2 hours"), f"late_{uuid.uuid4().hex}").select(F.col("window.start").alias("start"), "event_type", F.col("count").alias("n")))
query("s_stream_dedupe", "SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")(lambda spark, sf_dir: streaming.run_to_files(streaming.first_seen(streaming.event_stream(spark, sf_dir).select("event_id", "ts"), "event_id", "1 hour")).agg(F.count("*").alias("n")))


# functions in Python, where a user brings them
@query("s_udf_guard", "SELECT p_partkey FROM part WHERE p_size % 7 = 3")
def s_udf_guard(spark, sf_dir):
    def odd(size: pd.Series) -> pd.Series:
        return size % 7 == 3

    return t(spark, sf_dir, "part").filter(ops.guard(odd)("p_size")).select("p_partkey")


query("s_udaf", "SELECT l_returnflag, max(l_quantity) - min(l_quantity) AS spread FROM lineitem GROUP BY ALL")(lambda spark, sf_dir: t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(ops.grouped_range()("l_quantity").alias("spread")))


@query("s_udtf_links", f"WITH {ctes('page_link')} SELECT x, h FROM page_link")
def s_udtf_links(spark, sf_dir):
    name = f"links_{uuid.uuid4().hex}"
    ops.link_source(spark, name)
    return spark.sql(f"SELECT DISTINCT page_id AS x, href AS h FROM {{pages}} p, LATERAL {name}(p.html)", pages=t(spark, sf_dir, "pages"))
