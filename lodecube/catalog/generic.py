"""Registered queries of the operators, sources, sinks, functions and streams around the methods."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..olap.delta import DeltaTable
from ..operators.joins import asof_join, band_join, salted_join
from ..sources import formats
from ..sources.tables import load
from ..streaming import jobs

Query = Callable[[SparkSession, str], DataFrame]
c = F.col
# columns are made when a query runs: this module must load without a session, as in Python workers
order_window = lambda: Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
cent = lambda: F.round(c("o_totalprice") * 100).cast("bigint")
CENT_SQL = "CAST(round(o_totalprice * 100) AS BIGINT)"

#: name: (query over loaded tables, the same in standard SQL or None)
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def add(name: str, run: Callable, sql: str | None = None, *tables: str) -> None:
    """``run`` gets the named tables; without names, the session and the folder."""
    REGISTRY[name] = (lambda s, d: run(*[load(s, d, t) for t in tables])) if tables else run, sql


def count_by(df: DataFrame, *keys) -> DataFrame:
    return df.groupBy(*keys).agg(F.count("*").alias("n"))


def in_memory(df: DataFrame) -> DataFrame:
    """Rows that Spark holds in memory, and on disk where that is full; they are read from there."""
    held = df.persist(StorageLevel.MEMORY_AND_DISK)
    held.count()
    return held


def every_fifth(s: SparkSession, d: str) -> DataFrame:
    """A range up to the largest order, each number with its order's customer, or null."""
    o = load(s, d, "orders")
    last = o.agg(F.max("o_orderkey")).first()[0] or 0
    return s.range(5, last + 1, 5).withColumnRenamed("id", "k").join(o, c("k") == c("o_orderkey"), "left").select("k", "o_custkey")


# sources and sinks
add("src_parquet", lambda r: r.select("*"), "SELECT * FROM region", "region")
add("src_csv", lambda p: formats.through(p, "csv", header="true"), "SELECT * FROM part", "part")
add("src_json", lambda e: formats.through(e.select("event_id", "user_id", "event_type"), "json"), "SELECT event_id, user_id, event_type FROM events", "events")
add("src_orc", lambda o: formats.through(o.select("o_orderkey", "o_orderpriority", cent().alias("cents")), "orc"), f"SELECT o_orderkey, o_orderpriority, {CENT_SQL} AS cents FROM orders", "orders")
add("src_text", lambda n: formats.through(n.select(c("n_name").alias("value")), "text"), "SELECT n_name AS value FROM nation", "nation")
add("src_partition_discovery", lambda l: count_by(formats.partitioned(l.select("l_orderkey", c("l_linenumber").alias("line")), "line").filter("line <= 3"), "line"), "SELECT l_linenumber AS line, count(*) AS n FROM lineitem WHERE l_linenumber <= 3 GROUP BY 1", "lineitem")
add("src_memory", lambda o: in_memory(o.select(c("o_orderkey").alias("k"), F.nullif("o_orderstatus", F.lit("P")).alias("v"))), "SELECT o_orderkey AS k, nullif(o_orderstatus, 'P') AS v FROM orders", "orders")
add("src_range", every_fifth, "SELECT k, o_custkey FROM (SELECT unnest(range(5, (SELECT coalesce(max(o_orderkey), 0) + 1 FROM orders), 5)) AS k) LEFT JOIN orders ON o_orderkey = k")
add("sink_overwrite", lambda r, n: formats.overwritten(n.select(c("n_nationkey").alias("k")), r.select(c("r_regionkey").alias("k"))), "SELECT r_regionkey AS k FROM region", "region", "nation")
add("sink_append", lambda n: formats.appended([n.filter("n_nationkey < 10"), n.filter("n_nationkey >= 10")]), "SELECT * FROM nation", "nation")
add("sink_partitioned", lambda o: formats.partitioned(o.select("o_orderkey", "o_orderstatus"), "o_orderstatus").select("o_orderkey", "o_orderstatus"), "SELECT o_orderkey, o_orderstatus FROM orders", "orders")
add("sink_bucketed", lambda o: count_by(formats.bucketed(o.select("o_orderkey", "o_custkey"), "o_custkey", 4, "lodecube_orders_bucketed"), "o_custkey"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1", "orders")

# projections and filters
add("op_project", lambda l: l.select("l_orderkey", "l_linenumber"), "SELECT l_orderkey, l_linenumber FROM lineitem", "lineitem")
add("op_rename", lambda r: r.withColumnRenamed("r_name", "region_name"), "SELECT r_regionkey, r_name AS region_name FROM region", "region")
add("op_computed", lambda l: l.select("l_orderkey", "l_linenumber", (c("l_quantity") * 2 + 1).alias("v")), "SELECT l_orderkey, l_linenumber, l_quantity * 2 + 1 AS v FROM lineitem", "lineitem")
add("op_case_when", lambda o: count_by(o, F.when(c("o_totalprice") > 200000, "big").when(c("o_totalprice") > 100000, "middle").otherwise("small").alias("class")), "SELECT CASE WHEN o_totalprice > 200000 THEN 'big' WHEN o_totalprice > 100000 THEN 'middle' ELSE 'small' END AS class, count(*) AS n FROM orders GROUP BY 1", "orders")
add("op_coalesce", lambda d, l: d.join(l, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q")), "SELECT d.doc_id, coalesce(quality, -1) AS q FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", "documents", "labels")
add("op_between", lambda o: o.filter(c("o_orderkey").between(100, 900)).select("o_orderkey"), "SELECT o_orderkey FROM orders WHERE o_orderkey BETWEEN 100 AND 900", "orders")
add("op_isin", lambda o: count_by(o.filter(c("o_orderstatus").isin("F", "P")), "o_orderstatus"), "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderstatus IN ('F', 'P') GROUP BY 1", "orders")
add("op_like", lambda p: p.filter(c("p_name").like("%ring%")).select("p_partkey"), "SELECT p_partkey FROM part WHERE p_name LIKE '%ring%'", "part")
add("op_rlike", lambda p: p.filter(c("p_brand").rlike("^Brand#1[0-9]$")).select("p_partkey"), "SELECT p_partkey FROM part WHERE regexp_matches(p_brand, '^Brand#1[0-9]$')", "part")
add("op_null_tests", lambda d, l: d.join(l, "doc_id", "left").agg(F.count_if(c("toxic").isNull()).alias("without"), F.count_if(c("toxic").isNotNull()).alias("with")), "SELECT count(*) FILTER (toxic IS NULL) AS without, count(*) FILTER (toxic IS NOT NULL) AS \"with\" FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", "documents", "labels")
add("op_null_safe_equal", lambda d, l: d.join(l, "doc_id", "left").filter(c("quality").eqNullSafe(c("toxic"))).select("doc_id"), "SELECT d.doc_id FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE quality IS NOT DISTINCT FROM toxic", "documents", "labels")

# joins
add("join_broadcast", lambda l, p: count_by(l.join(F.broadcast(p), c("l_partkey") == c("p_partkey")), "p_type"), "SELECT p_type, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1", "lineitem", "part")
add("join_sort_merge", lambda l, o: count_by(l.hint("merge").join(o, c("l_orderkey") == c("o_orderkey")), "o_orderpriority"), "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1", "lineitem", "orders")
add("join_shuffle_hash", lambda o, k: count_by(o.join(k.hint("shuffle_hash"), c("o_custkey") == c("c_custkey")), "c_mktsegment"), "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", "orders", "customer")
add("join_theta", lambda n, r: n.join(r, c("n_regionkey") < c("r_regionkey")).select("n_nationkey", "r_regionkey"), "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey", "nation", "region")
add("join_band", lambda s: band_join(s.select(c("s_suppkey").alias("a"), c("s_acctbal").alias("x")), s.select(c("s_suppkey").alias("b"), c("s_acctbal").alias("y")), "x", "y", 50.0, c("a") < c("b")).select("a", "b"), "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON abs(a.s_acctbal - b.s_acctbal) <= 50.0 AND a.s_suppkey < b.s_suppkey", "supplier")
add("join_asof", lambda e: asof_join(e.select("event_id", "ts", "user_id"), e.filter("event_type = 'purchase'").select(c("event_id"), "ts", "user_id", c("event_id").alias("purchase")), "user_id", "ts", "purchase", ["event_id"]).select("event_id", c("asof_purchase").alias("purchase")),
    "SELECT e.event_id, arg_max(p.event_id, (p.ts, p.event_id)) AS purchase FROM events e LEFT JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts GROUP BY e.event_id", "events")
add("join_salted", lambda l, r: count_by(salted_join(l.withColumnRenamed("l_returnflag", "flag"), l.select(c("l_returnflag").alias("flag")).distinct(), "flag", 8, "l_orderkey"), "flag"), "SELECT l_returnflag AS flag, count(*) AS n FROM lineitem GROUP BY 1", "lineitem", "region")
for kind in ("left", "right", "full"):
    add(f"join_{kind}", lambda k, o, kind=kind: k.filter("c_custkey <= 900").join(o.filter("o_custkey >= 300"), c("c_custkey") == c("o_custkey"), kind).agg(F.count("*").alias("n"), F.count("c_custkey").alias("customers"), F.count("o_orderkey").alias("orders")), f"SELECT count(*) AS n, count(c_custkey) AS customers, count(o_orderkey) AS orders FROM (SELECT * FROM customer WHERE c_custkey <= 900) {kind} JOIN (SELECT * FROM orders WHERE o_custkey >= 300) ON c_custkey = o_custkey", "customer", "orders")
add("join_semi", lambda k, o: k.join(o, c("c_custkey") == c("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", "customer", "orders")
add("join_anti", lambda k, o: k.join(o.filter("o_orderstatus = 'F'"), c("c_custkey") == c("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F')", "customer", "orders")
add("join_cross", lambda n, r: n.select("n_nationkey").crossJoin(r.select("r_regionkey")), "SELECT n_nationkey, r_regionkey FROM nation CROSS JOIN region", "nation", "region")
add("join_self", lambda n: n.alias("a").join(n.alias("b"), (c("a.n_regionkey") == c("b.n_regionkey")) & (c("a.n_nationkey") < c("b.n_nationkey"))).select(c("a.n_nationkey").alias("a"), c("b.n_nationkey").alias("b")), "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", "nation")

# aggregates
add("agg_basic", lambda l: l.groupBy("l_returnflag").agg(F.sum("l_quantity").alias("s"), F.round(F.avg("l_quantity"), 6).alias("a"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count("*").alias("n")), "SELECT l_returnflag, sum(l_quantity) AS s, round(avg(l_quantity), 6) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) AS n FROM lineitem GROUP BY 1", "lineitem")
add("agg_sort_based", lambda p: p.groupBy("p_brand").agg(F.max("p_name").alias("last")), "SELECT p_brand, max(p_name) AS last FROM part GROUP BY 1", "part")
add("agg_distinct_rows", lambda o: o.select("o_orderstatus", "o_orderpriority").distinct(), "SELECT DISTINCT o_orderstatus, o_orderpriority FROM orders", "orders")
add("agg_two_distincts", lambda l: l.groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")), "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1", "lineitem")
add("agg_rollup", lambda l: l.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g")), "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(GROUPING(l_returnflag, l_linestatus) AS INT) AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)", "lineitem")
add("agg_cube", lambda l: l.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("g")), "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(GROUPING(l_returnflag, l_linestatus) AS INT) AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)", "lineitem")
add("agg_grouping_sets", lambda l: l.groupingSets([[c("l_returnflag")], [c("l_linestatus")]], c("l_returnflag"), c("l_linestatus")).agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))", "lineitem")
add(
    "agg_approx_distinct",
    lambda l: l.agg(F.count_distinct("l_partkey").alias("exact"), (F.abs(F.approx_count_distinct("l_partkey", 0.02) / F.count_distinct("l_partkey") - 1) <= 0.06).alias("within")),
    "SELECT count(DISTINCT l_partkey) AS exact, true AS within FROM lineitem",
    "lineitem",
)
add("agg_percentile", lambda l: l.groupBy("l_returnflag").agg(F.expr("percentile(l_quantity, 0.5)").alias("median"), F.expr("percentile(l_quantity, 0.9)").alias("p90")), "SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY 1", "lineitem")
add(
    "agg_percentile_approx",
    lambda l: l.groupBy("l_linenumber").agg(F.percentile_approx("l_quantity", F.lit(0.5), F.lit(1_000_000)).alias("middle")),
    "SELECT l_linenumber, quantile_disc(l_quantity, 0.5) AS middle FROM lineitem GROUP BY 1",
    "lineitem",
)
add("agg_statistics", lambda l: l.agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.stddev_samp("l_quantity"), 6).alias("dev"), F.round(F.var_pop("l_quantity"), 5).alias("var")), "SELECT round(corr(l_quantity, l_extendedprice), 6) AS corr, round(stddev_samp(l_quantity), 6) AS dev, round(var_pop(l_quantity), 5) AS var FROM lineitem", "lineitem")
add("agg_collect", lambda e: e.groupBy("user_id").agg(F.array_join(F.sort_array(F.collect_set("event_type")), ",").alias("kinds"), F.size(F.collect_list("event_id")).alias("n")), "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS kinds, CAST(count(*) AS INT) AS n FROM events GROUP BY 1", "events")
add("agg_max_by", lambda o: o.groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("dearest"), F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest")), "SELECT o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS dearest, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest FROM orders GROUP BY 1", "orders")
add("agg_bool", lambda o: o.groupBy("o_custkey").agg(F.bool_and(c("o_totalprice") > 1000).alias("every_one"), F.bool_or(c("o_orderstatus") == "F").alias("any_one")), "SELECT o_custkey, bool_and(o_totalprice > 1000) AS every_one, bool_or(o_orderstatus = 'F') AS any_one FROM orders GROUP BY 1", "orders")
add("agg_filtered", lambda o: o.groupBy("o_orderpriority").agg(F.expr("count(*) FILTER (WHERE o_orderstatus = 'F')").alias("f")), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f FROM orders GROUP BY 1", "orders")
add("agg_bit_xor", lambda o: o.groupBy("o_orderstatus").agg(F.bit_xor("o_orderkey").alias("x"), F.bit_or("o_orderkey").alias("o")), "SELECT o_orderstatus, bit_xor(o_orderkey) AS x, bit_or(o_orderkey) AS o FROM orders GROUP BY 1", "orders")
add("agg_pivot", lambda o: o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0), "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS \"F\", count(*) FILTER (o_orderstatus = 'O') AS \"O\", count(*) FILTER (o_orderstatus = 'P') AS \"P\" FROM orders GROUP BY 1", "orders")
add("agg_unpivot", lambda o: o.agg(F.min("o_orderkey").alias("lo"), F.max("o_orderkey").alias("hi")).unpivot([], ["lo", "hi"], "what", "v"), "SELECT 'lo' AS what, min(o_orderkey) AS v FROM orders UNION ALL SELECT 'hi', max(o_orderkey) FROM orders", "orders")

# windows
for name, fn, sql in (
    ("row_number", lambda: F.row_number(), "CAST(row_number() OVER w AS INT)"), ("rank", lambda: F.rank(), "CAST(rank() OVER w AS INT)"), ("dense_rank", lambda: F.dense_rank(), "CAST(dense_rank() OVER w AS INT)"),
    ("percent_rank", lambda: F.round(F.percent_rank().over(order_window()), 9), "round(percent_rank() OVER w, 9)"), ("cume_dist", lambda: F.round(F.cume_dist().over(order_window()), 9), "round(cume_dist() OVER w, 9)"),
    ("ntile", lambda: F.ntile(4), "CAST(ntile(4) OVER w AS INT)"), ("nth_value", lambda: F.nth_value("o_orderkey", 2), "nth_value(o_orderkey, 2) OVER w"),
    ("lag", lambda: F.lag("o_orderkey"), "lag(o_orderkey) OVER w"), ("lead", lambda: F.lead("o_orderkey", 2), "lead(o_orderkey, 2) OVER w"),
    ("first", lambda: F.first("o_orderkey"), "first_value(o_orderkey) OVER w"), ("last", lambda: F.last("o_orderkey"), "last_value(o_orderkey) OVER w"), ("running_sum", lambda: F.sum(cent()), f"CAST(sum({CENT_SQL}) OVER w AS BIGINT)"),
):
    add(f"window_{name}", lambda o, fn=fn, name=name: o.select("o_orderkey", (fn() if name in ("percent_rank", "cume_dist") else fn().over(order_window())).alias("v")), f"SELECT o_orderkey, {sql} AS v FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)", "orders")
add("window_rows_frame", lambda e: e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 1)).alias("n"), F.max("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 1)).alias("m")), "SELECT event_id, count(*) OVER w AS n, max(event_id) OVER w AS m FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING)", "events")
add("window_range_frame", lambda o: o.select("o_orderkey", F.count("*").over(Window.partitionBy("o_orderstatus").orderBy("o_orderkey").rangeBetween(-100, 100)).alias("n")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS n FROM orders", "orders")

# order and sets
add("sort_global", lambda s: s.orderBy(F.desc("s_acctbal"), "s_suppkey").select("s_suppkey"), "SELECT s_suppkey FROM supplier", "supplier")
add("sort_within", lambda o: o.repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey").select("o_orderkey"), "SELECT o_orderkey FROM orders", "orders")
add("limit_offset", lambda o: o.orderBy("o_orderkey").offset(20).limit(30).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 30 OFFSET 20", "orders")
add("top_k", lambda o: o.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(15).select("o_orderkey"), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 15", "orders")
add("top_k_per_group", lambda o: o.withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).filter("r <= 3").select("o_orderpriority", "o_orderkey"), "SELECT o_orderpriority, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3", "orders")
for name, fn, sql in (("union", lambda a, b: a.union(b).distinct(), "UNION"), ("union_all", lambda a, b: a.union(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("except", lambda a, b: a.subtract(b), "EXCEPT"), ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
    add(f"set_{name}", lambda k, s, fn=fn: fn(k.select(c("c_nationkey").alias("k")), s.select(c("s_nationkey").alias("k"))), f"SELECT c_nationkey AS k FROM customer {sql} SELECT s_nationkey FROM supplier", "customer", "supplier")

# functions
add("fn_concat_ws", lambda p: p.select("p_partkey", F.concat_ws("-", "p_brand", "p_type").alias("v")), "SELECT p_partkey, concat_ws('-', p_brand, p_type) AS v FROM part", "part")
add("fn_split", lambda p: p.select("p_partkey", F.split("p_name", " ")[0].alias("v")), "SELECT p_partkey, string_split(p_name, ' ')[1] AS v FROM part", "part")
add("fn_substring", lambda k: k.select("c_custkey", F.substring("c_name", 3, 5).alias("v")), "SELECT c_custkey, substring(c_name, 3, 5) AS v FROM customer", "customer")
add("fn_case", lambda k: k.select("c_custkey", F.upper("c_name").alias("u"), F.lower("c_name").alias("l")), "SELECT c_custkey, upper(c_name) AS u, lower(c_name) AS l FROM customer", "customer")
add("fn_regexp_extract", lambda p: p.select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host")), "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host FROM pages", "pages")
add("fn_translate", lambda k: k.select("c_custkey", F.translate("c_mktsegment", "AEIOU", "aeiou").alias("v")), "SELECT c_custkey, translate(c_mktsegment, 'AEIOU', 'aeiou') AS v FROM customer", "customer")
add("fn_year_month", lambda o: count_by(o, F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")), "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY 1, 2", "orders")
add("fn_date_trunc", lambda o: count_by(o, F.date_trunc("quarter", "o_orderdate").alias("q")), "SELECT CAST(date_trunc('quarter', o_orderdate) AS TIMESTAMP) AS q, count(*) AS n FROM orders GROUP BY 1", "orders")
add("fn_datediff", lambda l, o: l.join(o, c("l_orderkey") == c("o_orderkey")).groupBy("o_orderstatus").agg(F.sum(F.datediff("l_shipdate", "o_orderdate")).alias("days")), "SELECT o_orderstatus, CAST(sum(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS BIGINT) AS days FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1", "lineitem", "orders")
add("fn_add_months", lambda o: o.select("o_orderkey", F.add_months("o_orderdate", 2).cast("string").alias("v")), "SELECT o_orderkey, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS VARCHAR) AS v FROM orders", "orders")
add("fn_unix_time", lambda e: e.select("event_id", F.unix_timestamp(c("ts").cast("timestamp")).alias("v")), "SELECT event_id, CAST(floor(epoch(ts)) AS BIGINT) AS v FROM events", "events")
add("fn_rounding", lambda l: l.select("l_orderkey", "l_linenumber", F.ceil("l_quantity").alias("u"), F.floor("l_quantity").alias("d"), F.round("l_discount", 1).alias("r")), "SELECT l_orderkey, l_linenumber, CAST(ceil(l_quantity) AS BIGINT) AS u, CAST(floor(l_quantity) AS BIGINT) AS d, round(l_discount, 1) AS r FROM lineitem", "lineitem")
add("fn_pmod", lambda o: count_by(o, F.pmod(-c("o_orderkey"), F.lit(7)).alias("r")), "SELECT ((-o_orderkey) % 7 + 7) % 7 AS r, count(*) AS n FROM orders GROUP BY 1", "orders")
add("fn_log_exp", lambda s: s.select("s_suppkey", F.round(F.ln(F.abs("s_acctbal") + 1), 9).alias("l"), F.round(F.exp(c("s_suppkey") % 5), 9).alias("e")), "SELECT s_suppkey, round(ln(abs(s_acctbal) + 1), 9) AS l, round(exp(s_suppkey % 5), 9) AS e FROM supplier", "supplier")
add("fn_decimal", lambda o: o.agg(F.sum(c("o_totalprice").cast("decimal(18,2)")).cast("decimal(28,2)").alias("s")), "SELECT CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DECIMAL(28,2)) AS s FROM orders", "orders")
vec = lambda: F.transform("embedding", lambda x: F.round(x.cast("double") * 1000).cast("bigint"))
VEC_SQL = "list_transform(embedding, lambda x: CAST(round(CAST(x AS DOUBLE) * 1000) AS BIGINT))"
for name, fn, sql in (
    ("transform", lambda: F.array_join(F.transform(vec(), lambda x: x * 2), ","), f"array_to_string(list_transform({VEC_SQL}, lambda x: x * 2), ',')"),
    ("filter", lambda: F.array_join(F.filter(vec(), lambda x: x > 0), ","), f"array_to_string(list_filter({VEC_SQL}, lambda x: x > 0), ',')"),
    ("exists", lambda: F.exists(vec(), lambda x: x > 150), f"len(list_filter({VEC_SQL}, lambda x: x > 150)) > 0"),
    ("forall", lambda: F.forall(vec(), lambda x: x > -150), f"len(list_filter({VEC_SQL}, lambda x: x <= -150)) = 0"),
    ("aggregate", lambda: F.aggregate(vec(), F.lit(0).cast("bigint"), lambda s, x: s + x), f"CAST(list_sum({VEC_SQL}) AS BIGINT)"),
    ("except", lambda: F.size(F.array_except(vec(), F.array(F.lit(0).cast("bigint")))), f"CAST(len(list_distinct(list_filter({VEC_SQL}, lambda x: x <> 0))) AS INT)"),
    ("slice", lambda: F.array_join(F.slice(vec(), 2, 3), ","), f"array_to_string(({VEC_SQL})[2:4], ',')"),
    ("sort", lambda: F.array_join(F.array_sort(vec()), ","), f"array_to_string(list_sort({VEC_SQL}), ',')"),
    ("flatten", lambda: F.array_join(F.flatten(F.array(vec(), vec())), ","), f"array_to_string(flatten([{VEC_SQL}, {VEC_SQL}]), ',')"),
    ("zip", lambda: F.array_join(F.zip_with(vec(), F.reverse(vec()), lambda a, b: a + b), ","), f"array_to_string(list_transform(list_zip({VEC_SQL}, list_reverse({VEC_SQL})), lambda z: z[1] + z[2]), ',')"),
):
    add(f"array_{name}", lambda e, fn=fn: e.select("vec_id", fn().alias("v")), f"SELECT vec_id, {sql} AS v FROM embeddings", "embeddings")
add("array_intersect", lambda e: e.select("vec_id", F.size(F.array_intersect(vec(), F.sequence(F.lit(0).cast("bigint"), F.lit(40).cast("bigint")))).alias("v")), f"SELECT vec_id, CAST(len(list_distinct(list_filter({VEC_SQL}, lambda x: x BETWEEN 0 AND 40))) AS INT) AS v FROM embeddings", "embeddings")
add("array_explode", lambda e: e.select("vec_id", F.explode(vec()).alias("v")), f"SELECT vec_id, unnest({VEC_SQL}) AS v FROM embeddings", "embeddings")
add("array_posexplode", lambda e: e.select("vec_id", F.posexplode(vec()).alias("at", "v")), f"SELECT vec_id, CAST(generate_subscripts({VEC_SQL}, 1) - 1 AS INT) AS at, unnest({VEC_SQL}) AS v FROM embeddings", "embeddings")
add("map_entries", lambda e: e.groupBy("user_id").agg(F.map_from_entries(F.sort_array(F.collect_set(F.struct("event_type", F.length("event_type"))))).alias("m")).select("user_id", F.array_join(F.map_keys("m"), ",").alias("k"), F.aggregate(F.map_values("m"), F.lit(0), lambda a, b: a + b).alias("v"), F.element_at("m", F.lit("click")).alias("click")),
    "SELECT user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS k, CAST(list_sum(list_transform(list(DISTINCT event_type), lambda x: length(x))) AS INT) AS v, CASE WHEN bool_or(event_type = 'click') THEN 5 END AS click FROM events GROUP BY 1", "events")
add("json_path", lambda e: e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events", "events")
add("json_parse", lambda e: e.groupBy("event_type").agg(F.sum(F.from_json("props", "k int")["k"]).alias("k")), "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS INT)) AS BIGINT) AS k FROM events GROUP BY 1", "events")
add("json_write", lambda r: r.select(F.to_json(F.struct("r_regionkey", "r_name")).alias("j")), "SELECT '{\"r_regionkey\":' || r_regionkey || ',\"r_name\":\"' || r_name || '\"}' AS j FROM region", "region")
add(
    "fn_hash_spread",
    lambda o: o.groupBy(F.pmod(F.xxhash64("o_orderkey"), F.lit(8)).alias("b"))
    .agg(F.count("*").alias("n"), F.count_distinct("o_orderkey").alias("k"), F.count_distinct(F.xxhash64("o_orderkey")).alias("h"))
    .agg((F.max("n") < 2 * F.min("n")).alias("even"), F.count("*").alias("buckets"), F.sum("n").alias("rows"), F.sum("k").alias("keys"), F.sum("h").alias("hashes")),
    "SELECT true AS even, CAST(8 AS BIGINT) AS buckets, count(*) AS rows, count(DISTINCT o_orderkey) AS keys, count(DISTINCT o_orderkey) AS hashes FROM orders",
    "orders",
)
add("fn_bits", lambda o: o.select("o_orderkey", F.shiftleft("o_orderkey", 3).alias("l"), F.bit_count("o_orderkey").alias("b"), c("o_orderkey").bitwiseAND(F.lit(255)).alias("a")), "SELECT o_orderkey, o_orderkey << 3 AS l, CAST(bit_count(o_orderkey) AS INT) AS b, o_orderkey & 255 AS a FROM orders", "orders")
add("fn_sequence", lambda r: r.select("r_regionkey", F.explode(F.sequence(F.lit(0), c("r_regionkey"))).alias("k")), "SELECT r_regionkey, CAST(unnest(range(0, r_regionkey + 1)) AS INT) AS k FROM region", "region")


# Python where rows need it
@F.pandas_udf(T.DoubleType())
def _norm(v: pd.Series) -> pd.Series:
    return v.map(lambda x: round(float(np.sqrt(np.square(np.asarray(x, np.float64)).sum())), 4))


@F.pandas_udf(T.DoubleType())
def _spread(v: pd.Series) -> float:
    return float(v.max() - v.min())


def _square_batches(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for b in batches:
        yield pd.DataFrame({"k": b["o_orderkey"], "v": b["o_orderkey"] ** 2})


def _count_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays([pa.array([b.num_rows], pa.int64())], names=["n"])


def _largest(pdf: pd.DataFrame) -> pd.DataFrame:
    return pdf.sort_values(["o_totalprice", "o_orderkey"], ascending=[False, True]).head(1)[["o_custkey", "o_orderkey"]]


def _balance(key: tuple, orders: pd.DataFrame, customers: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"k": [key[0]], "orders": [len(orders)], "customers": [len(customers)]})


@F.udtf(returnType=T.StructType([T.StructField("word", T.StringType()), T.StructField("place", T.IntegerType())]))
class _Words:
    def eval(self, text: str):
        for i, w in enumerate((text or "").split(" ")):
            yield w, i


def words_of_parts(s: SparkSession, d: str) -> DataFrame:
    s.udtf.register("lodecube_words", _Words)
    load(s, d, "part").createOrReplaceTempView("lodecube_part")
    return s.sql("SELECT p_partkey, w.word, w.place FROM lodecube_part, LATERAL lodecube_words(p_name) w")


add("udf_pandas_scalar", lambda e: e.select("vec_id", _norm("embedding").alias("v")), "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 4) AS v FROM embeddings", "embeddings")
add("udf_pandas_aggregate", lambda o: o.groupBy("o_orderpriority").agg(F.round(_spread("o_totalprice"), 2).alias("v")), "SELECT o_orderpriority, round(max(o_totalprice) - min(o_totalprice), 2) AS v FROM orders GROUP BY 1", "orders")
add("udf_map_in_pandas", lambda o: o.select("o_orderkey").mapInPandas(_square_batches, "k long, v long"), "SELECT o_orderkey AS k, o_orderkey * o_orderkey AS v FROM orders", "orders")
add("udf_map_in_arrow", lambda o: o.select("o_orderkey").mapInArrow(_count_batches, "n long").agg(F.sum("n").alias("n")), "SELECT count(*) AS n FROM orders", "orders")
add("udf_apply_in_pandas", lambda o: o.select("o_custkey", "o_orderkey", "o_totalprice").groupBy("o_custkey").applyInPandas(_largest, "o_custkey long, o_orderkey long"), "SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) = 1", "orders")
add("udf_cogroup", lambda o, k: o.select(c("o_custkey").alias("k")).groupBy("k").cogroup(k.select(c("c_custkey").alias("k")).groupBy("k")).applyInPandas(_balance, "k long, orders long, customers long"), "SELECT coalesce(o_custkey, c_custkey) AS k, count(o_orderkey) AS orders, CAST(count(DISTINCT c_custkey) AS BIGINT) AS customers FROM orders FULL JOIN customer ON o_custkey = c_custkey GROUP BY 1", "orders", "customer")
add("udf_plain", lambda r: r.select("r_regionkey", F.udf(lambda x: x[::-1], "string")("r_name").alias("v")), "SELECT r_regionkey, reverse(r_name) AS v FROM region", "region")
add("udtf_lateral", words_of_parts, "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word, CAST(generate_subscripts(string_split(p_name, ' '), 1) - 1 AS INT) AS place FROM part")


# streams
def days(n: int) -> str:
    return f"interval '{n} days'"


def feed(s: SparkSession, d: str) -> DataFrame:
    empty = load(s, d, "events").withColumn("ts", c("ts").cast("timestamp")).limit(0)
    table = DeltaTable.create(empty, "event_id")
    jobs.feed_delta(jobs.by_day(s, d), table)
    return count_by(table.read(), "event_type")


add("stream_tumbling", lambda s, d: jobs.finish(jobs.tumbling(jobs.event_stream(s, d)), "complete").withColumn("start", c("start").cast("timestamp_ntz")), "SELECT time_bucket(INTERVAL '1 day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
add("stream_sliding", lambda s, d: jobs.finish(jobs.sliding(jobs.event_stream(s, d)), "complete").withColumn("start", c("start").cast("timestamp_ntz")), "SELECT date_trunc('day', ts) - to_days(CAST(k AS INT)) AS start, event_type, count(*) AS n FROM events, range(2) r(k) GROUP BY 1, 2")
add("stream_sessions", lambda s, d: jobs.finish(jobs.sessions(jobs.event_stream(s, d)), "complete").withColumn("start", c("start").cast("timestamp_ntz")),
    "SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL '6 hours' THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k")
# windows that end by the last watermark, an hour before the latest event, are closed and given out
add(
    "stream_append",
    lambda s, d: jobs.finish(jobs.tumbling(jobs.event_stream(s, d))).withColumn("start", c("start").cast("timestamp_ntz")),
    "SELECT time_bucket(INTERVAL '1 day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2 HAVING start + INTERVAL '1 day' <= (SELECT max(ts) FROM events) - INTERVAL '1 hour'",
)
# deliveries: days from 21, 1 to 10, 11 to 20. Rows are late against the watermark with which the trigger before theirs
# closed windows, so the second delivery is still in time, and the third is measured by the first one's latest event
add(
    "stream_late_rows",
    lambda s, d: jobs.finish(jobs.tumbling(jobs.by_day(s, d, shuffled=True))).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("counted")),
    """WITH e AS (SELECT ts, time_bucket(INTERVAL '1 day', ts) + INTERVAL '1 day' AS closes, least((day(ts) - 1) // 10, 2) AS third FROM events),
w AS (SELECT max(ts) FILTER (third = 2) - INTERVAL '1 hour' AS first, max(ts) - INTERVAL '1 hour' AS last FROM e)
SELECT count(*) AS counted FROM e, w WHERE closes <= last AND (third <> 1 OR closes > first)""",
)
add("stream_deduplicate", lambda s, d: jobs.finish(jobs.deduplicated(jobs.event_stream(s, d, repeat=2))), "SELECT event_id, event_type FROM events")
add("stream_static_join", lambda s, d: jobs.finish(jobs.event_stream(s, d).join(F.broadcast(s.createDataFrame([("click", 1), ("purchase", 2)], "event_type string, weight int")), "event_type").select("event_id", "weight")), "SELECT event_id, CASE event_type WHEN 'click' THEN 1 ELSE 2 END AS weight FROM events WHERE event_type IN ('click', 'purchase')")
add("stream_stream_join", lambda s, d: jobs.finish(jobs.clicks_to_purchases(jobs.event_stream(s, d), jobs.event_stream(s, d))), "SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL '1 hour'")
add("stream_keyed_state", lambda s, d: jobs.finish(jobs.running_counts(jobs.by_day(s, d)), "update").groupBy("event_type").agg(F.max("n").alias("n")), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
add("stream_update_mode", lambda s, d: jobs.finish(count_by(jobs.by_day(s, d), "event_type"), "update").groupBy("event_type").agg(F.max("n").alias("n")), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
add("stream_delta_feed", feed, "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
add("stream_restart", jobs.restarted, "SELECT count(*) AS rows, count(DISTINCT event_id) AS events FROM events")


def queries() -> dict[str, Query]:
    return {name: run for name, (run, _) in REGISTRY.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in REGISTRY.items() if sql}
