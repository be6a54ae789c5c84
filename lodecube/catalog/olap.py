"""Registered OLAP queries over the star, and the substrate around them."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..olap import colindex, delta, integrity, query, views
from ..olap.model import sales_star
from ..olap.query import CubeQuery
from ..mining.distributed import split_round_robin
from ..mining.measures import part_bytes
from ..plans.workspace import new_path
from ..sources import formats
from ..sources.tables import ROW_ORDER, STAR15, STAR_FROM, load, star_sql

Query = Callable[[SparkSession, str], DataFrame]
REGION_YEAR = CubeQuery(("cr", "oy"))
CENTS = "CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents"
ROWS = "count(*) AS rows"
#: relation, referring table and column, dimension and its key
RELATIONS = [
    ("orders", "lineitem", "l_orderkey", "orders", "o_orderkey"), ("customer", "orders", "o_custkey", "customer", "c_custkey"), ("cnation", "customer", "c_nationkey", "nation", "n_nationkey"),
    ("cregion", "nation", "n_regionkey", "region", "r_regionkey"), ("supplier", "lineitem", "l_suppkey", "supplier", "s_suppkey"), ("snation", "supplier", "s_nationkey", "nation", "n_nationkey"),
    ("sregion", "nation", "n_regionkey", "region", "r_regionkey"), ("part", "lineitem", "l_partkey", "part", "p_partkey"),
]
CUTOFF = "timestamp '2001-01-01 00:00:00'"


def star(run: Callable, *args, **kw) -> Query:
    return lambda s, d: run(sales_star(s, d), *args, **kw)


def priorities(s: SparkSession, d: str) -> list[str]:
    """The column headings of the cross table: a handful of distinct values."""
    return sorted(r[0] for r in load(s, d, "orders").select("o_orderpriority").distinct().collect())


def pivot_priorities(s, d):
    wide = query.pivot(sales_star(s, d), CubeQuery(("oy",), ("cents",)), "op", ps := priorities(s, d))
    return wide.select("oy", *[F.coalesce(F.col(f"`{p}`"), F.lit(0)).alias(f"p{i + 1}") for i, p in enumerate(ps)])


def distinct_customers(s, d):
    return sales_star(s, d).frame(["pt", "oy", "customer"]).groupBy("pt", "oy").agg(F.count_distinct("customer").alias("customers"))


def top_suppliers(s, d):
    q = query.run(sales_star(s, d), CubeQuery(("supplier",), ("cents",)))
    return q.orderBy(F.desc("cents"), "supplier").limit(10)


def top_per_region(s, d):
    by = query.run(sales_star(s, d), CubeQuery(("cr", "cn"), ("cents",)))
    rank = F.row_number().over(Window.partitionBy("cr").orderBy(F.desc("cents"), "cn"))
    return by.withColumn("rank", rank).filter("rank <= 3")


def unusual(s, d):
    return query.run(sales_star(s, d), CubeQuery(("ln", "size", "sn"), ("rows",))).filter("rows >= 5")


def history(s, d):
    """Each customer's priority over time, from one order to the next."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(s, d, "orders").select(F.col("o_custkey").alias("custkey"), F.col("o_orderdate").alias("valid_from"), F.lead("o_orderdate").over(w).alias("valid_to"), F.col("o_orderpriority").alias("priority"))


def asof_priority(s, d):
    fact = load(s, d, "lineitem").join(load(s, d, "orders").select("o_orderkey", F.col("o_custkey").alias("custkey")), F.col("l_orderkey") == F.col("o_orderkey"))
    return query.asof_attribute(fact, history(s, d), "custkey", "l_shipdate").groupBy(F.coalesce("priority", F.lit("none")).alias("priority")).agg(F.count("*").alias("rows"))


def views_answer(s, d):
    model = sales_star(s, d)
    return views.answer(views.materialize_views(model), model, REGION_YEAR)[0]


def views_sizes(s, d):
    """Rows of each of the prebuilt aggregates."""
    store = views.materialize_views(sales_star(s, d))
    return s.createDataFrame([(",".join(v), n) for v, (_, n) in store.views.items()], "view string, rows bigint")


def result_cache(s, d):
    """A query's second answer comes from the cache, another query's doesn't."""
    cache, model = views.ResultCache(1 << 20), sales_star(s, d)
    cache.get(model, REGION_YEAR, "1")
    again = cache.get(model, REGION_YEAR, "1")
    cache.get(model, CubeQuery(("cr",)), "1")
    return again.withColumns({"hits": F.lit(cache.hits), "misses": F.lit(cache.misses)})


def orders_delta(s, d) -> delta.DeltaTable:
    """Orders before 2001 as main; the rest, changed statuses and deletions as delta."""
    orders = load(s, d, "orders")
    t = delta.DeltaTable.create(orders.filter(f"o_orderdate < {CUTOFF}"), "o_orderkey")
    t.append(orders.filter(f"o_orderdate >= {CUTOFF}"))
    t.upsert(orders.filter("o_orderkey % 97 = 0").withColumn("o_orderstatus", F.lit("X")))
    t.delete(orders.filter("o_orderkey % 101 = 0").select("o_orderkey"))
    return t


def delta_query(s, d, compact: bool = False):
    t = orders_delta(s, d)
    if compact:
        t.compact()
    return t.read().groupBy("o_orderstatus", F.year("o_orderdate").alias("oy")).agg(F.count("*").alias("orders"))


DELTA_SQL = "SELECT o_orderstatus, year(o_orderdate) AS oy, count(*) AS orders FROM (SELECT CASE WHEN o_orderkey % 97 = 0 THEN 'X' ELSE o_orderstatus END AS o_orderstatus, o_orderdate FROM orders WHERE o_orderkey % 101 <> 0) GROUP BY 1, 2"


def late_decode(s, d):
    """Aggregate on codes, values looked up for the few result rows."""
    orders = load(s, d, "orders").select("o_orderpriority")
    dictionary = colindex.build_dictionary(orders, ["o_orderpriority"])
    coded = colindex.encode(orders, dictionary, ["o_orderpriority"]).groupBy("o_orderpriority").agg(F.count("*").alias("orders"))
    return query.decode(coded, dictionary, "o_orderpriority")


def numbered(s, d):
    return load(s, d, "documents").select(F.col("doc_id").alias("row_id"), "lang", "source")


def index_and(s, d, combine=colindex.intersect):
    docs = numbered(s, d)
    a, b = colindex.lookup(colindex.build_index(docs, "lang", "row_id"), "en"), colindex.lookup(colindex.build_index(docs, "source", "row_id"), "src0")
    return combine(a, b).select(F.explode("doc_ids").alias("row_id"))


def codec_round_trip(s, d):
    """Every record of every list, after coding and decoding."""
    index = colindex.build_index(numbered(s, d), "source", "row_id", 1 << 12)
    return colindex.decompress_index(colindex.compress_index(index)).select("value", "chunk", F.explode("doc_ids").alias("row_id"))


def delta_code_round_trip(s, d):
    index = colindex.build_index(numbered(s, d), "lang", "row_id", 1 << 9)
    gaps = index.withColumn("gaps", colindex.delta_encode(F.col("doc_ids")))
    return gaps.filter(F.forall(F.slice("gaps", 2, 1 << 20), lambda g: g > 0) & (colindex.delta_decode(F.col("gaps")) == F.col("doc_ids"))).groupBy("value").agg(F.sum("df").alias("records"))


#: Table, attribute and record id of every string column that has values in common.
LISTED = (
    ("documents", "lang", "doc_id"), ("documents", "source", "doc_id"), ("lineitem", "l_returnflag", "l_orderkey"), ("lineitem", "l_linestatus", "l_orderkey"),
    ("orders", "o_orderpriority", "o_orderkey"), ("orders", "o_orderstatus", "o_orderkey"),
)


def compression(s, d):
    """Bytes of columns as text, as record lists and as coded lists; a line item's record is its order."""
    reports = [colindex.compression_report(load(s, d, t).select(a, k).distinct(), a, k).select(F.lit(t).alias("table_name"), F.lit(a).alias("attribute"), "records", "raw_bytes", "list_bytes", "coded_bytes") for t, a, k in LISTED]
    return reduce(DataFrame.unionByName, reports)


def compression_sql() -> str:
    """Sizes of the Golomb codes by their definition: quotient in unary, remainder in truncated binary, whole bytes a list."""
    ids = " UNION ALL ".join(f"SELECT DISTINCT '{t}' AS table_name, '{a}' AS attribute, {a} AS v, {k} AS i FROM {t} WHERE {a} IS NOT NULL" for t, a, k in LISTED)
    return f"""WITH ids AS MATERIALIZED ({ids}),
g AS (SELECT table_name, attribute, v, i // 65536 AS c, i - coalesce(lag(i) OVER (PARTITION BY table_name, attribute, v, i // 65536 ORDER BY i) + 1, 0) AS g FROM ids),
m AS (SELECT *, greatest(1, CAST(round_even(CAST(0.69 AS DOUBLE) * avg(g) OVER (PARTITION BY table_name, attribute, v, c), 0) AS BIGINT)) AS m FROM g),
w AS (SELECT *, CASE WHEN m = 1 THEN 0 ELSE length(bin(m - 1)) END AS w FROM m),
b AS (SELECT table_name, attribute, v, c, (CAST(sum(g // m + 1 + w - CASE WHEN g % m < (1 << w) - m THEN 1 ELSE 0 END) AS BIGINT) + 7) // 8 AS bytes FROM w GROUP BY ALL),
coded AS (SELECT table_name, attribute, CAST(sum(bytes) AS BIGINT) AS coded_bytes FROM b GROUP BY ALL)
SELECT table_name, attribute, count(*) AS records, CAST(sum(strlen(v)) AS BIGINT) AS raw_bytes, CAST(8 * count(*) AS BIGINT) AS list_bytes, any_value(coded_bytes) AS coded_bytes
FROM ids JOIN coded USING (table_name, attribute) GROUP BY table_name, attribute"""


def dictionaries(s, d):
    out = None
    for name, col in (("customer", "c_name"), ("part", "p_name"), ("pages", "url")):
        one = colindex.front_coded_bytes(load(s, d, name), col).select(F.lit(col).alias("attribute"), "values", "raw_bytes", "coded_bytes")
        out = one if out is None else out.unionByName(one)
    return out


def integrity_check(s, d):
    """A damaged copy is found by its checksum and written anew; the row tells that the rebuilt one is sound."""
    source = {"nation": load(s, d, "nation"), "region": load(s, d, "region")}
    path = new_path(s, "copy")
    source["nation"].withColumn("n_regionkey", F.when(F.col("n_nationkey") == 3, 0).otherwise(F.col("n_regionkey"))).write.parquet(path)
    bad = integrity.verify({"nation": s.read.parquet(path), "region": source["region"]}, source)
    again = integrity.rebuild(bad[0], source, path + "-rebuilt")
    left = integrity.verify({"nation": again, "region": source["region"]}, source)
    return s.createDataFrame([(",".join(bad), len(left))], "failed string, failed_after bigint")


def cached(s, d):
    cache = integrity.ColumnCache(1 << 28)
    orders = load(s, d, "orders")
    first = cache.get(orders, "orders", "o_orderstatus", 1 << 20)
    return cache.get(orders, "orders", "o_orderstatus", 1 << 20).groupBy("o_orderstatus").agg(F.count("*").alias("orders")) if first else None


def row_store_bytes(s, d):
    """What a row store reads for two columns (all of them), against a column store (just those): plain bytes, and of files."""
    orders = load(s, d, "orders")
    two = orders.select("o_orderstatus", "o_orderpriority")
    less = formats.written_bytes(orders, "json") > 10 * formats.written_bytes(two, "parquet")
    return orders.agg(formats.plain_bytes(orders).alias("row_bytes"), formats.plain_bytes(two).alias("column_bytes"), F.lit(less).alias("ten_times_less"))


def part_sizes_in_bytes(s, d):
    """Rows of each part of a table in 11 parts, and whether all parts' files are of nearly the same size."""
    path = new_path(s, "parts")
    split_round_robin(load(s, d, "lineitem"), 11, order_by=ROW_ORDER).write.partitionBy("part_id").parquet(path)
    even = part_bytes(path, s).agg((F.max("bytes") < 1.5 * F.min("bytes")).alias("even"))  # one row
    return s.read.parquet(path).groupBy("part_id").agg(F.count("*").alias("rows")).join(F.broadcast(even))


def queries() -> dict[str, Query]:
    run, q = query.run, CubeQuery
    return {
        "olap_region_year": star(run, REGION_YEAR),
        "olap_brand_type": star(run, q(("pb", "pt"), ("qty",))),
        "olap_slice_segment": star(run, query.slice_(q(("op",)), "ms", "BUILDING")),
        "olap_dice": star(run, query.dice(q(("cn",)), {"rf": "rf IN ('A', 'R')", "ship": "ship >= timestamp '1997-01-01' AND ship < timestamp '1999-01-01'", "cr": "cr IN ('ASIA', 'EUROPE')"})),
        "olap_drill_region": star(run, q(("cr",))),
        "olap_drill_nation": star(run, query.drill(q(("cr",)), "cn")),
        "olap_drill_customer": star(run, query.drill(query.drill(q(("cr",)), "cn"), "customer")),
        "olap_roll_up": star(run, query.roll_up(q(("cr", "cn")), "cn")),
        "olap_rollup_time": star(query.rollup, q(("oy", "om", "od"))),
        "olap_cube3": star(query.cube, q(("rf", "ls", "os"))),
        "olap_grouping_sets": star(query.grouping_sets, q(("cr", "oy", "pt")), [("cr", "oy"), ("cr",), ("pt",)]),
        "olap_pivot": pivot_priorities,
        "olap_top_suppliers": top_suppliers,
        "olap_top_per_region": top_per_region,
        "olap_distinct_customers": distinct_customers,
        "olap_drill_through": star(query.details, {"cn": "NATION_7", "pt": "PROMO"}, ["l_orderkey", "l_linenumber", "l_quantity"]),
        "olap_unusual": unusual,
        "olap_asof_priority": asof_priority,
        "olap_parts_merge": star(query.aggregate_by_parts, REGION_YEAR, 4, ["l_orderkey"]),
        "olap_views_answer": views_answer,
        "olap_views_sizes": views_sizes,
        "olap_result_cache": result_cache,
        "olap_delta_read": delta_query,
        "olap_delta_compacted": lambda s, d: delta_query(s, d, True),
        "olap_delta_freshness": lambda s, d: orders_delta(s, d).freshness().select("main_version", "latest_version", "main_rows", "delta_rows", F.round("delta_fraction", 9).alias("delta_fraction")),
        "olap_late_decode": late_decode,
        "olap_dictionary": lambda s, d: colindex.build_dictionary(load(s, d, "part"), ["p_brand", "p_type"]),
        "olap_index": lambda s, d: colindex.build_index(numbered(s, d), "lang", "row_id").select("value", "chunk", "df", F.explode("doc_ids").alias("row_id")),
        "olap_index_and": index_and,
        "olap_index_or": lambda s, d: index_and(s, d, colindex.unite),
        "olap_golomb_round_trip": codec_round_trip,
        "olap_delta_code_round_trip": delta_code_round_trip,
        "olap_compression": compression,
        "olap_front_coding": dictionaries,
        "olap_top_values": lambda s, d: colindex.top_values(load(s, d, "orders"), "o_totalprice", 20),
        "olap_orphans": star(integrity.orphans),
        "olap_integrity": integrity_check,
        "olap_column_cache": cached,
        "olap_row_store_bytes": row_store_bytes,
        "part_bytes": part_sizes_in_bytes,
    }


def oracle_sql() -> dict[str, str]:
    f = STAR_FROM
    cr, cn, oy = "cr.r_name AS cr", "cn.n_name AS cn", "year(o_orderdate) AS oy"
    region_year = f"SELECT {cr}, {oy}, {CENTS}, {ROWS} FROM {f} GROUP BY 1, 2"
    region = f"SELECT {cr}, {CENTS}, {ROWS} FROM {f} GROUP BY 1"
    o = {
        "olap_row_store_bytes": "SELECT CAST(8 * (count(o_orderkey) + count(o_custkey) + count(o_totalprice) + count(o_orderdate)) + sum(strlen(o_orderstatus)) + sum(strlen(o_orderpriority)) AS BIGINT) AS row_bytes, CAST(sum(strlen(o_orderstatus)) + sum(strlen(o_orderpriority)) AS BIGINT) AS column_bytes, true AS ten_times_less FROM orders",
        "part_bytes": f"SELECT part_id, count(*) AS rows, true AS even FROM (SELECT CAST((row_number() OVER (ORDER BY {', '.join(ROW_ORDER)}) - 1) % 11 AS INT) AS part_id FROM lineitem) GROUP BY 1",
        "olap_compression": compression_sql(),
        "olap_region_year": region_year,
        "olap_parts_merge": region_year,
        "olap_views_answer": region_year,
        "olap_result_cache": f"SELECT *, 1 AS hits, 2 AS misses FROM ({region_year})",
        "olap_views_sizes": f"WITH base AS MATERIALIZED ({star_sql(STAR15)}) " + " UNION ALL ".join(f"SELECT '{','.join(v)}' AS view, count(*) AS rows FROM (SELECT DISTINCT {', '.join(v)} FROM base)" for v in views.VIEW_SETS),
        "olap_brand_type": "SELECT p_brand AS pb, p_type AS pt, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS qty FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2",
        "olap_slice_segment": f"SELECT o_orderpriority AS op, {CENTS}, {ROWS} FROM {f} WHERE c_mktsegment = 'BUILDING' GROUP BY 1",
        "olap_dice": f"SELECT {cn}, {CENTS}, {ROWS} FROM {f} WHERE l_returnflag IN ('A', 'R') AND l_shipdate >= timestamp '1997-01-01' AND l_shipdate < timestamp '1999-01-01' AND cr.r_name IN ('ASIA', 'EUROPE') GROUP BY 1",
        "olap_drill_region": region,
        "olap_roll_up": region,
        "olap_drill_nation": f"SELECT {cr}, {cn}, {CENTS}, {ROWS} FROM {f} GROUP BY 1, 2",
        "olap_drill_customer": f"SELECT {cr}, {cn}, c_custkey AS customer, {CENTS}, {ROWS} FROM {f} GROUP BY 1, 2, 3",
        "olap_rollup_time": f"WITH b AS (SELECT {oy}, month(o_orderdate) AS om, day(o_orderdate) AS od, l_extendedprice FROM {f}) SELECT oy, om, od, {CENTS}, {ROWS}, CAST(GROUPING(oy, om, od) AS INT) AS level FROM b GROUP BY ROLLUP (oy, om, od)",
        "olap_cube3": f"SELECT l_returnflag AS rf, l_linestatus AS ls, o_orderstatus AS os, {CENTS}, {ROWS}, CAST(GROUPING(l_returnflag, l_linestatus, o_orderstatus) AS INT) AS level FROM {f} GROUP BY CUBE (l_returnflag, l_linestatus, o_orderstatus)",
        "olap_grouping_sets": f"WITH b AS (SELECT {cr}, {oy}, p_type AS pt, l_extendedprice FROM {f}) SELECT cr, oy, pt, {CENTS}, {ROWS}, CAST(GROUPING(cr, oy, pt) AS INT) AS level FROM b GROUP BY GROUPING SETS ((cr, oy), (cr), (pt))",
        "olap_pivot": f"WITH p AS (SELECT DISTINCT o_orderpriority, dense_rank() OVER (ORDER BY o_orderpriority) AS k FROM orders), b AS (SELECT {oy}, k, l_extendedprice FROM {f} JOIN p ON p.o_orderpriority = orders.o_orderpriority) SELECT oy, "
        + ", ".join(f"CAST(coalesce(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) FILTER (k = {i}), 0) AS BIGINT) AS p{i}" for i in range(1, 6)) + " FROM b GROUP BY oy",
        "olap_top_suppliers": f"SELECT s_suppkey AS supplier, {CENTS} FROM {f} GROUP BY 1 ORDER BY cents DESC, supplier LIMIT 10",
        "olap_top_per_region": f"SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY cr ORDER BY cents DESC, cn) AS INT) AS rank FROM (SELECT {cr}, {cn}, {CENTS} FROM {f} GROUP BY 1, 2)) WHERE rank <= 3",
        "olap_distinct_customers": f"SELECT p_type AS pt, {oy}, count(DISTINCT c_custkey) AS customers FROM {f} GROUP BY 1, 2",
        "olap_drill_through": f"SELECT l_orderkey, l_linenumber, l_quantity FROM {f} WHERE cn.n_name = 'NATION_7' AND p_type = 'PROMO'",
        "olap_unusual": f"SELECT l_linenumber AS ln, p_size AS size, sn.n_name AS sn, {ROWS} FROM {f} GROUP BY 1, 2, 3 HAVING count(*) >= 5",
        "olap_asof_priority": "WITH h AS (SELECT o_custkey, o_orderdate AS a, lead(o_orderdate) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b, o_orderpriority AS p FROM orders) SELECT coalesce(p, 'none') AS priority, count(*) AS rows FROM lineitem JOIN orders o ON l_orderkey = o.o_orderkey LEFT JOIN h ON h.o_custkey = o.o_custkey AND l_shipdate >= a AND (b IS NULL OR l_shipdate < b) GROUP BY 1",
        "olap_delta_read": DELTA_SQL,
        "olap_delta_compacted": DELTA_SQL,
        "olap_delta_freshness": f"WITH n AS (SELECT count(*) FILTER (o_orderdate < {CUTOFF}) AS m, count(*) FILTER (o_orderdate >= {CUTOFF}) + count(*) FILTER (o_orderkey % 97 = 0) + count(*) FILTER (o_orderkey % 101 = 0) AS c FROM orders) SELECT 0 AS main_version, 3 AS latest_version, m AS main_rows, c AS delta_rows, round(c / (m + c), 9) AS delta_fraction FROM n",
        "olap_late_decode": "SELECT o_orderpriority, count(*) AS orders FROM orders GROUP BY 1",
        "olap_dictionary": " UNION ALL ".join(f"SELECT '{a}' AS attr, CAST(row_number() OVER (ORDER BY {a}) - 1 AS INT) AS code, {a} AS value, count(*) AS freq FROM part GROUP BY {a}" for a in ("p_brand", "p_type")),
        "olap_index": "SELECT lang AS value, doc_id // 65536 AS chunk, CAST(count(*) OVER (PARTITION BY lang, doc_id // 65536) AS INT) AS df, doc_id AS row_id FROM documents",
        "olap_index_and": "SELECT doc_id AS row_id FROM documents WHERE lang = 'en' AND source = 'src0'",
        "olap_index_or": "SELECT doc_id AS row_id FROM documents WHERE lang = 'en' OR source = 'src0'",
        "olap_golomb_round_trip": "SELECT source AS value, doc_id // 4096 AS chunk, doc_id AS row_id FROM documents",
        "olap_delta_code_round_trip": "SELECT lang AS value, count(*) AS records FROM documents GROUP BY 1",
        "olap_top_values": "SELECT o_totalprice FROM orders ORDER BY o_totalprice DESC LIMIT 20",
        "olap_orphans": " UNION ALL ".join(f"SELECT '{n}' AS relation, count(*) AS orphans FROM {a} WHERE {x} IS NOT NULL AND {x} NOT IN (SELECT {y} FROM {b})" for n, a, x, b, y in RELATIONS),
        "olap_integrity": "SELECT 'nation' AS failed, CAST(0 AS BIGINT) AS failed_after",
        "olap_column_cache": "SELECT o_orderstatus, count(*) AS orders FROM orders GROUP BY 1",
    }
    return o
