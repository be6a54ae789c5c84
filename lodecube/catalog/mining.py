"""Registered mining queries: the methods and their variants, the phases by parts, rules, baselines, measures."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..mining import baselines, distributed, measures, rules, star
from ..mining.items import item_counts, order_statistics
from ..mining.miner import mine_itemsets
from ..mining.spec import MiningSpec
from ..olap.model import WEIGHT, sales_star
from ..plans.oracle import itemsets_sql, rules_sql
from ..sources.tables import DOC10, DOC_SQL, ROW_ORDER, STAR10, STAR15, doc_profile, load, star_counts, star_sql, star_view

Query = Callable[[SparkSession, str], DataFrame]
DOC_SHARES = ("55%", "42%", "31%", "19%", "12%", "6%", "3%", "1%", "0.9%", "0.3%", "0.2%")
STAR_SHARES = ("10%", "6%", "4%", "2%", "1.5%", "1%", "0.5%", "0.25%")
DOC_PARTS, PART_SHARES = (2, 4, 8, 11), ("55%", "12%", "3%", "0.9%")  # runs by support and number of parts
HIERARCHIES = [("cn", "cr"), ("sn", "sr")]
CUBE4 = ["rf", "ls", "os", "cr"]
PARTS_SQL = f"(row_number() OVER (ORDER BY {', '.join(ROW_ORDER)}) - 1)"


def share_name(share: str) -> str:
    return share.replace("%", "pct").replace(".", "_")


def decimal(share: str) -> str:
    """A share as a decimal literal, so that SQL compares exactly."""
    from decimal import Decimal

    return format(Decimal(share.removesuffix("%")) / 100, "f")


def star10(spark: SparkSession, d: str) -> DataFrame:
    return star_view(spark, d, STAR10)


def star15(spark: SparkSession, d: str) -> DataFrame:
    """The star's rows, equal ones put together: ``WEIGHT`` is their number."""
    return star_counts(spark, d, STAR15)


def parted(spark: SparkSession, d: str, parts: int, attrs: list[str] = STAR10) -> DataFrame:
    """The star in equal parts by the facts' order."""
    model = sales_star(spark, d)
    own = {a: x for a, (table, x) in model.attributes.items() if a in attrs and table is None}
    keys = [e.left for e in model.edges.values() if e.after is None]
    model.fact = distributed.split_round_robin(load(spark, d, "lineitem").select(*ROW_ORDER, *[x.alias(a) for a, x in own.items()]), parts, order_by=ROW_ORDER, keep=[*keys, *own])
    model.attributes |= {a: (None, F.col(a)) for a in own}
    return model.coded_frame(attrs, keep=["part_id"])


def parted_sql(parts: int, attrs: list[str] = STAR10) -> str:
    """The same parts in SQL: numbered before any join."""
    numbered = f"(SELECT *, CAST({PARTS_SQL} % {parts} AS INT) AS part_id FROM lineitem) lineitem"
    return star_sql(attrs, ", part_id").replace("FROM lineitem JOIN", f"FROM {numbered} JOIN", 1)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    return mine_itemsets(star10(spark, d), STAR10, "4%")


def phases(spark: SparkSession, d: str, share: str = "4%", parts: int = 4, **options) -> distributed.Phases:
    return distributed.run_phases(parted(spark, d, parts), STAR10, share, **options)


def local_sql(share: str, parts: int) -> str:
    """local_counts in SQL: grouping sets within each part, against the proportional threshold."""
    n = len(STAR10)
    key = ", ".join(f"CASE WHEN GROUPING({a}) = 0 THEN '{a}=' || CAST({a} AS VARCHAR) END" for a in STAR10)
    size = " + ".join(f"(1 - GROUPING({a}))" for a in STAR10)
    return f"""WITH base AS MATERIALIZED ({parted_sql(parts)}), total AS (SELECT CAST(ceil({decimal(share)} * count(*)) AS BIGINT) AS g, count(*) AS n FROM base),
part AS (SELECT part_id AS pid, count(*) AS np, greatest(1, (count(*) * (SELECT g FROM total) + (SELECT n FROM total) - 1) // (SELECT n FROM total)) AS m FROM base GROUP BY part_id),
sets AS (SELECT part_id, concat_ws('|', {key}) AS itemset, CAST({size} AS INT) AS size, count(*) AS support FROM base
  GROUP BY part_id, CUBE ({', '.join(STAR10)}) HAVING {size} BETWEEN 1 AND {n}),
local AS MATERIALIZED (SELECT part_id, itemset, size, support FROM sets JOIN part ON part_id = pid WHERE support >= m),
cand AS (SELECT itemset, CAST(sum(support) AS BIGINT) AS known_support, CAST(count(*) AS INT) AS parts_seen,
  CAST(sum(support) + (SELECT sum(least(m - 1, np)) FROM part) - sum(least(m - 1, np)) AS BIGINT) AS upper_bound FROM local JOIN part ON part_id = pid GROUP BY itemset),
outcomes AS MATERIALIZED (SELECT *, CASE WHEN parts_seen = (SELECT count(*) FROM part) THEN 'complete' WHEN known_support >= (SELECT g FROM total) THEN 'frequent_inexact'
  WHEN upper_bound >= (SELECT g FROM total) THEN 'reachable' ELSE 'unreachable' END AS outcome FROM cand),
missing AS MATERIALIZED (SELECT pid AS part_id, itemset FROM outcomes CROSS JOIN part WHERE outcome IN ('frequent_inexact', 'reachable')
  EXCEPT SELECT part_id, itemset FROM local)
"""


def cells_sql() -> str:
    """order_cells in SQL: rows of frequent itemsets that are expanded, times the attributes behind their last one."""
    n = len(ADVERSE)
    items = " UNION ALL ".join(f"SELECT '{a}' AS attr, {i} AS seat, count(*) AS support FROM base WHERE {a} IS NOT NULL GROUP BY {a}" for i, a in enumerate(ADVERSE))
    return f"""WITH base AS MATERIALIZED ({ADVERSE_SQL}), item AS (SELECT *, support >= 0.01 * (SELECT count(*) FROM base) AS frequent FROM ({items})),
stat AS (SELECT attr, seat, count(*) AS k, round(CAST(sum(support * support) AS DOUBLE) / (CAST(sum(support) AS DOUBLE) * CAST(sum(support) AS DOUBLE)), 12) AS skew, coalesce(sum(support) FILTER (frequent), 0) AS rows FROM item GROUP BY attr, seat),
fixed AS (SELECT 'given' AS attribute_order, 0 AS turn, attr, rows, seat AS place FROM stat
  UNION ALL SELECT 'cardinality', 1, attr, rows, row_number() OVER (ORDER BY k DESC, seat) - 1 FROM stat
  UNION ALL SELECT 'ascending', 2, attr, rows, row_number() OVER (ORDER BY k, seat) - 1 FROM stat
  UNION ALL SELECT 'skew', 3, attr, rows, row_number() OVER (ORDER BY skew, seat) - 1 FROM stat),
best AS (SELECT attribute_order FROM fixed GROUP BY attribute_order, turn ORDER BY sum(rows * ({n - 1} - place)), turn LIMIT 1),
placed AS (SELECT attribute_order, attr, place FROM fixed UNION ALL SELECT 'auto', attr, place FROM fixed JOIN best USING (attribute_order)),
found AS MATERIALIZED (SELECT * FROM ({itemsets_sql(ADVERSE_SQL, ADVERSE, '0.01')}) WHERE size < {n}),
word AS (SELECT itemset, support, unnest(list_transform(string_split(itemset, '|'), lambda x: string_split(x, '=')[1])) AS attr FROM found),
read AS (SELECT attribute_order, itemset, any_value(support) AS support, max(place) AS place FROM word JOIN placed USING (attr) GROUP BY attribute_order, itemset)
SELECT attribute_order, CAST((SELECT count(*) FROM base) + sum(support) AS BIGINT) AS rows, CAST({n} * (SELECT count(*) FROM base) + sum(support * ({n - 1} - place)) AS BIGINT) AS cells
FROM read GROUP BY attribute_order"""


def advice_sql() -> str:
    """fi_advice in SQL, with the attributes that the dependencies leave."""
    found = itemsets_sql(star_sql(ADVISED), ADVISED, "0.02")
    shares = ", ".join(f"('{s}', {decimal(s)})" for s in ("20%", "10%", "5%", "2%"))
    return f"""WITH found AS MATERIALIZED ({found}), n AS (SELECT count(*) AS n FROM lineitem),
k AS (SELECT share, (SELECT count(*) FROM found, n WHERE support >= f * n) AS k FROM (VALUES {shares}) v(share, f))
SELECT '{', '.join(ADVISED)}' AS attributes, share AS support, k AS predicted_itemsets, '80%' AS confidence,
  CASE WHEN k < 50 THEN 'too few' WHEN k > 5000 THEN 'too many' ELSE 'advised' END AS note FROM k"""


def _readable(p: distributed.Phases, df: DataFrame, *keep: str) -> DataFrame:
    return distributed.readable(p.table, df, keep)


def dist_local(spark, d):
    p = phases(spark, d)
    return _readable(p, p.local, "part_id").select("part_id", "itemset", "size", "support")


def dist_outcomes(spark, d):
    p = phases(spark, d)
    return _readable(p, p.candidates).select("itemset", "known_support", "parts_seen", "upper_bound", "outcome")


def dist_missing(spark, d):
    p = phases(spark, d)
    return _readable(p, p.missing, "part_id").select("part_id", "itemset")


def dist_recounts(spark, d, **options):
    p = phases(spark, d, **options)
    return _readable(p, p.recounts, "part_id").select("part_id", "itemset", "support")


REPORTED = (("4%", 2), ("4%", 8), ("2%", 4))


def dist_report(spark, d):
    """Effort counters for several shares and numbers of parts."""
    rows = []
    for share, parts in REPORTED:
        r = phases(spark, d, share, parts).report
        rows.append((share, parts, *(int(r.get(k, 0)) for k in ("candidates", "local_sets", "complete", "frequent_inexact", "reachable", "unreachable", "missing_pairs", "trie_nodes", "items_in_missing", "final"))))
    return spark.createDataFrame(rows, "share string, parts int, candidates bigint, local_sets bigint, complete bigint, frequent_inexact bigint, reachable bigint, unreachable bigint, missing_pairs bigint, trie_nodes bigint, items_in_missing bigint, final bigint")


def rules_of(itemsets: Query, share: str = "80%", **options) -> Query:
    return lambda spark, d: rules.generate_rules(itemsets(spark, d), share, **options)


def doc_items(share: str) -> Query:
    return lambda spark, d: mine_itemsets(doc_profile(spark, d), DOC10, share)


def star_items(share: str, size: int | None = 3) -> Query:
    """Itemsets of the 15 attributes: those of at most ``size`` items, which SQL can check, or with None all."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        df = star15(spark, d)
        return mine_itemsets(df, STAR15, share, max_size=size, weight=WEIGHT if WEIGHT in df.columns else None)

    return run


def adverse(spark: SparkSession, d: str) -> DataFrame:
    """Many rare values beside a few very frequent ones, which mislead an order by cardinality."""
    return load(spark, d, "lineitem").join(load(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.when(F.col("l_quantity") <= 40, F.lit(-1)).otherwise(F.col("l_partkey")).alias("hot"), F.col("l_returnflag").alias("rf"), F.col("l_linestatus").alias("ls"), F.col("l_linenumber").alias("ln"), F.col("o_orderstatus").alias("os"))


ADVERSE = ["hot", "rf", "ls", "ln", "os"]
ADVERSE_SQL = "SELECT CASE WHEN l_quantity <= 40 THEN -1 ELSE l_partkey END AS hot, l_returnflag AS rf, l_linestatus AS ls, l_linenumber AS ln, o_orderstatus AS os FROM lineitem JOIN orders ON l_orderkey = o_orderkey"


def order_cells(spark, d):
    """Cells read under each order, on the adverse table."""
    out = None
    for order in ("cardinality", "ascending", "skew", "given", "auto"):
        one = measures.cells_read(adverse(spark, d), ADVERSE, "1%", order).agg(F.sum("rows").alias("rows"), F.sum("cells").alias("cells")).select(F.lit(order).alias("attribute_order"), "rows", "cells")
        out = one if out is None else out.unionByName(one)
    return out


def table_function(spark, d):
    star.register_table_function(spark)
    load(spark, d, "orders").selectExpr("o_orderstatus AS os", "o_orderpriority AS op", "year(o_orderdate) AS oy").createOrReplaceTempView("orders_to_mine")
    return spark.sql("SELECT * FROM mine_itemsets(TABLE(orders_to_mine) WITH SINGLE PARTITION, 'os, op, oy', '2%', 3)")


def inflated(spark, d, factor: int = 100):
    one = doc_profile(spark, d)
    n = one.count()
    return measures.relative_support(mine_itemsets(measures.inflate(one, factor), DOC10, "6%"), factor * n).select("itemset", "size", "support", "rel_support")


def inflated_parts(spark, d, factor: int = 100, parts: int = 4):
    """Copies spread over the parts at random, through the by-part method."""
    many = distributed.split_round_robin(measures.inflate(doc_profile(spark, d), factor), parts, key=[*DOC10, "copy"])
    return distributed.mine_distributed(many, DOC10, "6%")


def doc_parts(share: str, parts: int) -> Query:
    return lambda spark, d: distributed.mine_distributed(distributed.split_round_robin(doc_profile(spark, d), parts, key=list(DOC10)), DOC10, share)


def exact(spark, d):
    df = star10(spark, d)
    return measures.exactness(distributed.mine_distributed(parted(spark, d, 4), STAR10, "6%"), mine_itemsets(df, STAR10, "6%", engine="frame"))


DEPENDENT = ["cn", "cr", "sn", "sr", "pt"]
ADVISED = ["rf", "os", "ms", "cn", "pt"]
STAR6 = ["rf", "ls", "os", "op", "ms", "cr"]
DOC6 = itemsets_sql(DOC_SQL, DOC10, "0.06")
STAR6_3, STAR4_3 = (itemsets_sql(star_sql(STAR15), STAR15, s, 3) for s in ("0.06", "0.04"))


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {
        "items_first_scan": lambda s, d: item_counts(star10(s, d), MiningSpec(tuple(STAR10), 1)).filter("attr >= 0").select(F.element_at(F.array(*[F.lit(a) for a in STAR10]), F.col("attr") + 1).alias("attribute"), "value", "support"),
        "order_stats": lambda s, d: order_statistics(item_counts(star10(s, d), MiningSpec(tuple(STAR10), 1))).select(F.element_at(F.array(*[F.lit(a) for a in STAR10]), F.col("attr") + 1).alias("attribute"), "distinct_values", F.round("skew", 9).alias("skew")),
        "order_cells": order_cells,
        "fi_whole_cube": lambda s, d: mine_itemsets(star10(s, d), CUBE4, 1),
        "fi_maxsize2": lambda s, d: mine_itemsets(star10(s, d), STAR10, "0.5%", max_size=2),
        "fi_frame": lambda s, d: mine_itemsets(star10(s, d), STAR10, "2%", engine="frame"),
        "fi_local": lambda s, d: mine_itemsets(star10(s, d), STAR10, "2%", engine="local"),
        "fi_by_first_item": lambda s, d: mine_itemsets(star10(s, d), STAR10, "2%", engine="by_first_item"),
        "fi_apriori": lambda s, d: baselines.mine_apriori(star10(s, d), STAR10, "6%"),
        "fi_fpgrowth": lambda s, d: baselines.mine_fpgrowth(star10(s, d), STAR10, "6%"),
        "fi_cube_having": lambda s, d: baselines.mine_cube(star10(s, d), STAR6, "6%"),
        "fi_enumerate": lambda s, d: baselines.mine_enumerate(star10(s, d), STAR10, "6%", 2),
        "fi_adverse": lambda s, d: mine_itemsets(adverse(s, d), ADVERSE, "1%", order="skew"),
        "fi_order_auto": lambda s, d: mine_itemsets(adverse(s, d), ADVERSE, "1%", order="auto"),
        "fi_where_region": lambda s, d: star.mine_star(sales_star(s, d), STAR10, "6%", where="cr = 'ASIA'"),
        "fi_require_item": lambda s, d: mine_itemsets(star10(s, d), STAR10, "2%", require=["ms=BUILDING"]),
        "fi_forbid_item": lambda s, d: mine_itemsets(star10(s, d), STAR10, "6%", forbid=["rf=N", "ls=O"]),
        "fi_star": lambda s, d: star.mine_star(sales_star(s, d), ["rf", "cn", "pt"], "0.5%"),
        "fi_inflated_100": inflated,
        "fi_inflated_1000": lambda s, d: inflated(s, d, 1000),
        "dist_inflated_100_P4": inflated_parts,
        "fi_counts_by_size": lambda s, d: measures.count_itemsets(mine_itemsets(star10(s, d), STAR10, "4%")),
        "fi_exactness": exact,
        "fi_table_function": table_function,
        "fi_advice": lambda s, d: star.suggest_parameters(star_view(s, d, ["rf", "os", "ms", "cn", "cr", "pt"]), ["rf", "os", "ms", "cn", "cr", "pt"]),
        "fi_dependencies": lambda s, d: s.createDataFrame(star.dependencies(star_view(s, d, DEPENDENT), DEPENDENT), "finer string, coarser string"),
        "part_sizes": lambda s, d: parted(s, d, 11).groupBy("part_id").agg(F.count("*").alias("n")),
        "local_thresholds": lambda s, d: distributed.part_table(parted(s, d, 11), "0.5%"),
        "dist_local_counts": dist_local,
        "dist_outcomes": dist_outcomes,
        "dist_missing_pairs": dist_missing,
        "dist_recounts": dist_recounts,
        "dist_recounts_unbundled": lambda s, d: dist_recounts(s, d, bundle=False, restrict=False),
        "dist_no_pruning": lambda s, d: (lambda p: distributed.readable(p.table, p.final).select("itemset", "size", "support"))(phases(s, d, prune=False)),
        "dist_frame_engine": lambda s, d: distributed.mine_distributed(parted(s, d, 4), STAR10, "4%", engine="frame"),
        "dist_report": dist_report,
        "rules_single_80": rules_of(doc_items("6%"), consequent="single"),
        "rules_any_80": rules_of(doc_items("6%")),
        "rules_strict_6pct": rules_of(star_items("6%"), strict=True),
        "rules_strict_4pct": rules_of(star_items("4%"), strict=True),
        "rules_no_hierarchy": lambda s, d: rules.drop_hierarchical(rules_of(star_items("4%"))(s, d), HIERARCHIES),
        "rules_no_hierarchy_declared": lambda s, d: rules.drop_hierarchical(rules_of(doc_items("12%"))(s, d), [("nl", "len")]),
        "rule_counts": lambda s, d: rules.rule_counts(doc_items("12%")(s, d), "80%"),
        "stats_numeric": lambda s, d: star.describe_numeric(load(s, d, "lineitem"), ["l_quantity", "l_linenumber"]).select("column", "n", F.round("mean", 6).alias("mean"), F.round("stddev", 6).alias("stddev"), "min", "median", "max"),
        "stats_outliers_zscore": lambda s, d: star.outliers_zscore(load(s, d, "events"), "value", 2.0).select("event_id"),
        "stats_outliers_iqr": lambda s, d: star.outliers_iqr(load(s, d, "events"), "value", 0.5).select("event_id"),
        "stats_series": lambda s, d: star.series(load(s, d, "orders").withColumn("cents", F.round(F.col("o_totalprice") * 100).cast("bigint")), "o_orderdate", "month", "cents"),
    }
    q |= {f"fi_docprofile_{share_name(s)}": doc_items(s) for s in DOC_SHARES}
    q |= {f"fi_star15_k3_{share_name(s)}": star_items(s) for s in STAR_SHARES}
    # the 15 attributes without a bound on size: no SQL, as 32 767 grouping sets are too many
    q |= {f"fi_star15_{share_name(s)}": star_items(s, None) for s in STAR_SHARES}
    q |= {f"rules_star15_strict_{share_name(s)}": rules_of(star_items(s, None), strict=True) for s in ("6%", "4%")}
    q |= {f"rule_counts_star15_{share_name(s)}": lambda spark, d, s=s: rules.rule_counts(star_items(s, None)(spark, d), "80%") for s in ("6%", "4%")}
    q["rules_star15_no_hierarchy"] = lambda s, d: rules.drop_hierarchical(rules_of(star_items("4%", None))(s, d), HIERARCHIES)
    q |= {f"dist_star15_P11_{share_name(s)}": lambda spark, d, s=s: distributed.mine_distributed(parted(spark, d, 11, STAR15), STAR15, s) for s in STAR_SHARES}
    q |= {f"dist_docprofile_P{p}_{share_name(s)}": doc_parts(s, p) for p in DOC_PARTS for s in PART_SHARES}
    q |= {f"fi_star10_{share_name(s)}": lambda spark, d, s=s: mine_itemsets(star10(spark, d), STAR10, s) for s in ("10%", "6%", "4%", "1%", "0.5%")}
    q |= {f"dist_final_P{p}": lambda spark, d, p=p: distributed.mine_distributed(parted(spark, d, p), STAR10, "4%") for p in (1, 2, 4, 6, 8, 10, 11, 16)}
    return q


def oracle_sql() -> dict[str, str]:
    star = star_sql(STAR10)
    items = " UNION ALL ".join(f"SELECT '{a}' AS attribute, CAST({a} AS VARCHAR) AS value, count(*) AS support FROM base GROUP BY {a}" for a in STAR10)
    at = lambda s, k=None, view=star, attrs=STAR10: itemsets_sql(view, attrs, s, k)
    four = at("0.04")
    local = local_sql("4%", 4)
    zsql = "SELECT event_id FROM events, (SELECT avg(value) m, stddev_pop(value) s FROM events) WHERE abs(value - m) > 2.0 * s"
    iqr = "SELECT event_id FROM events, (SELECT quantile_cont(value, 0.25) a, quantile_cont(value, 0.75) b FROM events) WHERE value < a - 0.5 * (b - a) OR value > b + 0.5 * (b - a)"
    stat = lambda c: f"SELECT '{c}' AS \"column\", count({c}) AS n, round(avg({c}), 6) AS mean, round(stddev_pop({c}), 6) AS stddev, CAST(min({c}) AS DOUBLE) AS min, CAST(median({c}) AS DOUBLE) AS median, CAST(max({c}) AS DOUBLE) AS max FROM lineitem"
    o = {
        "items_first_scan": f"WITH base AS ({star}) {items}",
        "order_stats": f"WITH base AS ({star}), i AS ({items}) SELECT attribute, count(*) AS distinct_values, round(sum((support / (SELECT count(*) FROM base)) * (support / (SELECT count(*) FROM base))), 9) AS skew FROM i GROUP BY attribute",
        "fi_whole_cube": itemsets_sql(star_sql(CUBE4), CUBE4, "1rows"),
        "fi_maxsize2": at("0.005", 2),
        "fi_frame": at("0.02"),
        "fi_local": at("0.02"),
        "fi_by_first_item": at("0.02"),
        "fi_apriori": at("0.06"),
        "fi_fpgrowth": at("0.06"),
        "fi_cube_having": itemsets_sql(star_sql(STAR6), STAR6, "0.06"),
        "fi_enumerate": at("0.06", 2),
        "fi_adverse": itemsets_sql(ADVERSE_SQL, ADVERSE, "0.01"),
        "fi_order_auto": itemsets_sql(ADVERSE_SQL, ADVERSE, "0.01"),
        "fi_where_region": itemsets_sql(f"SELECT * FROM ({star}) WHERE cr = 'ASIA'", STAR10, "0.06"),
        "fi_require_item": f"SELECT * FROM ({at('0.02')}) WHERE list_contains(string_split(itemset, '|'), 'ms=BUILDING')",
        "fi_forbid_item": f"SELECT * FROM ({at('0.06')}) WHERE NOT list_has_any(string_split(itemset, '|'), ['rf=N', 'ls=O'])",
        "fi_star": itemsets_sql(star_sql(["rf", "cn", "pt"]), ["rf", "cn", "pt"], "0.005"),
        "fi_inflated_100": f"SELECT itemset, size, 100 * support AS support, round(support / (SELECT count(*) FROM documents), 9) AS rel_support FROM ({DOC6})",
        "fi_inflated_1000": f"SELECT itemset, size, 1000 * support AS support, round(support / (SELECT count(*) FROM documents), 9) AS rel_support FROM ({DOC6})",
        "dist_inflated_100_P4": f"SELECT itemset, size, 100 * support AS support FROM ({DOC6})",
        "rules_no_hierarchy_declared": f"SELECT * FROM ({rules_sql(itemsets_sql(DOC_SQL, DOC10, '0.12'), '0.8')}) WHERE NOT (antecedent LIKE '%nl=%' AND consequent LIKE '%len=%')",
        "fi_counts_by_size": f"SELECT size, count(*) AS itemsets FROM ({four}) GROUP BY size",
        "fi_exactness": f"SELECT n AS found, n AS true, n AS common, CAST(1 AS DOUBLE) AS precision, CAST(1 AS DOUBLE) AS recall FROM (SELECT count(*) AS n FROM ({at('0.06')}))",
        "fi_table_function": itemsets_sql("SELECT o_orderstatus AS os, o_orderpriority AS op, year(o_orderdate) AS oy FROM orders", ["os", "op", "oy"], "0.02"),
        "fi_dependencies": f"WITH base AS MATERIALIZED ({star_sql(DEPENDENT)}) " + " UNION ALL ".join(
            f"SELECT '{a}' AS finer, '{b}' AS coarser WHERE (SELECT max(k) = 1 AND count(*) BETWEEN 2 AND (SELECT count(*) - 1 FROM base) FROM (SELECT count(DISTINCT {b}) AS k FROM base GROUP BY {a})) AND (SELECT count(DISTINCT {b}) > 1 FROM base)"
            for a in DEPENDENT for b in DEPENDENT if a != b
        ),
        "part_sizes": f"SELECT part_id, count(*) AS n FROM ({parted_sql(11)}) GROUP BY part_id",
        "local_thresholds": f"WITH b AS ({parted_sql(11)}), t AS (SELECT CAST(ceil(0.005 * count(*)) AS BIGINT) AS g, count(*) AS n FROM b) SELECT part_id, count(*) AS n, CAST((count(*) * (SELECT g FROM t) + (SELECT n FROM t) - 1) // (SELECT n FROM t) AS BIGINT) AS local_min FROM b GROUP BY part_id",
        "dist_local_counts": local + "SELECT part_id, itemset, size, support FROM local",
        "dist_outcomes": local + "SELECT itemset, known_support, parts_seen, upper_bound, outcome FROM outcomes",
        "dist_missing_pairs": local + "SELECT part_id, itemset FROM missing",
        "dist_recounts": local + "SELECT m.part_id, m.itemset, CAST(coalesce(s.support, 0) AS BIGINT) AS support FROM missing m LEFT JOIN sets s ON s.part_id = m.part_id AND s.itemset = m.itemset",
        "dist_no_pruning": four,
        "dist_frame_engine": four,
        "rules_single_80": rules_sql(DOC6, "0.8", "single"),
        "rules_any_80": rules_sql(DOC6, "0.8"),
        "rules_strict_6pct": rules_sql(STAR6_3, "0.8", strict=True),
        "rules_strict_4pct": rules_sql(STAR4_3, "0.8", strict=True),
        "rules_no_hierarchy": f"SELECT * FROM ({rules_sql(STAR4_3, '0.8')}) WHERE NOT (antecedent LIKE '%cn=%' AND consequent LIKE '%cr=%') AND NOT (antecedent LIKE '%sn=%' AND consequent LIKE '%sr=%')",
        "rule_counts": f"SELECT CAST(len(string_split(antecedent, '|')) AS INT) AS antecedent_size, count(*) AS rules FROM ({rules_sql(itemsets_sql(DOC_SQL, DOC10, '0.12'), '0.8', strict=True)}) GROUP BY 1",
        "stats_numeric": stat("l_quantity") + " UNION ALL " + stat("l_linenumber"),
        "stats_outliers_zscore": zsql,
        "stats_outliers_iqr": iqr,
        "stats_series": "SELECT bucket, n, total, total - lag(total) OVER (ORDER BY bucket) AS change FROM (SELECT date_trunc('month', o_orderdate) AS bucket, count(*) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS total FROM orders GROUP BY 1)",
    }
    o |= {"order_cells": cells_sql(), "fi_advice": advice_sql()}
    o["dist_recounts_unbundled"] = o["dist_recounts"]
    o |= {f"fi_docprofile_{share_name(s)}": itemsets_sql(DOC_SQL, DOC10, decimal(s)) for s in DOC_SHARES}
    o |= {f"fi_star15_k3_{share_name(s)}": itemsets_sql(star_sql(STAR15), STAR15, decimal(s), 3) for s in STAR_SHARES}
    o |= {f"fi_star10_{share_name(s)}": at(decimal(s)) for s in ("10%", "6%", "4%", "1%", "0.5%")}
    o |= {f"dist_docprofile_P{p}_{share_name(s)}": itemsets_sql(DOC_SQL, DOC10, decimal(s)) for p in DOC_PARTS for s in PART_SHARES}
    o |= {f"dist_final_P{p}": four for p in (1, 2, 4, 6, 8, 10, 11, 16)}
    return o
