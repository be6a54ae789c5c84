"""Loaders of the given tables with declared schemas, and the views that the experiments mine."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.buckets import bucketize

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table with its declared schema: no inference, and a wrong file fails at the first read."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


STAR15 = ["rf", "ls", "ln", "dc", "tx", "os", "op", "oy", "ms", "cn", "cr", "sn", "sr", "pt", "pb"]
STAR10 = ["rf", "ls", "ln", "os", "op", "oy", "ms", "cr", "sr", "pt"]
DOC10 = ["source", "lang", "len", "q", "tx", "nl", "dig", "lic", "pipe", "has_at"]

#: Each attribute of the star: the dimension that has it, and its expression, alike in Spark and in standard SQL.
STAR_ATTRIBUTES = {
    "rf": (None, "l_returnflag"),
    "ls": (None, "l_linestatus"),
    "ln": (None, "l_linenumber"),
    "dc": (None, "CAST(round(100 * l_discount) AS int)"),
    "tx": (None, "CAST(round(100 * l_tax) AS int)"),
    "os": ("orders", "o_orderstatus"),
    "op": ("orders", "o_orderpriority"),
    "oy": ("orders", "year(o_orderdate)"),
    "ms": ("customer", "c_mktsegment"),
    "cn": ("cnation", "cn.n_name"),
    "cr": ("cregion", "cr.r_name"),
    "sn": ("snation", "sn.n_name"),
    "sr": ("sregion", "sr.r_name"),
    "pt": ("part", "p_type"),
    "pb": ("part", "p_brand"),
}

STAR_FROM = """lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
  JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
  JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
  JOIN part ON l_partkey = p_partkey"""

#: The fact's order for stable row numbers: these six columns are unique together.
ROW_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"]


def star_sql(attrs: list[str], more: str = "") -> str:
    """The star view as standard SQL, for oracles."""
    return f"SELECT {', '.join(f'{STAR_ATTRIBUTES[a][1]} AS {a}' for a in attrs)}{more} FROM {STAR_FROM}"


def star_view(spark: SparkSession, sf_dir: str, attrs: list[str]) -> DataFrame:
    """The star's rows with just these attributes; only the dimensions that they need are joined."""
    from ..olap.model import sales_star

    return sales_star(spark, sf_dir).coded_frame(attrs)


def star_counts(spark: SparkSession, sf_dir: str, attrs: list[str]) -> DataFrame:
    """The rows of ``star_view`` with equal ones put together, their number beside them."""
    from ..olap.model import sales_star

    return sales_star(spark, sf_dir).counted_frame(attrs)


def doc_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten categorical attributes of each document."""
    d, lab = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    yes = lambda c: F.when(c, "y").otherwise("n")
    return d.join(lab, "doc_id", "left").select(
        "doc_id",
        "source",
        "lang",
        bucketize(F.col("n_chars"), [200, 1000, 4000], ["xs", "s", "m", "l"]).alias("len"),
        F.coalesce(F.col("quality").cast("string"), F.lit("none")).alias("q"),
        F.coalesce(F.col("toxic").cast("string"), F.lit("none")).alias("tx"),
        yes(F.col("text").contains("\n")).alias("nl"),
        yes(F.col("text").rlike("[0-9]")).alias("dig"),
        yes(F.lower("text").contains("license")).alias("lic"),
        yes(F.col("text").contains("|")).alias("pipe"),
        yes(F.col("text").contains("@")).alias("has_at"),
    )


DOC_SQL = """SELECT d.doc_id, source, lang, CASE WHEN n_chars < 200 THEN 'xs' WHEN n_chars < 1000 THEN 's' WHEN n_chars < 4000 THEN 'm' ELSE 'l' END AS len,
  coalesce(CAST(quality AS VARCHAR), 'none') AS q, coalesce(CAST(toxic AS VARCHAR), 'none') AS tx,
  CASE WHEN contains(text, chr(10)) THEN 'y' ELSE 'n' END AS nl, CASE WHEN regexp_matches(text, '[0-9]') THEN 'y' ELSE 'n' END AS dig,
  CASE WHEN contains(lower(text), 'license') THEN 'y' ELSE 'n' END AS lic, CASE WHEN contains(text, '|') THEN 'y' ELSE 'n' END AS pipe,
  CASE WHEN contains(text, '@') THEN 'y' ELSE 'n' END AS has_at FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id"""
