"""Single items: their counts in one pass, the frequent ones, and the order of attributes that they suggest."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .spec import MiningSpec

NULL_ITEM = "\0null"  # what stands for a null that is an item, until it is written as \\N


def value_text(attr: str, null_as_item: bool = False) -> Column:
    """An attribute's value as plain text; null stays null unless it is an item itself."""
    text = F.col(attr).cast("string")
    return F.coalesce(text, F.lit(NULL_ITEM)) if null_as_item else text


def escape(text: Column) -> Column:
    """Text for itemset keys, with ``\\``, ``|`` and ``=`` escaped; done for distinct values, never for rows."""
    return F.when(text == NULL_ITEM, F.lit("\\N")).otherwise(F.regexp_replace(text, r"([\\|=])", r"\\$1"))


def item_counts(df: DataFrame, spec: MiningSpec, part_col: str | None = None, weight: str | None = None) -> DataFrame:
    """(part_id,) attr, value, support of every item of every attribute, and one row with attr -1 for all rows.

    One scan of the attributes; rows fan out to n + 1 items, which are counted before the shuffle. A row counts once, or
    as often as its column ``weight`` says.
    """
    keys = [part_col] if part_col else []
    items = [F.struct(F.lit(i).alias("attr"), value_text(a, spec.null_as_item).alias("value")) for i, a in enumerate(spec.attrs)]
    every = F.struct(F.lit(-1).alias("attr"), F.lit("").alias("value"))
    rows = [F.col(weight).alias("_weight")] if weight else []
    support = F.sum("_weight") if weight else F.count("*")
    return df.select(*keys, *rows, F.explode(F.array(every, *items)).alias("item")).filter("item.value is not null").groupBy(*keys, "item.attr", "item.value").agg(support.alias("support"))


def order_statistics(counts: DataFrame) -> DataFrame:
    """Per attribute: distinct values and the sum of squared shares (1: one value has all rows)."""
    n = F.col("support").cast("double")
    return counts.filter("attr >= 0").groupBy("attr").agg(F.count("*").alias("distinct_values"), (F.sum(n * n) / (F.sum(n) * F.sum(n))).alias("skew"))


def order_attributes(spec: MiningSpec, statistics: list, frequent: list | None = None) -> list[int]:
    """Positions of the attributes in mining order.

    ``cardinality``: most distinct values first, so that early branches are thin. ``skew``: the most even distribution
    first, which many rare values beside a few frequent ones don't mislead. ``auto``: of these and their opposites the
    order whose frequent items have the fewest rows times later attributes.
    """
    by = {r["attr"]: r for r in statistics}
    n = range(len(spec.attrs))
    distinct = lambda i: by[i]["distinct_values"] if i in by else 0
    skew = lambda i: by[i]["skew"] if i in by else 1.0
    orders = {
        "given": list(n),
        "cardinality": sorted(n, key=lambda i: (-distinct(i), i)),
        "ascending": sorted(n, key=lambda i: (distinct(i), i)),
        "skew": sorted(n, key=lambda i: (round(skew(i), 12), i)),
    }
    if spec.order != "auto":
        return orders[spec.order]
    rows = {}
    for r in frequent or []:
        rows[r["attr"]] = rows.get(r["attr"], 0) + r["support"]
    cost = lambda order: sum(rows.get(a, 0) * (len(order) - 1 - k) for k, a in enumerate(order))
    return min(orders.values(), key=cost)
