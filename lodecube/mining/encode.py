"""Rows as arrays of packed item numbers, and itemsets back as text."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .items import escape, value_text
from .spec import MiningSpec

#: Dictionaries up to this many items are broadcast. With a relative threshold s an attribute has at most 1/s of them.
BROADCAST_ITEMS = 1_000_000
SHIFT = 32


def small(table: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(table) if rows <= BROADCAST_ITEMS else table


def pack_widths(dictionary: DataFrame, order: list[int]) -> list[int] | None:
    """Bits for each place of the mining order, or None if a row's codes don't fit one 64-bit number."""
    sizes = {r["attr"]: r["count"] for r in dictionary.groupBy("attr").count().collect()}  # one row for each attribute
    widths = [sizes.get(a, 0).bit_length() for a in order]
    return widths if 0 < sum(widths) <= 62 else None


def shifts(widths: list[int]) -> list[int]:
    """Where each place's code begins; later places stand lower, so a row's rest is a bit mask away."""
    return [sum(widths[k + 1 :]) for k in range(len(widths))]


def unpack(rows: DataFrame, widths: list[int]) -> DataFrame:
    """Packed rows as arrays of items."""
    code = [F.shiftright("packed", s).bitwiseAND(F.lit((1 << w) - 1)) for w, s in zip(widths, shifts(widths), strict=True)]
    items = F.array(*[F.when(c > 0, c + (k << SHIFT)) for k, c in enumerate(code)])
    return rows.select("part_id", F.array_compact(items).alias("items"), "w")


def packed_prefix(prefix: Column, widths: list[int]) -> Column:
    """An itemset's number: its items' codes in their places, as in a packed row that has no others."""
    at = F.array(*[F.lit(s) for s in shifts(widths)])
    code = lambda item: item.bitwiseAND(F.lit((1 << SHIFT) - 1))
    return F.aggregate(prefix, F.lit(0).cast("bigint"), lambda sum_, item: sum_ + F.call_function("shiftleft", code(item), F.element_at(at, (F.shiftright(item, SHIFT) + 1).cast("int"))))


def number_items(items: DataFrame, order: list[int]) -> DataFrame:
    """``items(attr, value)`` with ``item``: the attribute's place in mining order, then the value's number in it."""
    place = F.create_map(*[c for k, a in enumerate(order) for c in (F.lit(a), F.lit(k))])
    code = F.row_number().over(Window.partitionBy("attr").orderBy("value"))
    return items.select("attr", "value", (F.shiftleft(F.element_at(place, F.col("attr")).cast("long"), SHIFT) + code).alias("item"))


def encode_items(df: DataFrame, spec: MiningSpec, order: list[int], dictionary: DataFrame, dictionary_rows: int, part_col: str | None = None, widths: list[int] | None = None, weight: str | None = None, combine: bool = True) -> DataFrame:
    """(part_id, items, w): each row's frequent items in mining order; equal rows are one row of weight w.

    Items that aren't in the dictionary are dropped from rows, which can't change any frequent itemset. With ``widths``
    (bits for each place of the mining order) a row is (part_id, packed, w): all codes in one number, 0 for no item. A row
    of ``df`` counts once, or as often as its column ``weight`` says. Without ``combine`` packed rows stay as many as
    they are, so nothing is shuffled.
    """
    part = F.col(part_col) if part_col else F.lit(0)
    one_row = F.col(weight).cast("bigint") if weight else F.lit(1).cast("bigint")
    coded = df.select(part.cast("int").alias("part_id"), one_row.alias("w"), *[value_text(a, spec.null_as_item).alias(f"v{i}") for i, a in enumerate(spec.attrs)])
    for i in range(len(spec.attrs)):
        one = dictionary.filter(F.col("attr") == i).select(F.col("value").alias(f"v{i}"), F.col("item").alias(f"i{i}"))
        coded = coded.join(small(one, dictionary_rows), f"v{i}", "left").drop(f"v{i}")
    if widths:
        code = [F.coalesce(F.col(f"i{i}").bitwiseAND(F.lit((1 << SHIFT) - 1)), F.lit(0)) for i in order]
        packed = reduce(lambda a, b: a.bitwiseOR(b), [F.shiftleft(c, s) for c, s in zip(code, shifts(widths), strict=True)])
        rows = coded.select("part_id", packed.alias("packed"), "w")
        return rows.groupBy("part_id", "packed").agg(F.sum("w").alias("w")) if combine else rows
    return coded.select("part_id", F.array_compact(F.array(*[f"i{i}" for i in order])).alias("items"), "w").groupBy("part_id", "items").agg(F.sum("w").alias("w"))


def decode_itemsets(found: DataFrame, spec: MiningSpec, dictionary: DataFrame, dictionary_rows: int, keep: tuple[str, ...] = ()) -> DataFrame:
    """``found(prefix, ...)`` with itemset (``attr=value`` in the user's order, joined by ``|``) and size; keys ``keep`` stay."""
    names = F.create_map(*[c for i, a in enumerate(spec.attrs) for c in (F.lit(i), F.lit(a))])
    texts = dictionary.select("item", F.struct("attr", F.concat(F.element_at(names, F.col("attr")), F.lit("="), escape(F.col("value"))).alias("text")).alias("t"))
    others = [c for c in found.columns if c not in ("prefix", *keep)]
    return (
        found.select(*keep, "prefix", *others, F.explode("prefix").alias("item"))
        .join(small(texts, dictionary_rows), "item")
        .groupBy(*keep, "prefix")
        .agg(*[F.first(c).alias(c) for c in others], F.sort_array(F.collect_list("t")).alias("t"))
        .select(*keep, F.array_join(F.transform("t", lambda t: t["text"]), "|").alias("itemset"), F.size("prefix").alias("size"), *others)
    )
