"""The entry points: frequent itemsets of a table, whole or restricted."""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.workspace import materialize, spread, written
from . import buc_local
from .buc_frame import mine_frame
from .buc_local import mine_blocks, mine_by_first_item, mine_packed, mine_parts
from .encode import decode_itemsets, encode_items, number_items, pack_widths, unpack
from .items import escape, item_counts, order_attributes, order_statistics
from .spec import MiningSpec, threshold

ENGINES = ("auto", "frame", "local", "by_first_item", "by_block")


@dataclass
class Prepared:
    """A table ready for the search: its coded rows and what is needed to read them."""

    spec: MiningSpec
    n_rows: int
    minimum: int
    order: list[int]
    dictionary: DataFrame
    dictionary_rows: int
    rows: DataFrame
    row_count: int
    widths: list[int] | None = None  # of packed rows
    counters: dict = field(default_factory=dict)

    def item_rows(self) -> DataFrame:
        """The rows as arrays of items, however they are kept."""
        return unpack(self.rows, self.widths) if self.widths else self.rows


def prepare(df: DataFrame, spec: MiningSpec, require: list[str] = (), forbid: list[str] = (), weight: str | None = None, whole: bool = False) -> Prepared:
    """First scan, threshold, order, dictionary of frequent items, coded and combined rows.

    ``whole``: more rows than a task takes are left as they are if they can be packed, and are coded when they are read.
    """
    if weight in spec.attrs:
        raise ValueError(f"{weight} is an attribute and can't be the weight too")
    df = df.select(*spec.attrs, *([weight] if weight else []))
    df = df if written(df) else materialize(spread(df), "attributes")  # joins that bring attributes are run once
    counts = materialize(item_counts(df, spec, weight=weight), "items")
    total = counts.filter("attr = -1").first()
    n_rows = total["support"] if total else 0
    minimum = threshold(spec.min_support, n_rows)
    frequent = counts.filter((F.col("attr") >= 0) & (F.col("support") >= minimum))
    if forbid:
        frequent = frequent.filter(~F.concat(_attr_name(spec), F.lit("="), escape(F.col("value"))).isin(list(forbid)))
    weights = frequent.groupBy("attr").agg(F.sum("support").alias("support")).collect() if spec.order == "auto" else None
    order = order_attributes(spec, order_statistics(counts).collect(), weights)
    dictionary = materialize(number_items(frequent.select("attr", "value"), order), "dictionary")
    n_items = dictionary.count()
    widths = pack_widths(dictionary, order)
    if whole and widths and n_rows > buc_local.TASK_ROWS and (many := df.count()) > buc_local.TASK_ROWS:
        rows = encode_items(df, spec, order, dictionary, n_items, widths=widths, weight=weight, combine=False)
        return Prepared(spec, n_rows, minimum, order, dictionary, n_items, rows, many, widths)
    rows = materialize(encode_items(df, spec, order, dictionary, n_items, widths=widths, weight=weight), "rows")
    return Prepared(spec, n_rows, minimum, order, dictionary, n_items, rows, rows.count(), widths)


def _attr_name(spec: MiningSpec) -> Column:
    return F.element_at(F.create_map(*[c for i, a in enumerate(spec.attrs) for c in (F.lit(i), F.lit(a))]), F.col("attr"))


def search(p: Prepared, engine: str = "auto") -> DataFrame:
    """(part_id, prefix, support) by one of the physical forms; all give the same rows."""
    if engine not in ENGINES:
        raise ValueError(f"no such engine: {engine}")
    if engine == "auto":  # inside tasks while a group of rows surely fits one
        engine = "by_first_item" if p.row_count <= buc_local.TASK_ROWS else "by_block" if p.widths else "frame"
    columns, deepest = len(p.spec.attrs), p.spec.deepest
    if engine == "by_block" and p.widths:
        return mine_blocks(p.rows, p.minimum, p.n_rows, p.widths, deepest)
    if engine == "by_first_item" and p.widths:
        return mine_packed(p.rows, {0: p.minimum}, p.widths, deepest)
    if engine == "by_first_item":
        return mine_by_first_item(p.rows, {0: p.minimum}, columns, deepest)
    rows = p.item_rows()
    if engine == "local":
        return mine_parts(rows, {0: p.minimum}, columns, deepest)
    minima = rows.sparkSession.createDataFrame([(0, p.minimum)], "part_id int, local_min bigint")
    return mine_frame(rows, minima, deepest, p.counters)


def mine_itemsets(
    df: DataFrame,
    attrs: list[str],
    min_support: str | int | Fraction,
    *,
    max_size: int | None = None,
    order: str = "cardinality",
    engine: str = "auto",
    where: Column | str | None = None,
    require: list[str] = (),
    forbid: list[str] = (),
    null_as_item: bool = False,
    weight: str | None = None,
) -> DataFrame:
    """All itemsets (itemset, size, support) of ``attrs`` that at least ``min_support`` of the rows have.

    ``min_support`` is an exact share as text (``'6%'``, ``'0.06'``) or a row count; 1 gives the whole cube. ``where``
    restricts rows, and support is then relative to those. ``require`` keeps itemsets with these items (``attr=value``),
    ``forbid`` drops items before the search. Nulls are no items unless ``null_as_item``. An empty table has no itemsets.
    ``weight`` names a column of whole numbers from 1: a row stands for so many equal rows.
    """
    spec = MiningSpec(tuple(attrs), min_support, max_size, order, null_as_item)
    p = prepare(df.filter(where) if where is not None else df, spec, require, forbid, weight, whole=engine in ("auto", "by_block"))
    found = decode_itemsets(search(p, engine).drop("part_id"), spec, p.dictionary, p.dictionary_rows)
    for item in require:
        found = found.filter(F.array_contains(F.split("itemset", r"(?<!\\)\|"), item))
    return found.select("itemset", "size", "support")
