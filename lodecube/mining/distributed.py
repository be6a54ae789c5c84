"""Mining by parts: local searches, exact consolidation, and recounts of what single parts could not report.

An itemset that is frequent in the whole is frequent in some part, so the union of local results holds every global
one. A part that didn't report an itemset has fewer rows of it than its local minimum; that bounds what the itemset
can reach, and only itemsets that can still reach the threshold are counted anew in just the parts that were silent.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workspace import materialize, spread, written
from . import buc_local
from .buc_frame import mine_frame
from .buc_local import count_packed, mine_by_first_item, mine_packed, mine_parts
from .encode import decode_itemsets, encode_items, number_items, pack_widths, packed_prefix, unpack
from .items import item_counts, order_attributes, order_statistics
from .spec import MiningSpec, local_threshold, threshold


def split_round_robin(df: DataFrame, parts: int, order_by: list[str] | None = None, key: list[str] | None = None, keep: list[str] | None = None) -> DataFrame:
    """``df`` with ``part_id``: exactly equal parts by position in ``order_by``, or nearly equal ones by a hash of ``key``.

    ``keep``: the columns that are used later; the others that only order rows aren't written.

    Positions need one global order: rows are range-partitioned and sorted, partitions are counted (a few rows reach
    the driver), and a row's position is its partition's start plus its place. The hash needs no shuffle at all.
    """
    if key:
        return df.withColumn("part_id", F.pmod(F.xxhash64(*key), F.lit(parts)).cast("int"))
    ordered = materialize(df.repartitionByRange(*order_by).sortWithinPartitions(*order_by).select(*(keep or df.columns), F.monotonically_increasing_id().alias("_at")), "ordered")
    block = F.shiftright("_at", 33)
    sizes = sorted(ordered.groupBy(block.alias("b")).count().collect())
    starts, total = {}, 0
    for b, n in sizes:
        starts[b], total = total, total + n
    if not starts:
        return df.withColumn("part_id", F.lit(0))
    start = F.element_at(F.create_map(*[F.lit(x) for kv in starts.items() for x in kv]), block)
    return ordered.withColumn("part_id", F.pmod(start + F.col("_at").bitwiseAND(F.lit((1 << 33) - 1)), F.lit(parts)).cast("int")).drop("_at")


def part_table(df: DataFrame, min_support: str | int | Fraction, parts: list[int] | None = None) -> DataFrame:
    """parts(part_id, n, local_min) of ``df(part_id, ...)``; a part without rows has local_min 1."""
    return _thresholds(df.groupBy("part_id").agg(F.count("*").alias("n")), min_support, parts)


def _thresholds(counted: DataFrame, min_support: str | int | Fraction, parts: list[int] | None) -> DataFrame:
    df, sizes = counted, {r["part_id"]: r["n"] for r in counted.collect()}  # one row for each part
    for p in parts or []:
        sizes.setdefault(p, 0)
    total = sum(sizes.values())
    g = threshold(min_support, total)
    rows = [(p, n, local_threshold(g, n, total)) for p, n in sorted(sizes.items())]
    return df.sparkSession.createDataFrame(rows, "part_id int, n bigint, local_min bigint")


@dataclass
class PartedTable:
    """A table in parts with everything that the phases share."""

    spec: MiningSpec
    parts: DataFrame
    minima: dict[int, int]
    minimum: int
    n_rows: int
    dictionary: DataFrame
    dictionary_rows: int
    rows: DataFrame
    widths: list[int] | None = None  # of packed rows
    report: dict = field(default_factory=dict)

    def item_rows(self) -> DataFrame:
        return unpack(self.rows, self.widths) if self.widths else self.rows


def prepare_parts(df: DataFrame, spec: MiningSpec, parts: list[int] | None = None) -> PartedTable:
    """Count items in each part; items that are frequent in some part make the dictionary.

    The attributes are written once, so whatever joins brought them are run once; the scan of items also counts the parts.
    """
    df = df.select("part_id", *spec.attrs)
    df = df if written(df) else materialize(spread(df), "attributes")
    counts = materialize(item_counts(df, spec, "part_id"), "items")
    table = _thresholds(counts.filter("attr = -1").select("part_id", F.col("support").alias("n")), spec.min_support, parts)
    sizes = table.collect()
    n_rows = sum(r["n"] for r in sizes)
    some = counts.filter("attr >= 0").join(F.broadcast(table), "part_id").filter("support >= local_min").select("attr", "value").distinct()
    totals = counts.groupBy("attr", "value").agg(F.sum("support").alias("support"))
    order = order_attributes(spec, order_statistics(totals).collect(), totals.filter("attr >= 0").groupBy("attr").agg(F.sum("support").alias("support")).collect() if spec.order == "auto" else None)
    dictionary = materialize(number_items(some, order), "dictionary")
    n = dictionary.count()
    widths = pack_widths(dictionary, order)
    rows = materialize(encode_items(df, spec, order, dictionary, n, "part_id", widths), "rows")
    return PartedTable(spec, table, {r["part_id"]: r["local_min"] for r in sizes}, threshold(spec.min_support, n_rows), n_rows, dictionary, n, rows, widths)


def fitting_engine(t: PartedTable, task_rows: int | None = None) -> str:
    """``local`` while the largest part's distinct rows are few, ``by_first_item`` while its groups fit a task, else ``frame``."""
    task_rows = task_rows or buc_local.TASK_ROWS
    most = t.rows.groupBy("part_id").count().agg(F.max("count")).first()[0] or 0
    if 8 * most <= task_rows:
        return "local"
    if most > task_rows:  # a whole part doesn't fit; its groups may
        most = t.item_rows().select("part_id", F.explode("items").alias("first")).groupBy("part_id", "first").count().agg(F.max("count")).first()[0] or 0
    return "by_first_item" if most <= task_rows else "frame"


def mine_local(t: PartedTable, engine: str = "auto") -> DataFrame:
    """local_counts (part_id, prefix, support): each part's own frequent itemsets."""
    if engine not in ("auto", "frame", "local", "by_first_item"):
        raise ValueError(f"no such engine: {engine}")
    columns, deepest = len(t.spec.attrs), t.spec.deepest
    engine = fitting_engine(t) if engine == "auto" else engine
    if engine == "by_first_item" and t.widths:
        return mine_packed(t.rows, t.minima, t.widths, deepest)
    if engine == "frame":
        return mine_frame(t.item_rows(), t.parts.select("part_id", "local_min"), deepest)
    run = mine_by_first_item if engine == "by_first_item" else mine_parts
    return run(t.item_rows(), t.minima, columns, deepest)


def consolidate(local: DataFrame, parts: DataFrame) -> DataFrame:
    """Candidates (prefix, known_support, parts_seen, seen_bound): the union of local results, summed."""
    bound = F.least(F.col("local_min") - 1, F.col("n"))
    return (
        local.join(F.broadcast(parts.withColumn("bound", bound)), "part_id")
        .groupBy("prefix")
        .agg(F.sum("support").alias("known_support"), F.count("*").cast("int").alias("parts_seen"), F.sum("bound").alias("seen_bound"))
    )


def classify(candidates: DataFrame, parts: DataFrame, minimum: int, prune: bool = True) -> DataFrame:
    """Candidates with upper_bound and outcome.

    ``complete``: every part with rows reported it. ``frequent_inexact``: known rows suffice, counts are missing.
    ``reachable``: silent parts could still lift it to the threshold. ``unreachable``: they can't. Without ``prune``
    unreachable ones pass as reachable.
    """
    total = parts.agg(F.sum(F.least(F.col("local_min") - 1, F.col("n"))).alias("b"), F.count("*").alias("p")).first()
    upper = F.col("known_support") + F.lit(total["b"] or 0) - F.col("seen_bound")
    return candidates.withColumn("upper_bound", upper).withColumn(
        "outcome",
        F.when(F.col("parts_seen") == total["p"], "complete")
        .when(F.col("known_support") >= minimum, "frequent_inexact")
        .when((upper >= minimum) | F.lit(not prune), "reachable")
        .otherwise("unreachable"),
    )


def missing_pairs(classified: DataFrame, parts: DataFrame, local: DataFrame) -> DataFrame:
    """(part_id, prefix) still to be counted: undecided or inexact candidates in the parts that were silent.

    The parts are a broadcast table of a few rows, so each candidate fans out to them and those known go again.
    """
    open_ = classified.filter(F.col("outcome").isin("frequent_inexact", "reachable")).select("prefix")
    return open_.join(F.broadcast(parts.select("part_id"))).join(local.select("part_id", "prefix"), ["part_id", "prefix"], "left_anti")


def recount(rows: DataFrame, missing: DataFrame, deepest: int, *, bundle: bool = True, restrict: bool = True, report: dict | None = None, widths: list[int] | None = None) -> DataFrame:
    """(part_id, prefix, support) of every missing pair, 0 where no row has it.

    ``bundle``: pairs of a part share the rows of their common beginnings, so each node of the trie of missing itemsets
    is expanded once; without it each pair is counted on its own. ``restrict``: rows keep only items that occur in some
    missing itemset of their part. ``widths``: rows are packed, and with ``bundle`` tasks count in those that they read.
    """
    wanted = materialize(missing, "missing")
    if widths and not bundle:
        rows = unpack(rows, widths)
    if restrict and not (widths and bundle):
        needed = wanted.select("part_id", F.explode("prefix").alias("item")).groupBy("part_id").agg(F.collect_set("item").alias("needed"))
        rows = rows.join(needed, "part_id").select("part_id", F.array_intersect("items", "needed").alias("items"), "w").groupBy("part_id", "items").agg(F.sum("w").alias("w"))
    if not bundle:
        # a pair meets the part's rows directly; only for comparison, as its cost is pairs times rows
        found = wanted.join(rows, "part_id").filter(F.size(F.array_intersect("prefix", "items")) == F.size("prefix")).groupBy("part_id", "prefix").agg(F.sum("w").alias("support"))
        return wanted.join(found, ["part_id", "prefix"], "left").select("part_id", "prefix", F.coalesce("support", F.lit(0)).cast("bigint").alias("support"))
    nodes = materialize(wanted.select("part_id", F.explode(F.transform(F.sequence(F.lit(1), F.size("prefix")), lambda k: F.slice("prefix", F.lit(1), k))).alias("prefix")).distinct(), "trie")
    if report is not None:
        report["trie_nodes"] = nodes.count()
        report["items_in_missing"] = wanted.agg(F.coalesce(F.sum(F.size("prefix")), F.lit(0))).first()[0]
    if widths:
        counts = count_packed(rows, wanted.select("part_id", packed_prefix(F.col("prefix"), widths).alias("packed")), widths, restrict)
        return unpack(counts.withColumnRenamed("support", "w"), widths).select("part_id", F.col("items").alias("prefix"), F.col("w").alias("support"))
    state = rows.select("part_id", F.array().cast("array<bigint>").alias("prefix"), F.col("items").alias("suffix"), "w")
    counted = []
    for level in range(1, deepest + 1):
        here = nodes.filter(F.size("prefix") == level)
        step = (
            state.select("part_id", "prefix", "suffix", "w", F.posexplode("suffix").alias("at", "item"))
            .select("part_id", F.concat("prefix", F.array("item")).alias("prefix"), F.slice("suffix", F.col("at") + 2, F.size("suffix")).alias("suffix"), "w")
            .join(here, ["part_id", "prefix"], "left_semi")
            .groupBy("part_id", "prefix", "suffix")
            .agg(F.sum("w").alias("w"))
        )
        step = materialize(step, "recount")
        counted.append(step.groupBy("part_id", "prefix").agg(F.sum("w").alias("support")))
        if level == deepest or not step.limit(1).count():
            break
        state = step.filter(F.size("suffix") > 0)
    found = reduce(DataFrame.unionByName, counted)
    return wanted.join(found, ["part_id", "prefix"], "left").select("part_id", "prefix", F.coalesce("support", F.lit(0)).cast("bigint").alias("support"))


@dataclass
class Phases:
    """All intermediate results of a run by parts."""

    table: PartedTable
    local: DataFrame
    candidates: DataFrame
    missing: DataFrame
    recounts: DataFrame
    final: DataFrame
    report: dict


def run_phases(df: DataFrame, attrs: list[str], min_support: str | int, *, max_size: int | None = None, engine: str = "auto", bundle: bool = True, restrict: bool = True, prune: bool = True, parts: list[int] | None = None, order: str = "cardinality") -> Phases:
    """``df(part_id, attributes)`` through all phases; the report has machine-independent counts of their effort."""
    spec = MiningSpec(tuple(attrs), min_support, max_size, order)
    t = prepare_parts(df, spec, parts)
    local = materialize(mine_local(t, engine), "local")
    candidates = materialize(classify(consolidate(local, t.parts), t.parts, t.minimum, prune), "candidates")
    missing = materialize(missing_pairs(candidates, t.parts, local), "missing")
    report = {"local_sets": local.count(), "candidates": candidates.count(), "missing_pairs": missing.count()}
    report |= {r["outcome"]: r["count"] for r in candidates.groupBy("outcome").count().collect()}
    recounts = materialize(recount(t.rows, missing, spec.deepest, bundle=bundle, restrict=restrict, report=report, widths=t.widths), "recounts")
    known = local.join(candidates.filter("outcome != 'unreachable'").select("prefix"), "prefix", "left_semi").select("prefix", "support")
    final = known.unionByName(recounts.select("prefix", "support")).groupBy("prefix").agg(F.sum("support").alias("support")).filter(F.col("support") >= t.minimum)
    final = materialize(final, "final")
    report["final"] = final.count()
    return Phases(t, local, candidates, missing, recounts, final, report)


def readable(t: PartedTable, found: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    return decode_itemsets(found, t.spec, t.dictionary, t.dictionary_rows, keep)


def mine_distributed(df: DataFrame, attrs: list[str], min_support: str | int, **options) -> DataFrame:
    """(itemset, size, support), exactly those of an undivided search, from ``df(part_id, attributes)``."""
    p = run_phases(df, attrs, min_support, **options)
    return readable(p.table, p.final).select("itemset", "size", "support")
