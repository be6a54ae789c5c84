"""The support-pruned cube search as a loop of DataFrame levels: no Python on the executors, everything spills.

A row of level k is a frequent k-itemset (prefix), the items that its rows still have behind it (suffix), and their
weight. One step extends every prefix by every item of its suffix, combines equal (prefix, suffix) pairs before the
shuffle, and keeps prefixes whose weights reach the threshold. Hot prefixes are spread because suffixes are part of the
shuffle key; supports are then a second, map-side combined sum over a few rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workspace import materialize


def _extend(state: DataFrame) -> DataFrame:
    return state.select("part_id", "prefix", "suffix", "w", F.posexplode("suffix").alias("at", "item")).select(
        "part_id", F.concat("prefix", F.array("item")).alias("prefix"), F.slice("suffix", F.col("at") + 2, F.size("suffix")).alias("suffix"), "w"
    )


def mine_frame(rows: DataFrame, minima: DataFrame, deepest: int, counters: dict | None = None) -> DataFrame:
    """(part_id, prefix, support) of all itemsets that reach their part's minimum.

    ``rows(part_id, items, w)``, ``minima(part_id, local_min)``: a row for each part, broadcast. ``counters`` gets the
    rows that each level read.
    """
    minima = F.broadcast(minima)
    state = rows.select("part_id", F.array().cast("array<bigint>").alias("prefix"), F.col("items").alias("suffix"), "w")
    levels = []
    for level in range(1, deepest + 1):
        if level == deepest:  # nothing follows: suffixes needn't be kept
            grouped = _extend(state).groupBy("part_id", "prefix").agg(F.sum("w").alias("support"))
            levels.append(materialize(grouped.join(minima, "part_id").filter("support >= local_min").select("part_id", "prefix", "support"), "level"))
            break
        grouped = materialize(_extend(state).groupBy("part_id", "prefix", "suffix").agg(F.sum("w").alias("w")), "level")
        support = grouped.groupBy("part_id", "prefix").agg(F.sum("w").alias("support"))
        kept = materialize(support.join(minima, "part_id").filter("support >= local_min").select("part_id", "prefix", "support"), "frequent")
        n = kept.count()
        if counters is not None:
            counters[level] = {"rows": grouped.count(), "itemsets": n}
        if not n:
            break
        levels.append(kept)
        state = grouped.filter(F.size("suffix") > 0).join(kept.select("part_id", "prefix"), ["part_id", "prefix"])
    empty = rows.select("part_id", F.col("items").alias("prefix"), F.col("w").alias("support")).limit(0)
    return reduce(DataFrame.unionByName, levels) if levels else empty
