"""Measures of the experiments: counts, times, speed-up, effort, exactness."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .miner import prepare, search
from .spec import MiningSpec


def count_itemsets(itemsets: DataFrame) -> DataFrame:
    return itemsets.groupBy("size").agg(F.count("*").alias("itemsets"))


def relative_support(itemsets: DataFrame, n_rows: int) -> DataFrame:
    return itemsets.withColumn("rel_support", F.round(F.col("support") / F.lit(n_rows), 9))


def timed(run: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a run that is carried out in full."""
    began = time.perf_counter()
    rows = run().count()
    return time.perf_counter() - began, rows


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Of runs with N parts against the one with 1."""
    return {n: seconds[1] / s for n, s in sorted(seconds.items())}


def ratio_to_ideal(seconds: dict[int, float]) -> dict[int, float]:
    """Times the ideal run time T(1) / N."""
    return {n: s * n / seconds[1] for n, s in sorted(seconds.items())}


def ideal_runtime(one: float, parts: int) -> float:
    return one / parts


def cells_read(df: DataFrame, attrs: list[str], min_support: str | int, order: str, max_size: int | None = None) -> DataFrame:
    """(level, rows, cells): rows of expanded prefixes, and those times the attributes still to be looked at.

    This is what the order of attributes is meant to lower; it doesn't depend on the machine.
    """
    spec = MiningSpec(tuple(attrs), min_support, max_size, order)
    p = prepare(df, spec)
    found = search(p, "auto")
    # a prefix of support s whose last attribute is the i-th reads s rows of each later attribute
    place = F.shiftright(F.element_at("prefix", -1), 32)
    later = F.lit(len(attrs) - 1) - place
    deeper = F.size("prefix") < spec.deepest
    top = df.sparkSession.createDataFrame([(0, p.n_rows, p.n_rows * len(attrs))], "level int, rows bigint, cells bigint")
    levels = found.filter(deeper).groupBy(F.size("prefix").alias("level")).agg(F.sum("support").alias("rows"), F.sum(F.col("support") * later).cast("bigint").alias("cells"))
    return top.unionByName(levels)


def exactness(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row (found, true, common, precision, recall); equal means itemset and support."""
    keys = ["itemset", "support"]
    a, b = found.select(*keys), truth.select(*keys)
    both = a.withColumn("f", F.lit(1)).join(b.withColumn("t", F.lit(1)), keys, "full")
    n = both.agg(F.count("f").alias("found"), F.count("t").alias("true"), F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("common"))
    return n.withColumn("precision", F.try_divide("common", "found")).withColumn("recall", F.try_divide("common", "true"))


def part_bytes(path: str, spark) -> DataFrame:
    """(part_id, files, bytes) of a table written by ``partitionBy('part_id')``, from the file listing alone."""
    files = spark.read.parquet(path).select("part_id", "_metadata.file_path", "_metadata.file_size").distinct()
    return files.groupBy("part_id").agg(F.count("*").alias("files"), F.sum("file_size").alias("bytes"))


def inflate(df: DataFrame, factor: int) -> DataFrame:
    """Every row ``factor`` times, with the number of its copy; no shuffle."""
    return df.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))))
