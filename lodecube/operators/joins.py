"""Joins that Spark has no operator for, composed of those that it has."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def asof_join(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, order: list[str], strict: bool = True) -> DataFrame:
    """Each left row with the latest ``value`` of the right rows of its key before its ``ts`` (or at it, if not strict).

    Both sides are stacked and sorted once per key; a running last-non-null carries the value forward. One shuffle, no
    row meets more than its neighbours. ``order`` breaks ties of the right side.
    """
    side = F.lit(0 if strict else 1)
    l = left.select(*left.columns, side.alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_value"))  # noqa: E741
    r = right.select(*[F.col(c) if c in (key, ts, *order) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.lit(1 - (0 if strict else 1)).alias("_side"), F.col(value).alias("_value"))
    w = Window.partitionBy(key).orderBy(ts, "_side", *order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    tagged = l.withColumn("_mine", F.lit(True)).unionByName(r.withColumn("_mine", F.lit(False)))
    return tagged.withColumn(f"asof_{value}", F.last("_value", ignorenulls=True).over(w)).filter("_mine").drop("_side", "_value", "_mine")


def band_join(left: DataFrame, right: DataFrame, left_value: str, right_value: str, reach: float, more: Column | None = None) -> DataFrame:
    """Pairs whose values differ by at most ``reach``: values are cut into bands of that width and meet in equal or
    neighbouring bands only, so the join is by equality."""
    a = left.withColumn("_band", F.floor(F.col(left_value) / reach))
    b = right.withColumn("_near", F.explode(F.array(*[F.floor(F.col(right_value) / reach) + i for i in (-1, 0, 1)])))
    close = F.abs(F.col(left_value) - F.col(right_value)) <= reach
    return a.join(b, (F.col("_band") == F.col("_near")) & (close if more is None else close & more)).drop("_band", "_near")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int, salt_by: str) -> DataFrame:
    """Equality join where few keys hold most of ``big``: its rows are dealt over ``salts`` copies of ``small``."""
    a = big.withColumn("_salt", F.pmod(F.xxhash64(salt_by), F.lit(salts)))
    b = small.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return a.join(b, [key, "_salt"]).drop("_salt")
