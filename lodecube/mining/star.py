"""Mining over the facts and dimensions of a star, advice on parameters, and a table function for SQL."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..olap.model import StarModel
from .buc_local import TASK_ROWS, search
from .miner import mine_itemsets
from .spec import threshold


def mine_star(model: StarModel, attrs: list[str], min_support: str | int, *, where: Column | str | None = None, where_attrs: list[str] = (), **options) -> DataFrame:
    """Itemsets over attributes of the fact and its dimensions; only dimensions that ``attrs`` or ``where`` need are joined."""
    more = [a for a in where_attrs if a not in attrs]
    df = model.frame([*attrs, *more])
    return mine_itemsets(df.filter(where) if where is not None else df, attrs, min_support, **options)


def dependencies(df: DataFrame, attrs: list[str]) -> list[tuple[str, str]]:
    """Pairs (finer, coarser) where each value of the finer attribute goes with one value of the coarser.

    One aggregate over the table per attribute: distinct counts of the others within its values, of which only the
    largest is kept. Keys aren't hierarchies: a finer attribute that is unique has no place here.
    """
    found = []
    n = df.count()
    for a in attrs:
        others = [b for b in attrs if b != a]
        per = df.filter(F.col(a).isNotNull()).groupBy(a).agg(*[(F.min(b).eqNullSafe(F.max(b))).alias(b) for b in others])
        row = per.agg(F.count("*").alias("_n"), *[F.min(F.col(b).cast("int")).alias(b) for b in others]).first()
        if 1 < row["_n"] < n:
            found += [(a, b) for b in others if row[b] == 1 and df.select(b).distinct().limit(2).count() > 1]
    return found


def suggest_parameters(df: DataFrame, attrs: list[str], *, shares: tuple[str, ...] = ("20%", "10%", "5%", "2%"), aim: tuple[int, int] = (50, 5_000)) -> DataFrame:
    """Advice (attributes, support, predicted_itemsets, confidence, note), counted on all rows; results never depend on it.

    Attributes that are coarser levels of another, or have one value, say nothing new and are left out. A share is
    advised if the number of itemsets, of any size, lies within ``aim``. The lowest share is mined, the others are
    counted from its itemsets.
    """
    df = df.select(*attrs)
    n = df.count()
    coarse = {b for _, b in dependencies(df, attrs)}
    kept = [a for a in attrs if a not in coarse and df.select(a).distinct().limit(2).count() > 1]
    least = {s: threshold(s, n) for s in shares}
    if kept and n:
        found = mine_itemsets(df, kept, min(shares, key=least.get))
        counts = found.agg(*[F.count_if(F.col("support") >= g) for g in least.values()]).first()
    else:
        counts = [0] * len(shares)
    rows = []
    for share, k in zip(shares, counts, strict=True):
        note = "too few" if k < aim[0] else "too many" if k > aim[1] else "advised"
        rows.append((", ".join(kept), share, k, "80%", note))
    return df.sparkSession.createDataFrame(rows, "attributes string, support string, predicted_itemsets bigint, confidence string, note string")


def describe_numeric(df: DataFrame, columns: list[str]) -> DataFrame:
    """(column, n, mean, stddev, min, median, max) in one pass."""
    stats = [F.struct(F.lit(c).alias("column"), F.count(c).alias("n"), F.avg(c).alias("mean"), F.stddev_pop(c).alias("stddev"), F.min(c).cast("double").alias("min"), F.expr(f"percentile({c}, 0.5)").alias("median"), F.max(c).cast("double").alias("max")) for c in columns]
    return df.agg(F.array(*stats).alias("s")).select(F.inline("s"))


def outliers_zscore(df: DataFrame, column: str, z: float = 3.0) -> DataFrame:
    """Rows whose value lies more than z standard deviations from the mean; a constant column has none."""
    stats = F.broadcast(df.agg(F.avg(column).alias("_mean"), F.stddev_pop(column).alias("_dev")))  # one row
    return df.join(stats).filter((F.col("_dev") > 0) & (F.abs(F.col(column) - F.col("_mean")) > z * F.col("_dev"))).drop("_mean", "_dev")


def outliers_iqr(df: DataFrame, column: str, factor: float = 1.5) -> DataFrame:
    """Rows beyond the quartiles by more than ``factor`` times their distance."""
    q = F.broadcast(df.agg(F.expr(f"percentile({column}, 0.25)").alias("_q1"), F.expr(f"percentile({column}, 0.75)").alias("_q3")))
    reach = factor * (F.col("_q3") - F.col("_q1"))
    return df.join(q).filter((F.col(column) < F.col("_q1") - reach) | (F.col(column) > F.col("_q3") + reach)).drop("_q1", "_q3")


def series(df: DataFrame, ts: str, unit: str, value: str) -> DataFrame:
    """(bucket, n, total, change): sums by time bucket and the difference to the bucket before."""
    from pyspark.sql.window import Window

    by = df.groupBy(F.date_trunc(unit, F.col(ts)).alias("bucket")).agg(F.count("*").alias("n"), F.sum(value).alias("total"))
    # as many rows as there are buckets, so one ordered window is enough
    return by.withColumn("change", F.col("total") - F.lag("total").over(Window.orderBy("bucket")))


def register_table_function(spark: SparkSession, name: str = "mine_itemsets") -> None:
    """SQL: ``SELECT * FROM mine_itemsets(TABLE(t) WITH SINGLE PARTITION, 'a,b', '6%', 3)``; with PARTITION BY, by part.

    The table function searches each of its partitions by itself, inside one task, and refuses one of more than
    ``TASK_ROWS`` distinct rows.
    """
    from pyspark.sql.functions import udtf

    class Miner:
        def __init__(self):
            self.rows, self.args = Counter(), None

        def eval(self, row, attrs: str, min_support: str, max_size: int):
            self.args = ([a.strip() for a in attrs.split(",")], min_support, max_size)
            self.rows[tuple(row[a] for a in self.args[0])] += 1  # equal rows are one
            if len(self.rows) > TASK_ROWS:
                raise MemoryError(f"more than {TASK_ROWS} distinct rows in one partition; use mine_itemsets of this package or PARTITION BY")

        def terminate(self) -> Iterator[tuple]:
            if not self.rows:
                return
            attrs, share, most = self.args
            weight = np.array(list(self.rows.values()), np.int64)
            g = threshold(int(share) if share.isdigit() else share, int(weight.sum()))
            values = [sorted({str(r[i]) for r in self.rows if r[i] is not None}) for i in range(len(attrs))]
            codes = [{v: k + 1 for k, v in enumerate(vs)} for vs in values]
            dense = np.array([[codes[i].get(str(r[i]), 0) if r[i] is not None else 0 for i in range(len(attrs))] for r in self.rows], np.int32)
            escape = lambda v: v.replace("\\", "\\\\").replace("|", "\\|").replace("=", "\\=")
            for found, support in search(dense, weight, g, most):
                yield "|".join(f"{attrs[a]}={escape(values[a][c - 1])}" for a, c in found), len(found), support

    schema = T.StructType().add("itemset", "string").add("size", T.IntegerType()).add("support", T.LongType())
    spark.udtf.register(name, udtf(Miner, returnType=schema))
