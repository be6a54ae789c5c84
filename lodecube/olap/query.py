"""Run-time aggregation over the star: nothing is precomputed, every query starts from base rows."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import StarModel


@dataclass(frozen=True)
class CubeQuery:
    """Group-by attributes, measures to sum, and predicates (attribute to SQL condition on it)."""

    rows: tuple[str, ...] = ()
    measures: tuple[str, ...] = ("cents", "rows")
    where: tuple[str, ...] = ()
    where_attrs: tuple[str, ...] = ()

    @property
    def attributes(self) -> list[str]:
        return list(dict.fromkeys((*self.rows, *self.where_attrs)))


def slice_(q: CubeQuery, attr: str, value: str | int) -> CubeQuery:
    text = f"'{value}'" if isinstance(value, str) else str(value)
    return dice(q, {attr: f"{attr} = {text}"})


def dice(q: CubeQuery, predicates: dict[str, str]) -> CubeQuery:
    return replace(q, where=(*q.where, *predicates.values()), where_attrs=(*q.where_attrs, *predicates))


def drill(q: CubeQuery, attr: str) -> CubeQuery:
    """One level deeper: the attribute joins the group-by keys."""
    return replace(q, rows=(*q.rows, attr))


def roll_up(q: CubeQuery, attr: str) -> CubeQuery:
    return replace(q, rows=tuple(a for a in q.rows if a != attr))


def base(model: StarModel, q: CubeQuery, keep: tuple[str, ...] = ()) -> DataFrame:
    df = model.frame(q.attributes, list(q.measures), list(keep))
    for p in q.where:
        df = df.filter(p)
    return df


def _sums(measures: tuple[str, ...]) -> list[Column]:
    return [F.sum(m).cast("bigint").alias(m) for m in measures]


def run(model: StarModel, q: CubeQuery) -> DataFrame:
    """Grouped sums; Spark adds up within tasks before the one shuffle."""
    return base(model, q).groupBy(*q.rows).agg(*_sums(q.measures))


def rollup(model: StarModel, q: CubeQuery) -> DataFrame:
    return base(model, q).rollup(*q.rows).agg(*_sums(q.measures), F.grouping_id().cast("int").alias("level"))


def cube(model: StarModel, q: CubeQuery) -> DataFrame:
    return base(model, q).cube(*q.rows).agg(*_sums(q.measures), F.grouping_id().cast("int").alias("level"))


def grouping_sets(model: StarModel, q: CubeQuery, sets: list[tuple[str, ...]]) -> DataFrame:
    """Several groupings in one pass; attributes outside a grouping are null."""
    return base(model, q).groupingSets([[F.col(a) for a in s] for s in sets], *[F.col(a) for a in q.rows]).agg(*_sums(q.measures), F.grouping_id().cast("int").alias("level"))


def pivot(model: StarModel, q: CubeQuery, columns: str, values: list[str]) -> DataFrame:
    """A cross table; values are given, so no extra job looks for them."""
    wide = replace(q, where_attrs=(*q.where_attrs, columns))
    df = base(model, wide).groupBy(*q.rows).pivot(columns, values).agg(F.sum(q.measures[0]).cast("bigint"))
    return df


def details(model: StarModel, cell: dict[str, str], fact_columns: list[str]) -> DataFrame:
    """Facts behind one cell."""
    q = dice(CubeQuery((), ()), {a: f"{a} = '{v}'" for a, v in cell.items()})
    return base(model, q, tuple(fact_columns)).select(*fact_columns)


def aggregate_by_parts(model: StarModel, q: CubeQuery, parts: int, key: list[str]) -> DataFrame:
    """Partial sums of explicit parts, merged by a second sum: what Spark does by itself, made visible."""
    part = F.pmod(F.xxhash64(*key), F.lit(parts)).alias("part_id")
    df = base(model, q, tuple(key)).withColumn("part_id", part)
    partial = df.groupBy("part_id", *q.rows).agg(*_sums(q.measures))
    return partial.groupBy(*q.rows).agg(*_sums(q.measures))


def asof_attribute(fact: DataFrame, history: DataFrame, key: str, ts: str) -> DataFrame:
    """Rows of ``fact`` with the columns of ``history(key, valid_from, valid_to, ...)`` valid at ``ts``; none: nulls.

    An equality join on the key with a range condition, so it shuffles by key and never compares unrelated rows.
    """
    h = history.withColumnRenamed(key, "_key")
    return fact.join(h, (fact[key] == h["_key"]) & (fact[ts] >= h["valid_from"]) & (h["valid_to"].isNull() | (fact[ts] < h["valid_to"])), "left").drop("_key", "valid_from", "valid_to")


def decode(df: DataFrame, dictionary: DataFrame, attr: str) -> DataFrame:
    """Codes of ``attr`` to values after the aggregation: the dictionary meets result rows, not facts."""
    d = dictionary.filter(F.col("attr") == attr).select(F.col("code").alias(attr), "value")
    return df.join(d, attr).drop(attr).withColumnRenamed("value", attr)


def explain_query(model: StarModel, q: CubeQuery) -> str:
    df = run(model, q)
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
