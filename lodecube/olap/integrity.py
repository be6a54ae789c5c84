"""Checks of derived relations against their source, and a bounded cache of columns."""

from __future__ import annotations

from collections import OrderedDict

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import StarModel


def checksum(df: DataFrame) -> DataFrame:
    """(n, sum): rows and an order-independent sum of row hashes; equal tables have equal ones."""
    cols = sorted(df.columns)
    return df.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64(*cols)).alias("sum"))


def orphans(model: StarModel) -> DataFrame:
    """(relation, orphans): facts, or rows of a dimension, whose key has no partner in the next dimension."""
    out = None
    for name, e in model.edges.items():
        left = model.edges[e.after].table if e.after else model.fact
        one = left.join(e.table, left[e.left] == e.table[e.right], "left_anti").filter(F.col(e.left).isNotNull()).agg(F.count("*").alias("orphans")).select(F.lit(name).alias("relation"), "orphans")
        out = one if out is None else out.unionByName(one)
    return out


def verify(copies: dict[str, DataFrame], sources: dict[str, DataFrame]) -> list[str]:
    """Names of the copies that differ from their sources."""
    return sorted(n for n in copies if checksum(copies[n]).first() != checksum(sources[n]).first())


def rebuild(name: str, sources: dict[str, DataFrame], path: str) -> DataFrame:
    """Write a failed relation anew from its source."""
    sources[name].write.mode("overwrite").parquet(path)
    return sources[name].sparkSession.read.parquet(path)


class ColumnCache:
    """Columns kept in memory up to a number of bytes; the one used longest ago goes first."""

    def __init__(self, max_bytes: int):
        self.max_bytes, self.held = max_bytes, OrderedDict()

    def get(self, df: DataFrame, name: str, column: str, size: int) -> DataFrame:
        key = (name, column)
        if key in self.held:
            self.held.move_to_end(key)
            return self.held[key][0]
        while self.held and sum(s for _, s in self.held.values()) + size > self.max_bytes:
            _, (old, _) = self.held.popitem(last=False)
            old.unpersist()
        kept = df.select(column).persist(StorageLevel.MEMORY_AND_DISK)
        if size <= self.max_bytes:
            self.held[key] = (kept, size)
        return kept
