"""The extended star: a fact, dimensions along fixed join edges, attributes bound to them."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.workspace import materialize, spread

#: Dimensions up to this many rows are broadcast; larger ones are left to the optimiser's own statistics.
BROADCAST_ROWS = 2_000_000
#: Up to this many combinations of a table's attributes are numbered, and joins then carry the number.
COMBINATIONS = 500_000
#: A join that shuffles more rows than this is run by parts of its keys, one after the other; each part reads the tables again, so they are few.
SHUFFLED_ROWS, JOIN_PARTS = 8_000_000, 4
#: The same where rows are counted behind the join: the count shuffles them once more, and little is written or read after it.
COUNTED_ROWS, COUNTED_PARTS = 6_000_000, 6
#: The column of ``counted_frame`` that says how many rows a row stands for.
WEIGHT = "_rows"


@dataclass(frozen=True)
class Edge:
    """One join of the graph: ``left`` column of what is joined so far with the dimension's ``right`` key."""

    table: DataFrame
    left: str
    right: str
    after: str | None = None  # the dimension that brings the left column
    rows: int | None = None  # known size; None: unknown, then nothing is forced


@dataclass
class StarModel:
    """Edges and attribute bindings; ``frame`` joins only what a request touches."""

    fact: DataFrame
    edges: dict[str, Edge]
    attributes: dict[str, tuple[str | None, Column]]
    measures: dict[str, Column] = field(default_factory=dict)

    def path(self, dimension: str | None) -> list[str]:
        """Dimensions to join, nearest to the fact first."""
        out: list[str] = []
        while dimension:
            out.insert(0, dimension)
            dimension = self.edges[dimension].after
        return out

    def joined(self, attrs: list[str]) -> DataFrame:
        df, done = self.fact, set()
        for a in attrs:
            for name in self.path(self.attributes[a][0]):
                if name not in done:
                    done.add(name)
                    e = self.edges[name]
                    small = e.rows is not None and e.rows <= BROADCAST_ROWS
                    df = df.join(F.broadcast(e.table) if small else e.table, df[e.left] == e.table[e.right])
        return df

    def frame(self, attrs: list[str], measures: list[str] = (), keep: list[str] = ()) -> DataFrame:
        """Rows of the fact with these attributes, measures and fact columns."""
        unknown = [a for a in attrs if a not in self.attributes]
        if unknown:
            raise ValueError(f"no such attribute: {unknown}")
        df = self.joined(list(attrs))
        return df.select(*[self.attributes[a][1].alias(a) for a in attrs], *[self.measures[m].alias(m) for m in measures], *keep)

    def coded_frame(self, attrs: list[str], keep: list[str] = ()) -> DataFrame:
        """The rows of ``frame``, for large facts: dimensions are joined with each other first, and each table that
        brings attributes goes into a join as a number for their combination, which is read back behind the last join.

        Dimensions up to ``BROADCAST_ROWS`` numbered rows are broadcast, so the fact is shuffled once for each larger one;
        beyond ``SHUFFLED_ROWS`` by parts of the keys, of which the numbers are written.
        """
        unknown = [a for a in attrs if a not in self.attributes]
        if unknown:
            raise ValueError(f"no such attribute: {unknown}")
        return self._coded(None, self.fact, list(attrs), list(keep)).select(*attrs, *keep)

    def counted_frame(self, attrs: list[str]) -> DataFrame:
        """``coded_frame`` with equal rows put together: ``WEIGHT`` is their number.

        They are counted by their numbers behind the last join, before these are written. Parts of the keys are counted
        each by itself, so a row can come once from each of them.
        """
        unknown = [a for a in attrs if a not in self.attributes]
        if unknown:
            raise ValueError(f"no such attribute: {unknown}")
        return self._coded(None, self.fact, list(attrs), [], counted=True).select(*attrs, WEIGHT)

    def _coded(self, node: str | None, table: DataFrame, attrs: list[str], keep: list[str], counted: bool = False) -> DataFrame:
        """``table`` with the attributes that it and the dimensions behind it bring, and its columns ``keep``."""
        own = [a for a in attrs if self.attributes[a][0] == node]
        behind: dict[str, list[str]] = {}
        for a in attrs:
            path = self.path(self.attributes[a][0])
            if a not in own:
                behind.setdefault(path[path.index(node) + 1 if node else 0], []).append(a)
        keys = list(dict.fromkeys(self.edges[n].left for n in behind))
        df = table.select(*keep, *[c for c in keys if c not in keep], *[self.attributes[a][1].alias(a) for a in own])
        df, back = (df, None) if node else _numbered(spread(df), own, "fact")
        restored, large, here = [back], [], [back]
        for name, theirs in behind.items():
            e = self.edges[name]
            dim, back = self._coded(name, e.table, theirs, [e.right]), None
            if e.rows is None:
                dim, back = _numbered(dim, theirs, name)
            restored.append(back)
            key = f"_{name}_key"
            dim = dim.withColumnRenamed(e.right, key)
            if (e.rows if e.rows is not None else e.table.count()) <= BROADCAST_ROWS and (e.rows is not None or back is not None):
                df = df.join(F.broadcast(dim), df[e.left] == dim[key]).drop(key)
                here.append(back)
            else:
                large.append((e.left, key, dim))
        unpacked = None
        if large:  # what is shuffled is as narrow as can be
            df, unpacked = _packed(df.drop(*[k for k in keys if k not in keep and k not in [x[0] for x in large]]), [b for b in here if b is not None])
        for i, (left, key, dim) in enumerate(large):
            spent = [key] if left in keep or left in [x[0] for x in large[i + 1 :]] else [key, left]
            last = i + 1 == len(large)

            def finish(j: DataFrame, last: bool = last, spent: list[str] = spent) -> DataFrame:
                j = j.drop(*spent)
                j = _counted(j) if last and counted else j
                return unpacked(j) if last and unpacked else j

            df = _joined(df, dim, left, key, table, finish, counted=last and counted)
        if counted and not large:
            df = _counted(df.drop(*keys))
        for back in restored:
            if back is not None:
                df = df.join(F.broadcast(back), back.columns[0]).drop(back.columns[0])
        return df.drop(*[k for k in keys if k not in keep])


def _numbered(df: DataFrame, attrs: list[str], name: str) -> tuple[DataFrame, DataFrame | None]:
    """``df`` with a number instead of ``attrs``, and the table (number, attrs) that reads it back.

    As it is, and None, without attributes, with more than ``COMBINATIONS`` of their values, or with floats, of which
    equal ones may be written differently.
    """
    kinds = dict(df.dtypes)
    if not attrs or any(kinds[a] in ("float", "double") for a in attrs):
        return df, None
    code, seen = f"_{name}_code", [f"_{name}_{a}" for a in attrs]
    found = materialize(df.select(*attrs).distinct(), "combinations")
    if found.count() > COMBINATIONS:
        return df, None
    # numbers of one partition have no gaps, so several of them fit one number
    found = materialize(found.coalesce(1).withColumn(code, F.monotonically_increasing_id()), "numbers")
    by = F.broadcast(found.select(code, *[F.col(a).alias(x) for a, x in zip(attrs, seen, strict=True)]))
    same = [F.col(a).eqNullSafe(F.col(x)) for a, x in zip(attrs, seen, strict=True)]
    return df.join(by, same).drop(*attrs, *seen), found.select(code, *attrs)


def _counted(df: DataFrame) -> DataFrame:
    """Equal rows of ``df`` as one, and their number; each by itself where values that are equal may be written differently."""
    if any(re.search("float|double|collate|map|variant", kind) for _, kind in df.dtypes):
        return df.withColumn(WEIGHT, F.lit(1).cast("bigint"))
    return df.groupBy(*df.columns).agg(F.count("*").alias(WEIGHT))


def _joined(df: DataFrame, dim: DataFrame, left: str, key: str, table: DataFrame, finish: Callable[[DataFrame], DataFrame], counted: bool = False) -> DataFrame:
    """``finish`` of the join of ``df``, which has as many rows as ``table``, with ``dim``.

    Shuffle files stay until their query has ended. Many rows are therefore joined by parts of the keys, each written
    before the next is begun, so that only one part's files are there at a time.
    """
    kinds = dict(df.dtypes)[left], dict(dim.dtypes)[key]
    alike = kinds[0] == kinds[1] and kinds[0] in ("int", "bigint", "string")  # equal keys then have equal hashes
    rows, most = (COUNTED_ROWS, COUNTED_PARTS) if counted else (SHUFFLED_ROWS, JOIN_PARTS)
    parts = min(most, -(-table.count() // rows)) if alike else 1
    if parts < 2:
        return finish(df.join(dim, df[left] == dim[key]))
    part = lambda t, c, p: t.filter(F.pmod(F.xxhash64(c), F.lit(parts)) == p)
    done = [materialize(finish(part(df, left, p).join(part(dim, key, p), F.col(left) == F.col(key))), "joined") for p in range(parts)]
    return reduce(DataFrame.unionByName, done)


def _packed(df: DataFrame, backs: list[DataFrame]) -> tuple[DataFrame, Callable[[DataFrame], DataFrame] | None]:
    """``df`` with one number instead of the numbers of ``backs``, and what undoes it; as it is where they don't fit 62 bits."""
    widths = {b.columns[0]: max(1, (b.count() - 1).bit_length()) for b in backs}
    if len(widths) < 2 or sum(widths.values()) > 62:
        return df, None
    packed, at, parts = F.lit(0).cast("bigint"), 0, {}
    for code, width in widths.items():
        packed = packed.bitwiseOR(F.shiftleft(code, at))
        parts[code] = F.shiftright("_codes", at).bitwiseAND(F.lit((1 << width) - 1))
        at += width
    narrow = df.select(*[c for c in df.columns if c not in widths], packed.alias("_codes"))
    return narrow, lambda joined: joined.select(*[c for c in joined.columns if c != "_codes"], *[x.alias(code) for code, x in parts.items()])


def sales_star(spark: SparkSession, sf_dir: str) -> StarModel:
    """The model of the given tables: fact lineitem; nation and region twice, for customers and for suppliers."""
    from ..sources.tables import load

    t = lambda n: load(spark, sf_dir, n)
    n, r = t("nation"), t("region")
    renamed = lambda df, p: df.select([F.col(c).alias(p + c) for c in df.columns])
    edges = {
        "orders": Edge(t("orders"), "l_orderkey", "o_orderkey"),
        "customer": Edge(t("customer"), "o_custkey", "c_custkey", "orders"),
        "cnation": Edge(renamed(n, "cn_"), "c_nationkey", "cn_n_nationkey", "customer", 25),
        "cregion": Edge(renamed(r, "cr_"), "cn_n_regionkey", "cr_r_regionkey", "cnation", 5),
        "supplier": Edge(t("supplier"), "l_suppkey", "s_suppkey"),
        "snation": Edge(renamed(n, "sn_"), "s_nationkey", "sn_n_nationkey", "supplier", 25),
        "sregion": Edge(renamed(r, "sr_"), "sn_n_regionkey", "sr_r_regionkey", "snation", 5),
        "part": Edge(t("part"), "l_partkey", "p_partkey"),
    }
    c = F.col
    attributes = {
        "rf": (None, c("l_returnflag")), "ls": (None, c("l_linestatus")), "ln": (None, c("l_linenumber")),
        "dc": (None, F.round(100 * c("l_discount")).cast("int")), "tx": (None, F.round(100 * c("l_tax")).cast("int")),
        "ship": (None, c("l_shipdate")), "quantity": (None, c("l_quantity")),
        "os": ("orders", c("o_orderstatus")), "op": ("orders", c("o_orderpriority")), "oy": ("orders", F.year("o_orderdate")),
        "om": ("orders", F.month("o_orderdate")), "od": ("orders", F.dayofmonth("o_orderdate")),
        "ms": ("customer", c("c_mktsegment")), "customer": ("customer", c("c_custkey")),
        "cn": ("cnation", c("cn_n_name")), "cr": ("cregion", c("cr_r_name")),
        "supplier": ("supplier", c("s_suppkey")), "sn": ("snation", c("sn_n_name")), "sr": ("sregion", c("sr_r_name")),
        "pt": ("part", c("p_type")), "pb": ("part", c("p_brand")), "size": ("part", c("p_size")),
    }
    measures = {"cents": F.round(c("l_extendedprice") * 100).cast("bigint"), "qty": c("l_quantity").cast("bigint"), "rows": F.lit(1)}
    return StarModel(t("lineitem"), edges, attributes, measures)
