"""The row store's way: prebuilt aggregates, and a router that answers from the smallest one that covers a query."""

from __future__ import annotations

from collections import OrderedDict
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workspace import materialize
from .model import StarModel
from .query import CubeQuery, run

#: Attribute sets of the prebuilt aggregates, generated from the star's attributes.
VIEW_SETS = [
    ("cr",), ("cn",), ("sr",), ("sn",), ("oy",), ("ms",), ("pt",), ("pb",), ("rf", "ls"), ("op",), ("os",),
    ("cr", "oy"), ("cn", "oy"), ("sr", "oy"), ("sn", "oy"), ("ms", "op"), ("pb", "pt"), ("rf", "cr"), ("pt", "oy"),
    ("cr", "ms", "oy"), ("cr", "pt", "oy"), ("sr", "pt", "oy"),
]


@dataclass
class ViewStore:
    views: dict[tuple[str, ...], tuple[DataFrame, int]]

    def covering(self, q: CubeQuery) -> tuple[str, ...] | None:
        fit = [v for v in self.views if set(q.attributes) <= set(v)]
        return min(fit, key=lambda v: (self.views[v][1], v), default=None)


def materialize_views(model: StarModel, sets: list[tuple[str, ...]] = VIEW_SETS, measures: tuple[str, ...] = ("cents", "rows")) -> ViewStore:
    """Write every aggregate; their row counts guide the router."""
    out = {}
    for s in sets:
        view = materialize(run(model, CubeQuery(tuple(s), measures)), "view")
        out[tuple(s)] = (view, view.count())
    return ViewStore(out)


class ResultCache:
    """Whole results of queries, kept as written tables up to a number of rows; any change of the facts' version misses.

    What a row store's result cache does: only the very same query hits. The result used longest ago goes first.
    """

    def __init__(self, max_rows: int):
        self.max_rows, self.hits, self.misses = max_rows, 0, 0
        self.held: OrderedDict[tuple[CubeQuery, str], tuple[DataFrame, int]] = OrderedDict()

    def get(self, model: StarModel, q: CubeQuery, version: str) -> DataFrame:
        key = (q, version)
        if key in self.held:
            self.hits += 1
            self.held.move_to_end(key)
            return self.held[key][0]
        self.misses += 1
        result = materialize(run(model, q), "result")
        rows = result.count()
        while self.held and sum(n for _, n in self.held.values()) + rows > self.max_rows:
            self.held.popitem(last=False)
        if rows <= self.max_rows:
            self.held[key] = (result, rows)
        return result


def answer(store: ViewStore, model: StarModel, q: CubeQuery) -> tuple[DataFrame, tuple[str, ...] | None]:
    """The query's result and the view that gave it; sums of sums, or base rows if no view covers it."""
    view = store.covering(q)
    if view is None:
        return run(model, q), None
    df = store.views[view][0]
    for p in q.where:
        df = df.filter(p)
    return df.groupBy(*q.rows).agg(*[F.sum(m).cast("bigint").alias(m) for m in q.measures]), view
