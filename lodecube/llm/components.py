"""Connected components by distributed least-label union: no edge list ever reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .workspace import materialize


def connected_components(edges: DataFrame) -> DataFrame:
    """``edges(a, b)`` to ``(v, label)``: the smallest vertex reachable from v. Loops and repeated edges do no harm.

    A round takes the least label among neighbours, then jumps to that label's own label, so that a path of n vertices
    needs about log n rounds; stars need two. Each round is written to the shared folder; the driver gets one count.
    """
    both = materialize(
        edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).dropna().distinct(), "edges"
    )
    labels = materialize(both.groupBy(F.col("a").alias("v")).agg(F.least(F.first("a"), F.min("b")).alias("label")), "labels")
    while True:
        near = both.join(labels.select(F.col("v").alias("b"), "label"), "b").groupBy(F.col("a").alias("v")).agg(F.min("label").alias("near"))
        step = labels.join(near, "v").select("v", F.col("label").alias("old"), F.least("label", "near").alias("label"))
        up = labels.select(F.col("v").alias("label"), F.col("label").alias("above"))
        jumped = step.join(up, "label").select("v", "old", F.least("label", "above").alias("label"))
        new = materialize(jumped, "labels")
        if not new.filter("label != old").limit(1).count():
            return new.select("v", "label")
        labels = new.select("v", "label")
