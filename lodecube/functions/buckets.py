"""Numbers as categories, so that they can be mined."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def bucketize(column: Column, bounds: list[float], names: list[str]) -> Column:
    """The name of the first bound above the value, and the last name beyond all; null stays null."""
    if len(names) != len(bounds) + 1 or sorted(bounds) != list(bounds):
        raise ValueError("rising bounds, and one name more than bounds")
    beyond = F.when(column.isNotNull(), F.lit(names[-1]))
    return reduce(lambda rest, bn: F.when(column < bn[0], bn[1]).otherwise(rest), reversed(list(zip(bounds, names, strict=False))), beyond)
