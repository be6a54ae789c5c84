"""Placement by a permutation-filled lookup table: every shard owns nearly the same number of slots.

Each shard has its own permutation of the slots of a prime-sized table. Shards take turns; a shard whose turn it is
claims the next slot of its permutation that is still free. Adding or removing a shard moves few slots besides those it
gains or gives up. A key's slot is a hash modulo the table's size; the table (of a fixed size) is broadcast.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SLOTS = 65_537


def _number(text: str, salt: str) -> int:
    return int.from_bytes(hashlib.md5(f"{salt}:{text}".encode()).digest()[:8], "big")


def lookup_table(shards: list[str], slots: int = SLOTS, weights: list[int] | None = None) -> np.ndarray:
    """For each slot the place in ``shards`` of its owner.

    ``slots`` must be prime, so that every stride walks all slots. A shard of weight w takes w turns a round. The result
    doesn't depend on anything but names, weights and their order.
    """
    if not shards or len(set(shards)) != len(shards):
        raise ValueError("shards need distinct names, and at least one")
    if slots < len(shards) or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)):
        raise ValueError("the number of slots must be a prime of at least the number of shards")
    weights = weights or [1] * len(shards)
    table = np.full(slots, -1, np.int32)
    at = [_number(s, "offset") % slots for s in shards]
    stride = [_number(s, "stride") % (slots - 1) + 1 for s in shards]
    free = slots
    while free:
        for i, turns in enumerate(weights):
            for _ in range(turns):
                if not free:
                    break
                while table[at[i]] >= 0:
                    at[i] = (at[i] + stride[i]) % slots
                table[at[i]] = i
                free -= 1
    return table


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """The slot of a key: 60 bits of the MD5 of its text, modulo the table's size; a null key counts as empty text."""
    return F.pmod(F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), 1, 15), 16, 10).cast("long"), F.lit(slots))


def place(df: DataFrame, key: str, shards: list[str], *, slots: int = SLOTS, weights: list[int] | None = None) -> DataFrame:
    """``df`` with ``slot`` and ``shard`` (columns of those names are replaced); all rows stay, in no new shuffle."""
    table = lookup_table(shards, slots, weights)
    spark = df.sparkSession
    small = spark.createDataFrame([(i, shards[s]) for i, s in enumerate(table.tolist())], "slot long, shard string")
    return df.drop("slot", "shard").withColumn("slot", slot_of(F.col(key), slots)).join(F.broadcast(small), "slot").select(*[c for c in df.columns if c not in ("slot", "shard")], "slot", "shard")


def moved(before: list[str], after: list[str], slots: int = SLOTS) -> float:
    """Share of slots that change their owner between two lists of shards."""
    a, b = lookup_table(before, slots), lookup_table(after, slots)
    return float(np.mean(np.array(before)[a] != np.array(after)[b]))
