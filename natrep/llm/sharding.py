"""Placement by a permutation-filled lookup table.

Each shard has a preference order of the slots of a prime-sized table, (offset + j * skip) modulo the size; shards take
turns, each claiming its best slot that is still free, until none is left. A key goes to the shard that owns the slot of its
hash. The table has a fixed number of rows, so its broadcast is bounded whatever the data; placing is a hash and a lookup.
Adding or removing a shard moves few keys besides the ones that must move.

Defined results: a null key has no slot and no shard; repeated keys get equal shards; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLOTS = 65_537


def lookup_table(shards: list[str], slots: int = SLOTS) -> list[int]:
    """Index of the owning shard, by slot. slots is a prime well above the number of shards."""
    if slots < 2 or any(slots % p == 0 for p in range(2, int(slots**0.5) + 1)):
        raise ValueError(f"the number of slots must be prime: {slots}")
    if not shards or len(set(shards)) != len(shards) or len(shards) > slots:
        raise ValueError("shards must be distinct, at least one, and no more than slots")
    digests = [hashlib.md5(name.encode()).hexdigest() for name in shards]
    at = [int(d[:15], 16) % slots for d in digests]
    skip = [int(d[15:30], 16) % (slots - 1) + 1 for d in digests]
    owner, free = [-1] * slots, slots
    while True:
        for shard in range(len(shards)):
            slot = at[shard]
            while owner[slot] >= 0:
                slot = (slot + skip[shard]) % slots
            owner[slot] = shard
            at[shard] = (slot + skip[shard]) % slots
            free -= 1
            if not free:
                return owner


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    return (F.conv(F.substring(F.md5(key.cast("string")), 1, 15), 16, 10).cast("long") % slots).cast("int")


def place(df: DataFrame, key: str, shards: list[str], slots: int = SLOTS) -> DataFrame:
    """Adds slot int and shard int."""
    spark: SparkSession = df.sparkSession
    table = spark.createDataFrame(list(enumerate(lookup_table(shards, slots))), "slot int, shard int")
    rest = [c for c in df.columns if c not in ("slot", "shard")]
    return df.select(*rest, slot_of(F.col(key), slots).alias("slot")).join(F.broadcast(table), "slot", "left").select(*rest, "slot", "shard")


def shard_sizes(placed: DataFrame) -> DataFrame:
    return placed.groupBy("shard").agg(F.count("*").alias("n_rows"))


def moved(before: list[str], after: list[str], slots: int = SLOTS) -> float:
    """Share of the slots whose shard changes by name."""
    a, b = lookup_table(before, slots), lookup_table(after, slots)
    return sum(before[x] != after[y] for x, y in zip(a, b, strict=True)) / slots
