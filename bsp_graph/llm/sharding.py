"""Sharding by a permutation-filled lookup table.

Every shard has its own order of preference over the slots of a table whose size is a prime; shards take turns, each
claiming the first free slot of its order, until all slots are owned. A row goes to the owner of the slot that its key
hashes to. The table has a fixed number of rows whatever the data, so it is broadcast; placement is one hash and one
lookup, without a shuffle, and adding or removing a shard moves few keys.

Defined cases: a null key is placed as the empty key; repeated rows go to the same shard; an empty input gives an empty
result; input columns named like the new ones give way.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Most slots that a table may have: the broadcast is below 2 MB.
MAX_SLOTS = 1_000_003


def next_prime(n: int) -> int:
    n = max(2, n)
    while any(n % d == 0 for d in range(2, int(n**0.5) + 1)):
        n += 1
    return n


def _seeded(what: str, shard: str) -> int:
    return int(hashlib.md5(f"{what}|{shard}".encode()).hexdigest()[:15], 16)


def lookup_table(shards: list[str], slots: int | None = None) -> list[int]:
    """Owner (index in `shards`) of every slot; by default the least prime of 100 slots a shard or more."""
    if not shards or len(set(shards)) != len(shards):
        raise ValueError("shards must be distinct and at least one")
    size = next_prime(slots or 100 * len(shards))
    if size > MAX_SLOTS:
        raise ValueError(f"a table of {size} slots is too large to broadcast")
    offset = [_seeded("offset", s) % size for s in shards]
    skip = [_seeded("skip", s) % (size - 1) + 1 for s in shards]
    owner, tried, left = [-1] * size, [0] * len(shards), size
    while left:
        for i in range(len(shards)):
            while owner[slot := (offset[i] + tried[i] * skip[i]) % size] >= 0:
                tried[i] += 1
            owner[slot] = i
            left -= 1
            if not left:
                break
    return owner


def slot_of(key: Column, slots: int) -> Column:
    """Slot of a key: 60 bits of the key's MD5, modulo the number of slots."""
    text = F.coalesce(key.cast("string"), F.lit(""))
    return F.pmod(F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long"), F.lit(slots)).cast("int")


def assign(docs: DataFrame, shards: list[str], key: str = "doc_id", slots: int | None = None, slot_col: str = "slot", shard_col: str = "shard") -> DataFrame:
    """`docs` with the slot and the shard index of every row."""
    owner = lookup_table(shards, slots)
    spark = docs.sparkSession
    owners = spark.range(1).select(F.posexplode(F.array(*[F.lit(x) for x in owner])).alias(slot_col, shard_col)) if len(owner) < 64 else spark.createDataFrame(list(enumerate(owner)), f"{slot_col} int, {shard_col} int")
    kept = docs.select(*[F.col(f"`{c}`") for c in docs.columns if c.lower() not in (slot_col, shard_col) or c == key])
    return kept.withColumn(slot_col, slot_of(F.col(f"`{key}`"), len(owner))).join(F.broadcast(owners), slot_col)
