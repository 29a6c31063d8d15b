"""Placement of rows on shards by a permutation-filled lookup table.

Each shard owns a permutation of the slots of a prime-sized table (an offset and
a skip derived from a hash of its name). Shards take turns; at its turn a shard
claims the first slot of its permutation that is still free. A row is placed by
hashing its key to a slot and reading the slot's owner from the broadcast table:
constant time, near-equal load, and few rows move when a shard comes or goes.

The table's size is a parameter (65,537 slots by default), so its broadcast has
a fixed bound. Rows are placed with built-in functions only and no shuffle.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

MAX_SLOTS = 1 << 22


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % k for k in range(2, int(n**0.5) + 1))


def fill_table(names: list[str], slots: int = 65537, weights: list[int] | None = None) -> list[int]:
    """Owner (index into names) of every slot. A shard of weight w takes w slots at each turn."""
    if not names or len(set(names)) != len(names):
        raise ValueError("shard names must be distinct and at least one")
    if not _is_prime(slots) or slots < len(names) or slots > MAX_SLOTS:
        raise ValueError("slots must be a prime, at least the number of shards and at most MAX_SLOTS")
    weights = weights or [1] * len(names)
    if len(weights) != len(names) or min(weights) < 0 or max(weights) < 1:
        raise ValueError("one weight of 0 or more for each shard, one above 0")
    at, skip = [], []
    for name in names:
        digest = hashlib.sha256(name.encode()).digest()
        at.append(int.from_bytes(digest[:8], "big") % slots)
        skip.append(int.from_bytes(digest[8:16], "big") % (slots - 1) + 1)
    owner, free = [-1] * slots, slots
    while free:
        for shard, weight in enumerate(weights):
            for _ in range(min(weight, free)):
                while owner[at[shard]] >= 0:
                    at[shard] = (at[shard] + skip[shard]) % slots
                owner[at[shard]] = shard
                free -= 1
            if not free:
                break
    return owner


def lookup_table(spark: SparkSession, names: list[str], slots: int = 65537, weights: list[int] | None = None) -> DataFrame:
    """The filled table as rows (slot, shard_no, shard); its size is the parameter `slots`."""
    owners = ",".join(map(str, fill_table(names, slots, weights)))
    shards = F.array(*[F.lit(n) for n in names])
    return (
        spark.range(1)
        .select(F.posexplode(F.split(F.lit(owners), ",")).alias("slot", "shard_no"))
        .select("slot", F.col("shard_no").cast("int").alias("shard_no"))
        .withColumn("shard", F.element_at(shards, F.col("shard_no") + 1))
    )


def slot_of(key: Column, slots: int = 65537) -> Column:
    """The slot a key hashes to. md5 is used since other engines compute it alike."""
    word = F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), 1, 15), 16, 10)
    return F.pmod(word.cast("bigint"), F.lit(slots).cast("bigint")).cast("int")


def assign(df: DataFrame, key: Column, names: list[str], slots: int = 65537, weights: list[int] | None = None) -> DataFrame:
    """df with the columns slot, shard_no and shard added (clashing columns of df are replaced).

    Null keys hash like empty ones; pass a key made of several columns if many are
    null. Repeated rows go to one shard. An empty df gives an empty result.
    """
    table = lookup_table(df.sparkSession, names, slots, weights)
    table = table.select([F.col(c).alias(f"__{c}") for c in table.columns])
    kept = [c for c in df.columns if c not in ("slot", "shard_no", "shard")]
    placed = df.withColumn("__key", slot_of(key, slots)).select(*kept, "__key")
    return placed.join(F.broadcast(table), F.col("__key") == F.col("__slot")).select(
        *kept, F.col("__slot").alias("slot"), F.col("__shard_no").alias("shard_no"), F.col("__shard").alias("shard")
    )


def moved_share(before: list[int], after: list[int], names_before: list[str], names_after: list[str]) -> float:
    """Share of slots whose owner changes between two tables of one size."""
    return sum(names_before[a] != names_after[b] for a, b in zip(before, after, strict=True)) / len(before)
