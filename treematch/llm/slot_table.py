"""Placing rows on shards through a permutation-filled lookup table (DataFrame functions only).

Every shard walks the slots of a prime-sized table in an order of its own; in turn, each shard claims
the first slot of its order that is still free, until none is left. All shards then own equally many
slots (one more or less), and a shard that is taken out gives up little more than its own slots. A row is placed by
one hash and one look into the table, which has a fixed size and is broadcast.

Defined results: a null key is hashed as an empty text; rows that repeat a key land together; an
empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SLOTS = 16_381  # prime; 0.4 % of spread between 64 shards
SHARDS = 64


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def slot_table(shards: Sequence[str], slots: int = SLOTS) -> list[int]:
    """Index of the owning shard for every slot. The work is the table's size times a small factor."""
    if not shards:
        raise ValueError("at least one shard is needed")
    if len(set(shards)) != len(shards):
        raise ValueError("shard names must differ")
    if not _is_prime(slots) or slots < len(shards):
        raise ValueError("the table's size must be a prime number, no smaller than the number of shards")
    walks = []
    for name in shards:
        digest = hashlib.md5(name.encode()).digest()
        at = int.from_bytes(digest[:8], "big") % slots
        step = int.from_bytes(digest[8:], "big") % (slots - 1) + 1 if slots > 2 else 1
        walks.append([at, step])
    owner, free = [-1] * slots, slots
    while free:
        for k, walk in enumerate(walks):
            while owner[walk[0]] >= 0:
                walk[0] = (walk[0] + walk[1]) % slots
            owner[walk[0]] = k
            free -= 1
            if not free:
                break
    return owner


def key_slot(key: Column, slots: int = SLOTS) -> Column:
    """The first 32 bits of the key's MD5, modulo the table's size."""
    return (F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), 1, 8), 16, 10).cast("long") % F.lit(slots)).cast("int")


def table_frame(spark: SparkSession, owner: Sequence[int]) -> DataFrame:
    text = ",".join(map(str, owner))
    return spark.range(1).select(F.posexplode(F.split(F.lit(text), ",")).alias("slot", "__tm_owner")).select(
        "slot", F.col("__tm_owner").cast("int").alias("shard")
    )


def place(df: DataFrame, key: str, shards: Sequence[str], slots: int = SLOTS) -> DataFrame:
    """``df`` with columns slot and shard (the shard's index). Columns of these names are replaced.
    The broadcast side has ``slots`` lines whatever the input's size."""
    rest = [c for c in df.columns if c not in ("slot", "shard")]
    keyed = df.select(*rest, key_slot(df[key], slots).alias("slot"))
    return keyed.join(F.broadcast(table_frame(df.sparkSession, slot_table(shards, slots))), "slot").select(*rest, "slot", "shard")


def write_shards(df: DataFrame, key: str, shards: Sequence[str], path: str, slots: int = SLOTS) -> None:
    """One folder per shard; rows of a shard may come from many tasks, none gathers a whole shard."""
    place(df, key, shards, slots).write.partitionBy("shard").parquet(path)
