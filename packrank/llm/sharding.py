"""Sharding by a permutation-filled lookup table.

Shards take turns; at its turn each claims its most preferred free slot of a prime-sized table. Placing a key is then one table look-up, and
adding or losing a shard moves few slots. The table has a fixed number of slots whatever the data, so it may be broadcast.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_of

SLOTS = 8191
SHARDS = 64
#: Above so many slots a broadcast of the table is refused.
MOST_SLOTS = 1 << 20


def is_prime(n: int) -> bool:
    return n > 1 and all(n % k for k in range(2, int(n**0.5) + 1))


@lru_cache(maxsize=32)
def slot_table(names: tuple[str, ...], slots: int = SLOTS) -> tuple[int, ...]:
    """For each slot the index of its shard. A shard's preferences are offset + j * skip modulo the prime."""
    if not names or len(set(names)) != len(names):
        raise ValueError("shard names must be distinct and not empty")
    if not is_prime(slots) or not len(names) <= slots <= MOST_SLOTS:
        raise ValueError("slots must be a prime, at least the number of shards and at most MOST_SLOTS")
    word = lambda s, salt: int.from_bytes(hashlib.md5(f"{salt}:{s}".encode()).digest()[:8], "big")
    at = [word(s, "offset") % slots for s in names]
    skip = [word(s, "skip") % (slots - 1) + 1 for s in names]
    owner, free = [-1] * slots, slots
    while free:
        for i in range(len(names)):
            while owner[at[i]] >= 0:
                at[i] = (at[i] + skip[i]) % slots
            owner[at[i]] = i
            free -= 1
            if not free:
                break
    return tuple(owner)


def key_slot(key, slots: int = SLOTS):
    """Slot of a key, from 60 bits of its MD5, so that any engine agrees."""
    return F.pmod(F.conv(F.substring(F.md5(key.cast("string")), 1, 15), 16, 10).cast("long"), F.lit(slots)).cast("int")


def place(df: DataFrame, names: tuple[str, ...] | None = None, key=None, slots: int = SLOTS) -> DataFrame:
    """``df`` with ``slot`` and ``shard``; columns of these names that it had before are replaced. Without a key: doc_id, or the text where that is null. Equal keys share a shard."""
    names = names or tuple(f"shard-{i:03d}" for i in range(SHARDS))
    owner = slot_table(tuple(names), slots)
    spark = df.sparkSession
    look = spark.createDataFrame(list(enumerate(owner)), "slot int, shard int")
    key = key if key is not None else F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("text:"), text_of()))
    rest = [F.col(f"`{c}`") for c in df.columns if c not in ("slot", "shard")]
    return df.select(*rest, key_slot(key, slots).alias("slot")).join(F.broadcast(look), "slot").select(*rest, "slot", "shard")


def write_sharded(df: DataFrame, path: str, names: tuple[str, ...] | None = None, slots: int = SLOTS, files: int = 8) -> None:
    """One folder for each shard. Each shard is salted over ``files`` tasks, so a large one is not one task's work."""
    placed = place(df, names, slots=slots)
    placed.repartition("shard", F.pmod(F.xxhash64("slot", "doc_id"), F.lit(files))).write.partitionBy("shard").parquet(path)


def oracle() -> str:
    owner = slot_table(tuple(f"shard-{i:03d}" for i in range(SHARDS)), SLOTS)
    return (
        "WITH s AS (SELECT doc_id, ((('0x' || substr(md5(coalesce(doc_id::VARCHAR, 'text:' || coalesce(text, ''))), 1, 15))::BIGINT) % " + str(SLOTS) + ")::INT AS slot FROM documents) "
        "SELECT doc_id, slot, ([" + ",".join(map(str, owner)) + "])[slot + 1]::INT AS shard FROM s"
    )
