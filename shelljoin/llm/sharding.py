"""Placement by a permutation-filled lookup table.

Each shard walks the slots of a table of prime size in an order of its own (an
offset and a step from its name's hash). Shards take turns; each claims the next
slot of its order that is still free, until none is. A key hashes to a slot, and the
table, whose size is fixed, is broadcast: placement is one lookup. A shard that
leaves gives up its slots and moves few others.

Defined results: a null key is placed as the empty one; repeated keys go to one
shard; no shards raise; extra columns are kept, and columns slot and
shard, if df has them, give way to the results."""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TABLE_SIZE = 65_537


def is_prime(n: int) -> bool:
    return n > 1 and all(n % p for p in range(2, int(n**0.5) + 1))


def _hash(text: str) -> int:
    return int.from_bytes(hashlib.md5(text.encode()).digest()[:8], "big")


def lookup_table(shards: list[str], size: int = TABLE_SIZE) -> np.ndarray:
    """The index of the owning shard for each slot."""
    if not shards or len(set(shards)) != len(shards):
        raise ValueError("shards must be named, each once")
    if not is_prime(size) or size < len(shards):
        raise ValueError("size must be a prime and at least the number of shards")
    place = [_hash("offset:" + s) % size for s in shards]
    step = [_hash("step:" + s) % (size - 1) + 1 for s in shards]
    owner, left = [-1] * size, size
    while left:
        for i in range(len(shards)):
            at = place[i]
            while owner[at] >= 0:
                at = (at + step[i]) % size
            owner[at], place[i] = i, (at + step[i]) % size
            left -= 1
            if not left:
                break
    return np.array(owner, np.int32)


def slot_of(key, size: int = TABLE_SIZE):
    """Slot of a key column: the first 48 bits of the MD5 of its text, modulo the table's size."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, 12), 16, 10).cast("long") % size


def place(df: DataFrame, key: str, shards: list[str], size: int = TABLE_SIZE) -> DataFrame:
    """df with slot (long) and shard (string). One broadcast of size rows, no shuffle."""
    owner, df = lookup_table(shards, size), df.select(*[F.col(f"`{c}`") for c in df.columns if c == key or c.lower() not in ("slot", "shard")])
    if key.lower() in ("slot", "shard"):
        raise ValueError("the key can't have the name of a result")
    rows = df.sparkSession.createDataFrame([(i, shards[x]) for i, x in enumerate(owner.tolist())], "slot long, shard string")
    return df.withColumn("slot", slot_of(F.col(key), size)).join(F.broadcast(rows), "slot")
