"""Placement by a permutation-filled lookup table of prime size."""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PRIMES = (251, 2039, 65_537, 655_373)  #: table sizes; the largest bounds what is broadcast


def next_prime_size(shards: int, spread: int = 100) -> int:
    """Least listed table size with ``spread`` slots a shard; the largest one beyond that."""
    return next((p for p in PRIMES if p >= spread * shards), PRIMES[-1])


def preference(name: str, size: int) -> tuple[int, int]:
    """Offset and step of a shard's order over the slots; every slot comes once as the size is prime."""
    raw = name.encode("utf-8", "surrogatepass")
    return xxhash.xxh64_intdigest(raw, 1) % size, xxhash.xxh64_intdigest(raw, 2) % (size - 1) + 1


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def fill_table(shards: list[str], size: int, weights: list[int] | None = None) -> np.ndarray:
    """Slot -> index of the shard in ``sorted(shards)``; shards take turns (``weights[i]`` turns a round) claiming their next free slot."""
    names = sorted(shards)
    if not is_prime(size) or size > PRIMES[-1]:
        raise ValueError(f"the table size must be a prime of {PRIMES[-1]} at most: each shard's steps meet every slot of a prime alone")
    if not names or len(set(names)) != len(names) or len(names) > size:
        raise ValueError("shards must be distinct, at least one and no more than slots")
    turns = dict(zip(shards, weights or [1] * len(shards)))
    if min(turns.values()) < 1:
        raise ValueError("weights must be 1 or more")
    prefs = [preference(n, size) for n in names]
    at, table, free = [0] * len(names), np.full(size, -1, dtype=np.int32), size
    while free:
        for i, name in enumerate(names):
            offset, step = prefs[i]
            for _ in range(turns[name]):
                if not free:
                    break
                slot = (offset + at[i] * step) % size
                while table[slot] >= 0:
                    at[i] += 1
                    slot = (offset + at[i] * step) % size
                table[slot] = i
                at[i] += 1
                free -= 1
    return table


def slot_of(key: str | Column, size: int) -> Column:
    """Slot of a key: XXH64 of its text modulo the size; a null key has the slot of the empty text."""
    col = F.col(key) if isinstance(key, str) else key
    return F.pmod(F.xxhash64(F.coalesce(col.cast("string"), F.lit(""))), F.lit(size)).cast("int")


def place(rows: DataFrame, key: str, shards: list[str], size: int | None = None, weights: list[int] | None = None) -> DataFrame:
    """``rows`` with __slot and __shard. One constant-time lookup a row and no shuffle.

    The table has at most PRIMES[-1] slots, the proven bound of the broadcast. Repeated keys go to the
    same shard; an empty table stays empty; other columns pass through unchanged.
    """
    size = size or next_prime_size(len(shards))
    names = sorted(shards)
    table = fill_table(shards, size, weights)
    lookup = rows.sparkSession.createDataFrame([(i, names[s]) for i, s in enumerate(table.tolist())], "__slot int, __shard string")
    return rows.withColumn("__slot", slot_of(F.col(f"`{key}`"), size)).join(F.broadcast(lookup), "__slot").select(*[F.col(f"`{c}`") for c in rows.columns], "__slot", "__shard")


def moved_share(before: list[str], after: list[str], size: int) -> float:
    """Share of slots whose shard changes between two sets of shards: the cost of resharding."""
    a, b = fill_table(before, size), fill_table(after, size)
    old, new = np.array(sorted(before)), np.array(sorted(after))
    return float(np.mean(old[a] != new[b]))
