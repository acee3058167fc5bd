"""Sharding by a permutation-filled lookup table of prime size."""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import unused

#: A prime; over a hundred times the usual number of shards, so that shares differ by under a hundredth.
SLOTS = 65537


def preference(shard: str, slots: int) -> tuple[int, int]:
    """Offset and step of a shard's walk over the slots; a prime size makes every walk a permutation."""
    return xxhash.xxh3_64_intdigest(shard, seed=1) % slots, xxhash.xxh3_64_intdigest(shard, seed=2) % (slots - 1) + 1


def filled_table(shards: list[str], slots: int = SLOTS, weights: list[int] | None = None) -> np.ndarray:
    """The number of a shard for each slot.

    Shards take turns, each claiming the next free slot of its own preference order; a shard of weight w
    has w turns a round. The table depends on the names alone, so every machine builds the same one, and
    a shard that leaves moves few keys besides its own.
    """
    if not shards or len(set(shards)) < len(shards):
        raise ValueError("shards need distinct names, and one at least")
    if slots < len(shards) or any(slots % k == 0 for k in range(2, int(slots**0.5) + 1)):
        raise ValueError("slots must be a prime number, not below the number of shards")
    turns = [k for k, w in enumerate(weights or [1] * len(shards)) for _ in range(w)]
    if not turns:
        raise ValueError("some shard needs a positive weight")
    at, step = np.array([preference(s, slots) for s in shards], dtype=np.int64).T.copy()
    table, left = np.full(slots, -1, dtype=np.int64), slots
    while left:
        for k in turns:
            while table[at[k]] >= 0:
                at[k] = (at[k] + step[k]) % slots
            table[at[k]], left = k, left - 1
            if not left:
                break
    return table


def placed(df: DataFrame, key: str, shards: list[str], slots: int = SLOTS, weights: list[int] | None = None) -> DataFrame:
    """``df`` with ``slot`` and ``shard`` after its own columns.

    The slot is the key's hash modulo the table's size; the table is broadcast, its size being the
    parameter ``slots``. Equal keys go to the same shard; a null key goes to slot 0. Columns of these
    names in ``df`` are replaced. No shuffle.
    """
    spark: SparkSession = df.sparkSession
    table = filled_table(shards, slots, weights)
    at, name = unused(df.columns, "_slot", "_shard")
    lookup = spark.createDataFrame([(k, shards[s]) for k, s in enumerate(table.tolist())], f"`{at}` long, `{name}` string")
    kept = [F.col(c) for c in df.columns if c.lower() not in ("slot", "shard")]
    slot = F.when(F.col(key).isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64(F.col(key).cast("string")), F.lit(slots))).cast("long")
    return df.withColumn(at, slot).join(F.broadcast(lookup), at).select(*kept, F.col(at).alias("slot"), F.col(name).alias("shard"))


def moved(before: np.ndarray, after: np.ndarray) -> float:
    """The share of slots that change hands between two tables of one size."""
    return float(np.mean(before != after))
