"""Sharding by a permutation-filled lookup table.

Every shard has its own order of preference over the slots of a table of prime
size.  Shards take turns; on its turn a shard claims the next free slot of its
order.  A row's key hashes to a slot and the slot names the shard: constant-time
placement, shares that differ by at most one slot at equal weights, and few keys that
move when a shard comes or goes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fresh

#: Rows of the lookup table that are broadcast at most (about 40 MB).
MAX_TABLE = 1_048_583


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def _order(name: str, size: int) -> tuple[int, int]:
    digest = hashlib.sha256(name.encode()).digest()
    return int.from_bytes(digest[:8], "big") % size, int.from_bytes(digest[8:16], "big") % (size - 1) + 1


def fill_table(shards: Sequence[str], size: int = 65537, weights: dict[str, int] | None = None) -> list[str]:
    """The shard of each slot.

    Shards are taken in sorted order, so the table doesn't depend on the order
    given; a shard of weight w has w turns in each round.  ``size`` has to be a
    prime above the number of shards, no more than ``MAX_TABLE``.
    """
    names = sorted(set(shards))
    if not names:
        raise ValueError("no shards")
    if not is_prime(size) or size <= len(names) or size > MAX_TABLE:
        raise ValueError(f"table size {size}: a prime above {len(names)} and up to {MAX_TABLE} is needed")
    turns = {n: int((weights or {}).get(n, 1)) for n in names}
    if min(turns.values()) < 0 or not any(turns.values()):
        raise ValueError("weights must not be negative, nor all be zero")
    owner: list[str | None] = [None] * size
    at = {n: _order(n, size) for n in names}
    free = size
    while free:
        for name in names:
            slot, skip = at[name]
            for _ in range(min(turns[name], free)):
                while owner[slot] is not None:
                    slot = (slot + skip) % size
                owner[slot] = name
                free -= 1
            at[name] = slot, skip
    return owner  # type: ignore[return-value]


def table_frame(spark: SparkSession, owner: Sequence[str]) -> DataFrame:
    schema = T.StructType([T.StructField("slot", T.LongType()), T.StructField("shard", T.StringType())])
    return spark.createDataFrame(list(enumerate(owner)), schema)


def assign_shards(df: DataFrame, keys: Sequence[str], shards: Sequence[str], size: int = 65537, weights: dict[str, int] | None = None, slot_col: str = "slot", shard_col: str = "shard") -> DataFrame:
    """``df`` with the slot and the shard of each row; no shuffle.

    Equal keys go to one shard.  Null keys hash like a value of their own, a repeated row
    goes where its twin goes, an empty table stays empty.  Columns of the
    names ``slot_col`` and ``shard_col`` in ``df`` are replaced.
    """
    kept = [c for c in df.columns if c not in (slot_col, shard_col)]
    own, slot, shard = fresh(df, "__key_slot", "__slot", "__shard")
    lookup = table_frame(df.sparkSession, fill_table(shards, size, weights)).select(F.col("slot").alias(slot), F.col("shard").alias(shard))
    placed = df.select(*[F.col(f"`{c}`") for c in kept], F.pmod(F.xxhash64(*[F.col(f"`{k}`") for k in keys]), F.lit(size)).alias(own))
    return placed.join(F.broadcast(lookup), F.col(own) == F.col(slot), "left").select(*[F.col(f"`{c}`") for c in kept], F.col(slot).alias(slot_col), F.col(shard).alias(shard_col))


def write_sharded(df: DataFrame, path: str, keys: Sequence[str], shards: Sequence[str], size: int = 65537, tasks_per_shard: int = 8) -> None:
    """One folder per shard; each shard's rows are written by ``tasks_per_shard`` tasks."""
    placed = assign_shards(df, keys, shards, size)
    salt = F.pmod(F.xxhash64("slot"), F.lit(tasks_per_shard))
    placed.repartition(len(set(shards)) * tasks_per_shard, "shard", salt).drop("slot").write.partitionBy("shard").mode("overwrite").parquet(path)


def moved_share(before: Sequence[str], after: Sequence[str]) -> float:
    """Share of slots whose shard differs between two tables of one size."""
    return sum(a != b for a, b in zip(before, after, strict=True)) / len(before)
