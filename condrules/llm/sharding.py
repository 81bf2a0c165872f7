"""Placement through a permutation-filled lookup table.

Each shard has an order of preference over the slots of a table of prime size:
``(offset + k * skip) mod size``.  The shards take turns, each claiming its
first slot that is still free, until the table is full.  A key is hashed to a
slot, so placing it is one lookup in a broadcast table whose size is the
parameter ``size`` and does not depend on the data.  Every shard owns
``size / n`` slots, give or take one, and taking a shard away moves few other
keys.

Keys are hashed one by one, so a source that holds a third of all rows is spread
like any other.  Defined results: a null key goes to the slot of the empty
string; repeated rows go to the same shard; an empty table gives an empty
result; the columns of the input are kept, and a clash with an output name is
the caller's to rename (``place`` raises ``ValueError``).
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLE_SIZE = 16381  # prime
#: A table above this many slots is refused: it is broadcast to every executor.
MAX_TABLE = 1 << 22


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def _number(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)


def fill_table(shards: Sequence[str], size: int = TABLE_SIZE) -> list[int]:
    """Slot -> index into ``shards``."""
    if not shards or len(set(shards)) != len(shards):
        raise ValueError("shards must be named, and named once")
    if not _is_prime(size) or size < len(shards) or size > MAX_TABLE:
        raise ValueError("the table's size must be a prime from the number of shards to MAX_TABLE")
    steps = [1 + _number(f"{s}/skip") % (size - 1) for s in shards]
    wish = [_number(f"{s}/offset") % size for s in shards]
    owner = [-1] * size
    left = size
    while left:
        for i, step in enumerate(steps):
            while owner[wish[i]] >= 0:
                wish[i] = (wish[i] + step) % size
            owner[wish[i]] = i
            left -= 1
            if not left:
                break
    return owner


def slot_of(key: Column, size: int = TABLE_SIZE) -> Column:
    text = F.coalesce(key.cast("string"), F.lit(""))
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(size)).cast("int")


def lookup_table(spark: SparkSession, shards: Sequence[str], size: int = TABLE_SIZE) -> DataFrame:
    """``slot, shard_id`` as a relation made from one literal."""
    owners = ",".join(map(str, fill_table(shards, size)))
    return spark.range(1, numPartitions=1).select(
        F.posexplode(F.split(F.lit(owners), ",").cast("array<int>")).alias("slot", "shard_id")
    )


def place(df: DataFrame, key: str, shards: Sequence[str], size: int = TABLE_SIZE) -> DataFrame:
    """``df`` with ``slot`` and ``shard_id``; one broadcast hash join, no shuffle."""
    if {"slot", "shard_id"} & {c.lower() for c in df.columns}:
        raise ValueError("the input already has a column slot or shard_id")
    table = lookup_table(df.sparkSession, shards, size)
    return df.withColumn("slot", slot_of(F.col(f"`{key}`"), size)).join(F.broadcast(table), "slot").select(
        *[F.col(f"`{c}`") for c in df.columns], "slot", "shard_id"
    )


def shard_sizes(placed: DataFrame) -> DataFrame:
    """Rows of each shard, counted before the shuffle."""
    return placed.groupBy("shard_id").agg(F.count(F.lit(1)).alias("n_rows"))


def write_shards(placed: DataFrame, path: str, files_per_shard: int = 1) -> None:
    """Write one folder per shard; a salt splits a shard over several files."""
    salt = F.pmod(F.xxhash64("slot"), F.lit(files_per_shard))
    placed.repartition("shard_id", salt).write.mode("overwrite").partitionBy("shard_id").parquet(path)
