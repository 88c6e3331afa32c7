"""Sharding by a permutation-filled lookup table.

Each shard has its own permutation of the slots of a prime-sized table (from two hashes of its name). Shards take turns, each
claiming the next free slot of its permutation, until the table is full; a shard of weight 2 takes two turns a round. Shares
then differ by little more than one slot in table size / shards, and a change of the shards moves few keys. A row's shard is
one lookup: hash of the key, modulo the table size. The table has a fixed size and is broadcast.

Cases: null keys hash like any value and share a slot; repeated rows share a shard; an empty table gives an empty result; no
shards, repeated names or a size that isn't a prime above the number of shards are refused. Columns named slot or shard are
replaced, others kept.
"""

from __future__ import annotations

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SIZE = 65_537


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def lookup_table(shards: list[str], size: int = SIZE, weights: dict[str, int] | None = None) -> np.ndarray:
    """The number of the shard that has each slot."""
    if not shards or len(set(shards)) < len(shards) or not _is_prime(size) or size < len(shards):
        raise ValueError("needs distinct shard names and a prime table size not under their number")
    weights = weights or {}
    place = [xxhash.xxh64_intdigest(s, 1) % size for s in shards]
    skip = [xxhash.xxh64_intdigest(s, 2) % (size - 1) + 1 for s in shards]
    turns = [n for n, s in enumerate(shards) for _ in range(weights.get(s, 1))]
    if not turns or min(weights.values(), default=1) < 0:
        raise ValueError("weights must be natural numbers, not all 0")
    table, left = np.full(size, -1, np.int32), size
    while left:
        for n in turns:
            while table[place[n]] >= 0:
                place[n] = (place[n] + skip[n]) % size
            table[place[n]] = n
            left -= 1
            if not left:
                break
    return table


def slot(key_cols: list[str], size: int = SIZE):
    return F.pmod(F.xxhash64(*key_cols), F.lit(size)).cast("int")


def assign(df: DataFrame, shards: list[str], key_cols: list[str], size: int = SIZE, weights: dict[str, int] | None = None) -> DataFrame:
    """df with slot int and shard string. No shuffle: the table (size rows) is broadcast."""
    spark: SparkSession = df.sparkSession
    table = lookup_table(shards, size, weights)
    known = spark.createDataFrame([(n, shards[s]) for n, s in enumerate(table.tolist())], "slot int, shard string")
    base = df.drop("slot", "shard")
    return base.withColumn("slot", slot(key_cols, size)).join(F.broadcast(known), "slot").select(*base.columns, "slot", "shard")


def write(df: DataFrame, path: str, rows_per_file: int = 1_000_000) -> None:
    """Write assigned rows, one folder a shard. A shard's rows go to as many tasks as its slots allow, so a large one is no single task."""
    salted = df.withColumn("__salt", F.pmod(F.xxhash64("slot"), F.lit(8)))
    salted.repartition("shard", "__salt").drop("__salt").write.option("maxRecordsPerFile", rows_per_file).partitionBy("shard").mode("overwrite").parquet(path)
