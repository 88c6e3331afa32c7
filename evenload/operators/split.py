"""Splitting heavy keys into shards: by hash, by weighted hash, or into ranges of a secondary key."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def shard_count(load: float, mean_slot_load: float, s: float = 1.0, min_shard_load: float = 0.0) -> int:
    """ceil(s * load / mean), not so many that a shard falls under min_shard_load."""
    q = math.ceil(s * load / mean_slot_load - 1e-9) if mean_slot_load > 0 else 1
    if min_shard_load > 0:
        q = min(q, int(load // min_shard_load))
    return max(1, q)


def shard_weights(load: float, each: float, shards: int) -> list[float]:
    """Shares of at most shards shards: whole ones of the load each, and one of what is left. They sum to 1."""
    whole = min(shards - 1, int(load / each + 1e-9)) if each > 0 else 0
    rest = load - whole * each
    if whole < 1 or rest <= 0:
        return [1 / shards] * shards
    return [each / load] * whole + [rest / load]


def shard_count_column(load: Column, mean_slot_load: Column, s: float = 1.0) -> Column:
    return F.greatest(F.ceil(F.lit(s) * load / mean_slot_load), F.lit(1)).cast("int")


def hash_shard(record_hash: Column, shards: Column | int) -> Column:
    """Equal rows go to one shard, on every retry."""
    return F.pmod(record_hash, shards if isinstance(shards, Column) else F.lit(shards)).cast("int")


def weighted_hash_shard(number: Column, weights: list[float], span: int = 1 << 32) -> Column:
    """number, uniform in 0..span-1, falls to shards in proportion to their weights."""
    total, sofar, out = math.fsum(weights), 0.0, F.lit(0)
    for w in weights[:-1]:
        sofar += w
        out = out + F.when(number >= int(sofar / total * span), 1).otherwise(0)
    return out.cast("int")


def range_pivots(sampled: DataFrame, key: str, sub: str, shards: str, weight: str | None = None) -> DataFrame:
    """Rows (key, shard, lo): shard 0 has no lo. Of each key's sampled sub values those at equal shares of records, or of weight.

    sampled holds sampled rows of heavy keys only, whose number is driven by the accuracy asked for and not by the input.
    Equal values make one pivot, so a shard is never empty by a tie.
    """
    inside = Window.partitionBy(key).orderBy(sub)
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    same = sampled.where(F.col(sub).isNotNull()).groupBy(key, sub).agg(F.sum(w).alias("__w"), F.first(shards).alias("__q"))
    run = same.withColumn("__upto", F.sum("__w").over(inside)).withColumn("__all", F.sum("__w").over(Window.partitionBy(key)))
    # the shard that a value's middle falls into; a shard begins at its first value
    shard = F.least(F.floor((F.col("__upto") - F.col("__w") / 2) * F.col("__q") / F.col("__all")), F.col("__q") - 1)
    cut = run.withColumn("__s", shard).groupBy(key, "__s").agg(F.min(sub).alias("lo"))
    ranked = cut.withColumn("shard", (F.row_number().over(Window.partitionBy(key).orderBy("lo")) - 1).cast("int"))
    return ranked.select(key, "shard", F.when(F.col("shard") > 0, F.col("lo")).alias("lo"))


def range_shard(sub: Column, pivots: Column) -> Column:
    """The shard of a value: how many pivots (ascending array, without the first shard's) are at or under it; null goes to shard 0."""
    return F.coalesce(F.size(F.filter(pivots, lambda p: p <= sub)), F.lit(0)).cast("int")
