"""Joins of a skewed side with any other: heavy keys' rows are spread, the other side's rows of these keys are copied to all their slots."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keying import hash_slot
from .route import BROADCAST_ROWS, lookup, route

#: Joins that keep the split side's rows, or need matches only.
KINDS = ("inner", "left", "left_outer", "left_semi", "left_anti")


def replicate(other: DataFrame, plan: DataFrame, slots: int, key: str, other_slot: Callable[[Column, int], Column] = hash_slot) -> DataFrame:
    """other with slot: a row for each different slot of its key; only split keys are copied."""
    known = lookup(plan)
    known = F.broadcast(known) if plan.count() <= BROADCAST_ROWS else known
    marked = other.join(known.select(F.col("bkey").alias("__key"), "__slots"), F.col(key).eqNullSafe(F.col("__key")), "left")
    places = F.coalesce(F.array_distinct("__slots"), F.array(other_slot(F.col(key), slots)))
    return marked.withColumn("slot", F.explode(places)).drop("__key", "__slots")


def split_join(
    skewed: DataFrame,
    other: DataFrame,
    plan: DataFrame,
    slots: int,
    other_key: str,
    how: str = "inner",
    record_hash: Column | None = None,
    other_slot: Callable[[Column, int], Column] = hash_slot,
) -> DataFrame:
    """skewed (with bkey) joined to other on bkey = other_key, each slot joining what it has.

    Kinds that keep unmatched rows of other would see them once a slot, and are refused. Result columns: skewed's, then
    other's without its key (not for semi and anti joins).
    """
    if how not in KINDS:
        raise ValueError(f"{how} isn't valid when the left side is split; use one of {KINDS}")
    left = route(skewed, plan, slots, record_hash, other=other_slot).drop("shard").repartitionById(slots, "slot")
    right = replicate(other, plan, slots, other_key, other_slot).withColumnRenamed(other_key, "__k").withColumnRenamed("slot", "__slot").repartitionById(slots, "__slot")
    joined = left.join(right, (left["slot"] == right["__slot"]) & (left["bkey"] == right["__k"]), how)
    return joined.drop("slot", "__slot", "__k")


def tag_sources(**sources: DataFrame) -> DataFrame:
    """Inputs of one join under each other with src, so that one sampler sees each key's load by source."""
    out = None
    for name, df in sources.items():
        tagged = df.withColumn("src", F.lit(name))
        out = tagged if out is None else out.unionByName(tagged, allowMissingColumns=True)
    return out
