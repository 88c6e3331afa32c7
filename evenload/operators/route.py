"""Sending every record to its slot with one direct shuffle."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.keying import hash_slot

#: A plan with more rows than this isn't broadcast but joined by shuffle. A row is some 100 bytes.
BROADCAST_ROWS = 1_000_000


def lookup(plan: DataFrame) -> DataFrame:
    """The plan as one row a key: kind, slots by shard, pivots, and where weighted shards begin among 2^32 hash values."""
    shard = F.sort_array(F.collect_list(F.struct("shard", "slot", "lo", "hi", "e_load")))
    loads = F.col("__s.e_load")
    sofar = F.transform(F.sequence(F.lit(1), F.size(loads)), lambda k: F.aggregate(F.slice(loads, F.lit(1), k), F.lit(0.0), lambda a, x: a + x))
    begins = F.transform(F.slice(sofar, F.lit(1), F.size(sofar) - 1), lambda x: F.floor(x / F.element_at(sofar, -1) * F.lit(2.0**32)))
    return plan.groupBy("bkey").agg(F.first("kind").alias("__kind"), shard.alias("__s")).select(
        "bkey", "__kind", F.col("__s.slot").alias("__slots"), F.filter(F.col("__s.lo"), lambda x: x.isNotNull()).alias("__pivots"),
        F.when(F.col("__kind") == "weighted", begins).alias("__begins"),
    )


def route(
    df: DataFrame,
    plan: DataFrame,
    slots: int,
    record_hash: Column | None = None,
    sub: str | None = None,
    other: Callable[[Column, int], Column] = hash_slot,
    plan_rows: int | None = None,
) -> DataFrame:
    """df with shard int and slot int.

    A key of the plan goes to its slot, or, if split, to that of its shard; all other keys are hashed by other(key, slots).
    A lookup, nothing depends on chance, so a retried task sends its rows to the same slots. The plan is broadcast if it is
    known to be small, which plans are by their cut-offs.
    """
    rows = plan.count() if plan_rows is None else plan_rows
    known = lookup(plan)
    known = F.broadcast(known) if rows <= BROADCAST_ROWS else known
    whole = record_hash if record_hash is not None else F.xxhash64(*df.columns)
    by_range = F.coalesce(F.size(F.filter(F.col("__pivots"), lambda p: p <= F.col(sub))), F.lit(0)) if sub else F.lit(0)
    number = F.pmod(F.xxhash64("__h"), F.lit(1 << 32))  # uniform, whatever the record hash
    by_weight = F.size(F.filter(F.col("__begins"), lambda b: b <= number))
    marked = df.withColumn("__h", whole).join(known.withColumnRenamed("bkey", "__key"), F.col("bkey").eqNullSafe(F.col("__key")), "left")
    shard = F.when(F.col("__kind") == "hash", F.pmod(F.col("__h"), F.size("__slots"))).when(F.col("__kind") == "range", by_range).when(F.col("__kind") == "weighted", by_weight).otherwise(0).cast("int")
    placed = marked.withColumn("shard", shard)
    slot = F.coalesce(F.get(F.col("__slots"), F.col("shard")), other(F.col("bkey"), slots)).cast("int")
    return placed.withColumn("slot", slot).drop("__h", "__key", "__kind", "__slots", "__pivots", "__begins")


def shuffle_by_slot(routed: DataFrame, slots: int, order: list[str] | None = None) -> DataFrame:
    """One partition a slot; adaptive execution doesn't merge them. Keep slot in every later key, or the placement is lost."""
    out = routed.repartitionById(slots, "slot")
    return out.sortWithinPartitions(*order) if order else out


def reduce_slots(routed: DataFrame, slots: int, *aggregates: Column) -> DataFrame:
    """Rows (slot, bkey, shard, aggregates), reduced where they were sent: no second exchange."""
    return shuffle_by_slot(routed, slots).groupBy("slot", "bkey", "shard").agg(*aggregates)
