"""What the balancer is compared with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keying import hash_slot, md5_number
from ..plans.placement import Limits, Options, PlanResult, Row, build_plan, place
from .loadmodel import LinearLoad
from .sampler import KeyedInput, key_stats
from .variance import Objective


def hashed(df: DataFrame, slots: int, by: Callable[[Column, int], Column] = hash_slot) -> DataFrame:
    """Every key to the slot of its hash."""
    return df.withColumn("slot", by(F.col("bkey"), slots)).withColumn("shard", F.lit(0))


def identity(df: DataFrame, first: int = 1) -> DataFrame:
    """One key a slot: keys are the numbers first, first + 1, ..."""
    return df.withColumn("slot", (F.col("bkey") - first).cast("int")).withColumn("shard", F.lit(0))


def fixed_sample_ranges(df: DataFrame, sub: str, slots: int, every: int, by: Column | None = None) -> DataFrame:
    """A sort's sampler: a fixed share of rows (one in every), cut at equal counts. Rows (slot, lo).

    No objective, no test: the user has to know how many rows are enough.
    """
    number = by if by is not None else md5_number(F.col(sub))
    picked = df.where(F.pmod(number, F.lit(every)) == 0).groupBy(sub).agg(F.count("*").alias("n"))
    parts = Window.orderBy(sub).rowsBetween(Window.unboundedPreceding, 0)
    total = picked.agg(F.sum("n").alias("t"))
    run = picked.withColumn("upto", F.sum("n").over(parts)).crossJoin(F.broadcast(total))
    slot = F.least(F.floor((F.col("upto") - 1) * slots / F.col("t")), F.lit(slots - 1)).cast("int")
    return run.withColumn("slot", slot).groupBy("slot").agg(F.min(sub).alias("lo"))


def input_space_stats(docs: DataFrame, key: str) -> DataFrame:
    """Key statistics of the input rows, before the map: what a sampler that doesn't run the map would see."""
    return docs.groupBy(F.col(key).alias("bkey")).agg(F.count("*").alias("n"))


def random_rows(df: DataFrame, id_col: str, share: float, seed: int = 0) -> DataFrame:
    """A share of the rows of every block; every block is read for it."""
    at = md5_number(F.concat(F.lit(f"{seed}|"), F.col(id_col).cast("string")))
    return df.where(at < int(share * 2**32))


def fixed_sample_plan(inp: KeyedInput, slots: int, records: int, options: Options | None = None) -> PlanResult:
    """One round of about so many records, however certain or not it makes the loads: the user has to know how many are enough."""
    return build_plan(inp, slots, limits=Limits(min_records=records, records=1, max_rounds=1), options=options or Options())


def exact_plan(mapped: DataFrame, slots: int, model: LinearLoad = LinearLoad(), options: Options | None = None) -> list[Row]:
    """The plan from all keys' true statistics, which a real job can't afford."""
    options = options or Options(s=1.0, light_budget=0.0)
    stats = [(r.bkey, r.n, r.bytes or 0, r.bytes_sq or 0.0) for r in key_stats(mapped).orderBy("bkey").collect()]
    total = sum(s[1] for s in stats)
    return place(stats, slots, total, total, Objective(), model, options)[0]


def pack_only(mapped: DataFrame, slots: int, model: LinearLoad = LinearLoad()) -> list[Row]:
    """Packing without splitting."""
    return exact_plan(mapped, slots, model, Options(split="never", light_budget=0.0))


def split_only(df: DataFrame, slots: int, heavy_shards: dict, record: Column, by: Callable[[Column, int], Column] = hash_slot) -> DataFrame:
    """Splitting without packing: the shards of heavy keys are hashed like keys."""
    q = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for kv in heavy_shards.items() for x in kv]), F.col("bkey")), F.lit(1)) if heavy_shards else F.lit(1)
    sharded = df.withColumn("shard", F.pmod(record, q).cast("int"))
    return sharded.withColumn("slot", by(F.concat_ws("|", F.col("bkey").cast("string"), F.col("shard").cast("string")), slots))
