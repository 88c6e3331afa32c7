"""How even it got."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def slot_loads(routed: DataFrame, slots: int, model=None) -> DataFrame:
    """Rows (slot, keys, records, bytes, load) of all slots, empty ones too. Keys are counted after a map-side combine by key."""
    per = routed.groupBy("slot", "bkey").agg(F.count("*").alias("n"), F.sum("nbytes").alias("b"))
    got = per.groupBy("slot").agg(F.count("*").alias("keys"), F.sum("n").alias("records"), F.sum("b").alias("bytes"))
    every = routed.sparkSession.range(slots).select(F.col("id").cast("int").alias("slot"))
    zero = lambda c: F.coalesce(c, F.lit(0).cast("long")).alias(c)
    out = every.join(got, "slot", "left").select("slot", *(zero(c) for c in ("keys", "records", "bytes")))
    load = model.slot(F.col("keys"), F.col("records"), F.col("bytes")) if model else F.col("records")
    return out.withColumn("load", load.cast("double"))


def load_factors(loads: DataFrame, method: str, load: str = "load") -> DataFrame:
    """One row (method, slots, max_load, mean_load, load_factor, overload_mean, overload_max).

    The load factor is the largest load over the mean; overload_mean = factor - 1 is against the mean, overload_max = 1 - 1 / factor
    is the part of the largest slot that is too much.
    """
    one = loads.agg(F.count("*").alias("slots"), F.max(load).alias("max_load"), F.avg(load).alias("mean_load"))
    factor = F.col("max_load") / F.col("mean_load")
    return one.select(F.lit(method).alias("method"), "slots", "max_load", "mean_load", F.round(factor, 6).alias("load_factor"), F.round(factor - 1, 6).alias("overload_mean"), F.round(1 - 1 / factor, 6).alias("overload_max"))


def key_share(stats: DataFrame, n: str = "n") -> DataFrame:
    """Each key's share of all records. The total is an aggregate of its own, so no window gathers all keys in one task."""
    total = stats.agg(F.sum(n).alias("__t"))
    return stats.crossJoin(F.broadcast(total)).select("bkey", n, F.round(F.col(n) / F.col("__t"), 9).alias("share"))


def estimate_error(sampled: DataFrame, true: DataFrame, total: float) -> DataFrame:
    """Per true key: estimated and true records and the relative error; unsampled keys are estimated as 0."""
    share = F.broadcast(sampled.agg(F.sum("n").alias("__s")))
    both = true.select("bkey", F.col("n").alias("true_n")).join(sampled.select("bkey", F.col("n").alias("sampled_n")), "bkey", "left").crossJoin(share)
    e = F.coalesce(F.col("sampled_n"), F.lit(0)) * F.lit(float(total)) / F.col("__s")
    return both.select("bkey", "true_n", F.round(e, 6).alias("estimate"), F.round((e - F.col("true_n")) / F.col("true_n"), 6).alias("error"))


def tier_profile(loads: DataFrame, slots: int, cutoff: float, load: str = "load") -> DataFrame:
    """Keys and share of load by tier: heavy (over the mean slot load), light (up to cutoff), middle."""
    total = loads.agg(F.sum(load).alias("__t"))
    tier = F.when(F.col(load) > F.col("__t") / slots, "heavy").when(F.col(load) <= cutoff, "light").otherwise("middle")
    return loads.crossJoin(F.broadcast(total)).groupBy(tier.alias("tier")).agg(F.count("*").alias("keys"), F.round(F.sum(load) / F.first("__t"), 9).alias("share"))


def running_share(loads: DataFrame, load: str = "load", key: str = "bkey", top: int = 1000) -> DataFrame:
    """The heaviest keys with the share that they and all heavier ones have; a report of top keys."""
    total = loads.agg(F.sum(load).alias("__t"))
    first = loads.orderBy(F.desc(load), key).limit(top).crossJoin(F.broadcast(total))
    run = F.sum(load).over(Window.orderBy(F.desc(load), key).rowsBetween(Window.unboundedPreceding, 0))
    return first.select(key, load, F.round(run / F.col("__t"), 9).alias("running_share"))


TASK_LOG = """Event string, `Stage ID` int, `Task Info` struct<Index: int, `Launch Time`: bigint, `Finish Time`: bigint>,
`Task Metrics` struct<`Executor Run Time`: bigint, `Disk Bytes Spilled`: bigint,
`Shuffle Read Metrics`: struct<`Remote Bytes Read`: bigint, `Local Bytes Read`: bigint, `Fetch Wait Time`: bigint, `Total Records Read`: bigint>,
`Output Metrics`: struct<`Bytes Written`: bigint>>"""


def task_times(spark: SparkSession, event_log: str) -> DataFrame:
    """Rows (stage, slot, run_ms, fetch_wait_ms, records, read_bytes, spilled_bytes, written_bytes) from Spark's event log.

    After the direct shuffle a task's index is its slot, so these are the parts of each slot's load: fetch, merge, reduce, write.
    """
    log = spark.read.schema(TASK_LOG).json(event_log).where("Event = 'SparkListenerTaskEnd'")
    m, r = F.col("`Task Metrics`"), F.col("`Task Metrics`.`Shuffle Read Metrics`")
    return log.select(
        F.col("`Stage ID`").alias("stage"), F.col("`Task Info`.Index").alias("slot"), m["Executor Run Time"].alias("run_ms"),
        r["Fetch Wait Time"].alias("fetch_wait_ms"), r["Total Records Read"].alias("records"),
        (r["Remote Bytes Read"] + r["Local Bytes Read"]).alias("read_bytes"), m["Disk Bytes Spilled"].alias("spilled_bytes"),
        m["Output Metrics"]["Bytes Written"].alias("written_bytes"),
    )
