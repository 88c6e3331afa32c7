"""Key loads of streams, balanced writes of micro-batches, and plans that are made anew when they no longer fit."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..operators import measure
from ..operators.route import route, shuffle_by_slot


def file_stream(spark: SparkSession, path: str, schema: StructType, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def tumbling(df: DataFrame, time: str, width: str, *keys: str, late: str | None = None) -> DataFrame:
    """Records by window and key. late: how long a window waits for late rows, if df streams."""
    timed = df.withWatermark(time, late) if late else df
    return timed.groupBy(F.window(time, width).alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def sliding(df: DataFrame, time: str, width: str, step: str, *keys: str, late: str | None = None) -> DataFrame:
    timed = df.withWatermark(time, late) if late else df
    return timed.groupBy(F.window(time, width, step).alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), *keys, "n")


def sessions(df: DataFrame, time: str, gap: str, *keys: str, late: str | None = None) -> DataFrame:
    timed = df.withWatermark(time, late) if late else df
    grouped = timed.groupBy(F.session_window(time, gap).alias("w"), *keys).agg(F.count("*").alias("n"))
    return grouped.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n")


def without_repeats(df: DataFrame, time: str, late: str, *keys: str) -> DataFrame:
    return df.withWatermark(time, late).dropDuplicatesWithinWatermark(list(keys))


def with_plan(df: DataFrame, plan: DataFrame, slots: int, record_hash: Column | None = None) -> DataFrame:
    """A stream joined to a static plan: every row with its slot."""
    return route(df, plan, slots, record_hash)


class BalancedSink:
    """For foreachBatch: routes each micro-batch by the current plan, writes it by slot, and has a new plan made when the
    batches' load factor shows that the old one doesn't fit.

    Loads by slot add up over batches since the plan was made; that is slots numbers on the driver.
    """

    def __init__(self, path: str, slots: int, make_plan: Callable[[DataFrame], DataFrame], limit: float, record: Callable[[DataFrame], Column] | None = None, least: int = 1000):
        self.path, self.slots, self.make_plan, self.limit, self.record, self.least = path, slots, make_plan, limit, record, least
        self.plan: DataFrame | None = None
        self.loads = [0] * slots
        self.factors: list[float] = []
        self.plans = 0

    def __call__(self, batch: DataFrame, number: int) -> None:
        if batch.isEmpty():
            return
        if self.plan is None or self._uneven():
            self.plan = self.make_plan(batch)
            self.loads = [0] * self.slots
            self.plans += 1
        routed = route(batch, self.plan, self.slots, self.record(batch) if self.record else None)
        shuffle_by_slot(routed, self.slots).write.mode("overwrite").parquet(f"{self.path}/batch={number}")
        written = batch.sparkSession.read.parquet(f"{self.path}/batch={number}")
        for r in written.groupBy("slot").count().collect():
            self.loads[r[0]] += r[1]
        self.factors.append(max(self.loads) * self.slots / max(1, sum(self.loads)))

    def _uneven(self) -> bool:
        total = sum(self.loads)
        return total >= self.least and max(self.loads) * self.slots / total > self.limit


def counts_by_state(df: DataFrame, key: str):
    """Running counts by key in a stateful operator: rows (key, n) for each key of each micro-batch."""
    import pandas as pd

    def run(k, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({key: [k[0]], "n": [n]})

    kind = df.schema[key].dataType.simpleString()
    return df.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, n long", "n long", "update", "NoTimeout")


def load_factor_of(batch: DataFrame, slots: int) -> DataFrame:
    return measure.load_factors(measure.slot_loads(batch, slots), "stream")
