"""Packing: items with loads onto slots, so that the fullest slot is as empty as it can be.

Items are the plan's rows (bounded by slots and tier cut-offs, not by the data), so the packers are driver code; snake() also
has a form for rows that stay distributed.
"""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable, Sequence
from itertools import product

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Packer = Callable[[Sequence[float], int, Sequence[float] | None], list[int]]


def _order(loads: Sequence[float]) -> list[int]:
    return sorted(range(len(loads)), key=lambda i: (-loads[i], i))


def largest_first(loads: Sequence[float], slots: int, base: Sequence[float] | None = None) -> list[int]:
    """Each item, from the largest on, to the least loaded slot (the lowest number at ties). base: load the slots have already."""
    heap = [((base[s] if base else 0.0), s) for s in range(slots)]
    heapq.heapify(heap)
    out = [0] * len(loads)
    for i in _order(loads):
        load, s = heap[0]
        out[i] = s
        heapq.heapreplace(heap, (load + loads[i], s))
    return out


def multifit(loads: Sequence[float], slots: int, base: Sequence[float] | None = None, rounds: int = 30) -> list[int]:
    """First-fit decreasing under a slot capacity found by bisection; never worse than largest_first, which it starts from."""
    start = list(base or [0.0] * slots)
    best = largest_first(loads, slots, base)
    high = max(_sums(loads, best, slots, start), default=0.0)
    low = max([(sum(loads) + sum(start)) / slots, *loads, *start], default=0.0)
    order = _order(loads)
    for _ in range(rounds):
        if high - low <= 1e-9 * max(high, 1.0):
            break
        cap, fill, put = (low + high) / 2, list(start), [-1] * len(loads)
        for i in order:
            s = next((s for s in range(slots) if fill[s] + loads[i] <= cap), None)
            if s is None:
                low = cap
                break
            fill[s] += loads[i]
            put[i] = s
        else:
            best, high = put, max(fill)
    return best


def snake(loads: Sequence[float], slots: int, base: Sequence[float] | None = None) -> list[int]:
    """Deal the sorted items there and back; no loads are looked at, so it needs no loop over slots."""
    out = [0] * len(loads)
    for rank, i in enumerate(_order(loads)):
        lap, at = divmod(rank, slots)
        out[i] = at if lap % 2 == 0 else slots - 1 - at
    return out


def snake_rows(items: DataFrame, slots: int, load: str = "load", key: str = "bkey") -> DataFrame:
    """snake() for items that stay distributed (adds slot); they are ranked within ranges of the load, not in one task."""
    spark = items.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sortd = items.repartitionByRange(parts, F.desc(load), key).sortWithinPartitions(F.desc(load), key).withColumn("__p", F.spark_partition_id())
    counts = {r[0]: r[1] for r in sortd.groupBy("__p").count().collect()}
    before, sofar = {}, 0
    for p in sorted(counts):
        before[p] = sofar
        sofar += counts[p]
    start = F.element_at(F.create_map(*[F.lit(x) for kv in before.items() for x in kv]), F.col("__p")) if before else F.lit(0)
    rank = start + F.row_number().over(Window.partitionBy("__p").orderBy(F.desc(load), key)) - 1
    ranked = sortd.withColumn("__r", rank)
    lap, at = F.floor(F.col("__r") / slots), F.pmod(F.col("__r"), F.lit(slots))
    return ranked.withColumn("slot", F.when(lap % 2 == 0, at).otherwise(slots - 1 - at).cast("int")).drop("__p", "__r")


def variance_aware(means: Sequence[float], variances: Sequence[float], slots: int, z: float = 2.0, base: Sequence[float] | None = None) -> list[int]:
    """Largest first by mean + z deviations, each to the slot whose own mean + z deviations is then least."""
    mean, var = list(base or [0.0] * slots), [0.0] * slots
    out = [0] * len(means)
    for i in sorted(range(len(means)), key=lambda i: (-(means[i] + z * math.sqrt(variances[i])), i)):
        s = min(range(slots), key=lambda s: (mean[s] + means[i] + z * math.sqrt(var[s] + variances[i]), s))
        mean[s] += means[i]
        var[s] += variances[i]
        out[i] = s
    return out


def risk_weight(mean: float, variance: float, weight: str = "mean", z: float = 2.0) -> float:
    """What a packer that knows nothing of sampling is given for an item."""
    return {"mean": mean, "mean_plus_2var": mean + 2 * variance, "mean_plus_z_sd": mean + z * math.sqrt(variance)}[weight]


def best_possible(loads: Sequence[float], slots: int) -> float:
    """The least makespan, by trying all placements; for a few items only."""
    if len(loads) > 12:
        raise ValueError("only for small instances")
    return min(max(_sums(loads, put, slots, [0.0] * slots)) for put in product(range(slots), repeat=len(loads))) if loads else 0.0


def _sums(loads: Sequence[float], put: Sequence[int], slots: int, base: Sequence[float]) -> list[float]:
    out = list(base)
    for load, s in zip(loads, put, strict=True):
        out[s] += load
    return out


PACKERS: dict[str, Packer] = {"largest_first": largest_first, "multifit": multifit, "snake": snake}
