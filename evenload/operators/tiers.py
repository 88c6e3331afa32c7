"""Heavy, middle and light keys."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def heavy(loads: DataFrame, slots: int, load: str = "load", rule=None) -> DataFrame:
    """Keys with more than the mean load of a slot, or for which rule(load, mean slot load), a Column, holds."""
    mean = loads.agg((F.sum(load) / slots).alias("__a"))
    test = rule or (lambda x, a: x > a)
    return loads.crossJoin(F.broadcast(mean)).where(test(F.col(load), F.col("__a"))).drop("__a")


def light_cutoff(loads: Sequence[float], slots: int, budget: float, total: float | None = None) -> tuple[float, float]:
    """(u, phi): keys of load up to u times the mean slot load may be hashed; phi is their share of all load.

    Hashed, they vary a slot's load by phi * u at most (squared, against the mean); the largest u with phi * u <= budget.
    """
    total = total if total is not None else sum(loads)
    if total <= 0:
        return 0.0, 1.0
    mean, sofar, best = total / slots, max(0.0, total - sum(loads)), (0.0, max(0.0, 1 - sum(loads) / total))
    ordered = sorted(loads)
    for k, x in enumerate(ordered):
        sofar += x
        if k + 1 < len(ordered) and ordered[k + 1] == x:
            continue
        u, phi = x / mean, sofar / total
        if phi * u > budget:
            break
        best = (u, phi)
    return best


#: Loads within a part in so many of each other are one step of the cut-off.
STEPS = 1000


def light_steps(loads: DataFrame, load: str = "load") -> list[tuple[float, float, int]]:
    """(largest load, sum, keys) of keys of about equal loads, ascending: some thousands of steps, whatever the number of keys."""
    step = F.floor(F.log(F.col(load)) * STEPS)
    found = loads.where(F.col(load) > 0).groupBy(step.alias("s")).agg(F.max(load).alias("x"), F.sum(load).alias("mass"), F.count("*").alias("k")).collect()
    return sorted((r.x, r.mass, r.k) for r in found)


def light_cutoff_of(steps: Sequence[tuple[float, float, int]], slots: int, budget: float) -> tuple[float, float]:
    """light_cutoff() of such steps."""
    total = math.fsum(m for _, m, _ in steps)
    if total <= 0:
        return 0.0, 1.0
    sofar, best = 0.0, (0.0, 0.0)
    for x, mass, _ in steps:
        sofar += mass
        u, phi = x * slots / total, min(1.0, sofar / total)
        if phi * u > budget:
            break
        best = (u, phi)
    return best


def light_cutoff_rows(loads: DataFrame, slots: int, budget: float, load: str = "load") -> DataFrame:
    """The same over distributed loads, as one row (cutoff, light_share, plan_rows).

    Equal loads are one step, so what is ordered as a whole is the distinct loads; counts of words or records are few distinct
    numbers whatever the number of keys.
    """
    steps = loads.groupBy(F.col(load).alias("x")).agg(F.count("*").alias("k"))
    run = steps.withColumn("mass", F.sum(F.col("x") * F.col("k")).over(Window.orderBy("x").rowsBetween(Window.unboundedPreceding, 0)))
    total = steps.agg(F.sum(F.col("x") * F.col("k")).alias("total"), F.sum("k").alias("keys"))
    each = run.crossJoin(F.broadcast(total)).withColumn("ok", (F.col("mass") / F.col("total")) * (F.col("x") * slots / F.col("total")) <= budget)
    best = each.where("ok").agg(F.coalesce(F.max("x"), F.lit(0)).alias("cutoff"), F.coalesce(F.max("mass"), F.lit(0)).alias("mass"), F.sum("k").alias("light"))
    return best.crossJoin(F.broadcast(total)).select("cutoff", (F.col("mass") / F.col("total")).alias("light_share"), (F.col("keys") - F.coalesce("light", F.lit(0))).alias("plan_rows"))


def unseen_share(stats: DataFrame) -> DataFrame:
    """The share of records whose keys the sample is likely to have missed: keys seen once, over records seen."""
    return stats.agg((F.sum(F.when(F.col("n") == 1, 1).otherwise(0)) / F.sum("n")).alias("unseen_share"))
