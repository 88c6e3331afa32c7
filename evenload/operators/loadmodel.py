"""Load models: what a key with some records and bytes costs a slot.

A model is additive over keys (a slot's load is the sum of its keys' loads) and gives Columns, so it stays in generated code.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from statistics import NormalDist
from typing import Protocol

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class LoadModel(Protocol):
    """What a user's model has to offer. It may also have sample_size(slots, total, limit), else that is derived from the plan."""

    def expr(self, n: Column, nbytes: Column) -> Column:
        """The load of a key with so many records and bytes; more of either must not mean less."""
        ...

    def load(self, n: float, nbytes: float) -> float:
        """The same of numbers."""
        ...

    def moments(self, count: tuple[float, float], mean_bytes: float, var_bytes: float, constants: str) -> tuple[float, float]:
        """Expectation and variance of a key's load, from those of its records and of a record's bytes."""
        ...

    def quantile(self, probability: float, n: int) -> float:
        """The standardised slot load's inverse distribution function, from a sample of n."""
        ...

    def heavy(self, load: float, mean_slot_load: float) -> bool:
        """Whether a key is to be split; of Columns, a Column."""
        ...

    def validate(self) -> None:
        """Raise ValueError if the model can't be used."""
        ...


@dataclass(frozen=True)
class LinearLoad:
    """key_cost + record_cost * records + byte_cost * bytes, in one unit, for instance seconds."""

    key_cost: float = 0.0
    record_cost: float = 1.0
    byte_cost: float = 0.0
    #: 'normal', 'student', or an inverse distribution function, as empirical_quantile gives.
    distribution: str | Callable[[float], float] = "normal"

    def expr(self, n: Column, nbytes: Column) -> Column:
        return F.lit(self.key_cost) + F.lit(self.record_cost) * n + F.lit(self.byte_cost) * nbytes

    def load(self, n: float, nbytes: float) -> float:
        return self.key_cost + self.record_cost * n + self.byte_cost * nbytes

    def slot(self, keys: Column, n: Column, nbytes: Column) -> Column:
        """The load of a slot from its totals; equals the sum of its keys' loads."""
        return F.lit(self.key_cost) * keys + F.lit(self.record_cost) * n + F.lit(self.byte_cost) * nbytes

    def moments(self, count: tuple[float, float], mean_bytes: float, var_bytes: float, constants: str = "derived") -> tuple[float, float]:
        c1, per_variance = self.slope(mean_bytes, constants)
        return self.key_cost + math.sqrt(c1) * count[0], c1 * count[1] + per_variance * var_bytes * count[0]

    def quantile(self, probability: float, n: int = 0) -> float:
        if callable(self.distribution):
            return self.distribution(probability)
        z = NormalDist().inv_cdf(probability)
        if self.distribution == "student" and n > 4:
            # the first terms of the expansion of Student's quantile around the normal one
            f = n - 1
            return z + (z**3 + z) / (4 * f) + (5 * z**5 + 16 * z**3 + 3 * z) / (96 * f * f)
        return z

    def heavy(self, load, mean_slot_load):
        return load > mean_slot_load

    def slope(self, mean_bytes: float, constants: str = "derived") -> tuple[float, float]:
        """(c1, c2 per unit of byte variance): the squared mean cost of a record, and what its bytes' variance weighs.

        """
        if constants == "printed":
            return (self.key_cost + self.byte_cost * mean_bytes) ** 2, self.record_cost**2
        return (self.record_cost + self.byte_cost * mean_bytes) ** 2, self.byte_cost**2

    def validate(self) -> None:
        """More records or bytes must never mean less load."""
        if min(self.key_cost, self.record_cost, self.byte_cost) < 0 or self.record_cost + self.byte_cost <= 0:
            raise ValueError("weights must not be negative, and records or bytes must weigh something")

    @staticmethod
    def fit(timings: DataFrame) -> LinearLoad:
        """Least squares over rows (keys, records, bytes, seconds), one a task, by one aggregation of their products."""
        names = ("keys", "records", "bytes")
        cells = [F.sum(F.col(a).cast("double") * F.col(b)).alias(f"{a}_{b}") for a in names for b in (*names, "seconds")]
        row = timings.agg(*cells).first()
        a = [[row[f"{x}_{y}"] or 0.0 for y in (*names, "seconds")] for x in names]
        for i in range(3):
            a[i][i] += 1e-9 * (a[i][i] or 1.0)
        for i in range(3):
            p = max(range(i, 3), key=lambda r: abs(a[r][i]))
            a[i], a[p] = a[p], a[i]
            for r in range(3):
                if r != i and a[i][i]:
                    f = a[r][i] / a[i][i]
                    a[r] = [x - f * y for x, y in zip(a[r], a[i], strict=True)]
        w = [max(0.0, a[i][3] / a[i][i]) if a[i][i] else 0.0 for i in range(3)]
        return LinearLoad(*w)


#: Ready models: records only, bytes only, keys and records, all three.
PRESETS = {"records": LinearLoad(0, 1, 0), "bytes": LinearLoad(0, 0, 1), "keys_records": LinearLoad(1, 1, 0), "full": LinearLoad(10, 1, 0.01)}


def empirical_quantile(standardised: list[float]):
    """A slot-load distribution from earlier jobs: the inverse of the empirical distribution function."""
    known = sorted(standardised)
    return lambda probability: known[min(len(known) - 1, max(0, math.ceil(probability * len(known)) - 1))]


def scaled(stats: DataFrame, total: float) -> DataFrame:
    """Sampled key statistics (bkey, n, bytes, bytes_sq) blown up to a total of records: adds e_records and e_bytes."""
    share = F.col("n") / stats.agg(F.sum("n").alias("sampled")).first().sampled
    return stats.withColumn("e_records", F.lit(float(total)) * share).withColumn("e_bytes", F.col("bytes") * F.col("e_records") / F.col("n"))
