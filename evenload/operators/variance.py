"""How uncertain estimated loads are, and when that is good enough.

p is a key's share of the sampled records, n the sample, t the total of records, q the number of shards of a split key.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from statistics import NormalDist


def count_moments(p: float, t: float, n: float | None = None, mode: str = "predictive", finite: bool = False) -> tuple[float, float]:
    """Mean and variance of a whole key's records. 'printed': the binomial's; 'predictive': and that of the estimate of p."""
    var = t * p * (1 - p)
    if mode == "predictive" and n:
        left = max(0.0, (t - n) / (t - 1)) if finite and t > 1 else 1.0
        var += t * t * p * (1 - p) / n * left
    return t * p, var


def range_shard_moments(q: float, n: float, p: float, t: float, form: str = "exact") -> tuple[float, float]:
    """Records of one of q shards with sampled pivots. 'printed' is the paper's closed form, an upper bound of the exact variance."""
    mean = t * p / q
    pivots = t * t * p / (q * q * n)
    if form == "printed":
        return mean, mean + t * p * (1 - 2 * p) / (q * q) + pivots * q
    return mean, mean - t * p * p / (q * q) + pivots * q * (1 - 1 / q)


def hash_shard_moments(q: float, p: float, t: float, n: float | None = None) -> tuple[float, float]:
    """Records of one of q hash shards: no pivots, so no variance of pivots."""
    var = t * (p / q) * (1 - p / q)
    if n:
        var += t * t * p * (1 - p) / (n * q * q)
    return t * p / q, var


def load_moments(count: tuple[float, float], model, mean_bytes: float, var_bytes: float, constants: str = "derived") -> tuple[float, float]:
    """Mean and variance of a load, by the model, from those of the records and of a record's bytes."""
    return model.moments(count, mean_bytes, var_bytes, constants)


@dataclass(frozen=True)
class Objective:
    """No slot may exceed (1 + delta) times its expected load, with confidence alpha: for all slots jointly, or for each."""

    delta: float = 0.1
    alpha: float = 0.95
    quantile_mode: str = "joint"

    def probability(self, slots: int) -> float:
        return self.alpha ** (1 / slots) if self.quantile_mode == "joint" else self.alpha

    def threshold(self, slots: int, model=None, n: int = 0) -> float:
        """The squared coefficient of variation that a slot's load may have."""
        z = model.quantile(self.probability(slots), n) if model else NormalDist().inv_cdf(self.probability(slots))
        return (self.delta / z) ** 2


def stop_test(loads: Iterable[tuple[float, float]], limit: float) -> tuple[bool, float]:
    """Whether every slot's (mean, variance) passes, and the largest squared coefficient of variation."""
    worst = max((v / (e * e) if e > 0 else 0.0 for e, v in loads), default=0.0)
    return worst <= limit, worst


def required_sample(slots: int, shards_per_slot: float, t: float, limit: float, fixed_variance: float | None = None, shard_load: float | None = None) -> float:
    """Records to sample so that slots made of equal range shards pass; infinite if no sample is enough.

    fixed_variance: the part of a shard's variance that no sample removes; the default is the binomial's.
    """
    k = shards_per_slot
    f0 = shard_load if shard_load is not None else t / (slots * k)
    f1 = fixed_variance if fixed_variance is not None else f0
    room = slots * k * (k * f0 * f0 * limit - f1)
    return math.inf if room <= 0 else t * t / room


def required_for(now: Sequence[tuple[float, float]], everything: Sequence[tuple[float, float]], n: float, t: float, limit: float, finite: bool = False) -> float:
    """Records to sample so that this plan passes: the largest number that any slot needs, infinite if no sample is enough.

    now: each slot's (mean, variance) from a sample of n; everything: the part of it that no sample removes. The rest falls as
    1 / n, or, with the finite population's correction, as 1 / n - 1 / t.
    """
    need = 0.0
    for (e, v), (_, fixed) in zip(now, everything, strict=True):
        room, sampled = limit * e * e - fixed, max(0.0, v - fixed)
        if e <= 0 or sampled <= 0 <= room:
            continue
        if room <= 0:
            return math.inf
        left = 1 / n - (1 / t if finite else 0.0)
        if left > 0:
            need = max(need, 1 / (room * left / sampled + (1 / t if finite else 0.0)))
    return need


def least_overload(everything: Sequence[tuple[float, float]], z: float) -> float:
    """The smallest overload that this plan can promise, with everything sampled."""
    return max((z * math.sqrt(v) / e for e, v in everything if e > 0), default=0.0)


def delta_min(slots: int, shards_per_slot: float, t: float, z: float, fixed_variance: float | None = None) -> float:
    """The smallest overload that can be promised, with everything sampled."""
    k = shards_per_slot
    f0 = t / (slots * k)
    f1 = fixed_variance if fixed_variance is not None else f0
    return z * math.sqrt(k * f1 + t / slots) / (k * f0)


def mean_is_certain(n: float, total: float, total_sq: float, relative: float, alpha: float = 0.95) -> bool:
    """Whether a mean (of bytes a record, say) is known to the relative error asked for; then it may be taken as a constant."""
    if n < 2 or total <= 0:
        return False
    mean = total / n
    var = max(0.0, total_sq / n - mean * mean) * n / (n - 1)
    return NormalDist().inv_cdf((1 + alpha) / 2) * math.sqrt(var / n) <= relative * mean
