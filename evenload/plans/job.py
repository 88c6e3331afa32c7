"""A whole job: plan, route, shuffle, reduce; with the balancer on or off."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame

from ..operators import measure, route
from ..operators.baselines import hashed
from ..operators.loadmodel import LinearLoad
from ..operators.reducers import check_class
from ..operators.sampler import KeyedInput
from ..operators.variance import Objective
from .placement import Limits, Options, PlanResult, build_plan


@dataclass
class Job:
    routed: DataFrame
    result: DataFrame
    plan: PlanResult | None

    def loads(self, slots: int, model: LinearLoad | None = None) -> DataFrame:
        return measure.slot_loads(self.routed, slots, model)


def run_job(
    inp: KeyedInput,
    slots: int,
    *aggregates: Column,
    balance: bool = True,
    objective: Objective = Objective(),
    model: LinearLoad = LinearLoad(),
    limits: Limits = Limits(),
    options: Options = Options(),
    plan: DataFrame | None = None,
    record_hash: Column | None = None,
    reducer: Callable[[DataFrame], DataFrame] | None = None,
    combiner: Callable[[DataFrame], DataFrame] | None = None,
    base_load: Sequence[float] | None = None,
) -> Job:
    """Reduce inp's mapped rows by (slot, key, shard) with aggregates, or with a reducer of the shuffled rows.

    The user's map and reducer are the same with and without balance. combiner: of routed rows, before they are sent; what it
    makes must keep slot, and the reducer must take it. plan: a saved plan, used instead of a new one.
    base_load: what each slot's target has already, in the model's unit.
    """
    mapped = inp.mapped()
    made = None
    if not balance:
        routed = hashed(mapped, slots)
    else:
        check_class(inp.distributive, options.split)
        if plan is None:
            made = build_plan(inp, slots, objective, model, limits, options, base_load)
            plan = made.frame(mapped.sparkSession)
        routed = route.route(mapped, plan, slots, record_hash, inp.sub if options.split == "range" else None, plan_rows=len(made.rows) if made else None)
    shuffled = route.shuffle_by_slot(combiner(routed) if combiner else routed, slots)
    result = reducer(shuffled) if reducer else shuffled.groupBy("slot", "bkey", "shard").agg(*aggregates)
    return Job(routed, result, made)
