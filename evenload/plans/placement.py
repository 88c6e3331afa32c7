"""The placement plan, made in a progressive sampling loop that stops when every slot's load is certain enough."""

from __future__ import annotations

import hashlib
import math
import re
import time
from collections import defaultdict
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators import pack as packing
from ..operators.loadmodel import LinearLoad, LoadModel
from ..operators.sampler import KeyedInput, Sampling, design_effect, effective_sample, key_stats, merge_stats
from ..operators.split import range_pivots, shard_count, shard_weights
from ..operators.tiers import light_cutoff, light_cutoff_of, light_steps
from ..operators.variance import Objective, count_moments, hash_shard_moments, least_overload, load_moments, mean_is_certain, range_shard_moments, required_for, stop_test

#: The part of a slot's variance that hashed light keys may use up; the rest is for the sampled loads.
LIGHT_PART = 0.25
TRACE = "round int, share double, records long, max_cv2 double, limit double, passed boolean, n_required double, heavy int, middle int, light long, ms long"


@dataclass(frozen=True)
class Limits:
    """Where sampling starts, how it grows and where it gives up.

    on_unreachable: what to do once the plan's variance shows that no sample, or none within records, is enough: 'quit' without
    a plan, or 'best_effort': go on to best_effort_share of the input and keep the plan made so far.
    """

    min_records: int = 256
    growth: float = 1.6
    fraction: float = 1.0
    records: int | None = None
    seconds: float | None = None
    on_unreachable: str = "best_effort"
    best_effort_share: float = 0.1
    two_phase: bool = False
    max_rounds: int = 40


@dataclass(frozen=True)
class Options:
    """split: 'hash', 'weighted_hash' (shards of a whole part of the mean slot load, and one of the rest), 'range' or 'never'.

    side_error: ask that the mean bytes of a record are known to this relative error before stopping; then they count as constant.
    correlated: count the sample as the independent records it is worth; the mapped rows must have a column block.
    """

    split: str = "hash"
    s: float = 4.0
    min_shard_load: float = 0.0
    packer: str = "largest_first"
    weight: str = "mean"
    variance: str = "predictive"
    shard_variance: str = "exact"
    constants: str = "derived"
    finite: bool = True
    scope: str = "slot"
    seed: int = 0
    light_budget: float | None = None
    planned_factor: float | None = None
    heavy_rule: Callable[[float, float], bool] | None = None  # (load, mean slot load) -> whether to split; else the model's
    side_error: float | None = None
    correlated: bool = False


@dataclass(frozen=True)
class Row:
    bkey: object
    tier: str
    kind: str
    shard: int
    n_shards: int
    lo: object
    hi: object
    slot: int
    e_load: float
    v_load: float


@dataclass
class PlanResult:
    rows: list[Row]
    slots: int
    trace: list[tuple] = field(default_factory=list)
    reason: str = ""
    n_required: float = math.nan
    delta_min: float = math.nan
    planned_factor: float = math.nan
    fingerprint: str = ""
    side_certain: bool | None = None
    design_effect: float = 1.0
    sampled_bytes: int = 0
    key_type: T.DataType = field(default_factory=T.StringType)
    sub_type: T.DataType = field(default_factory=T.LongType)

    def schema(self) -> T.StructType:
        plain = T.StructType.fromDDL("tier string, kind string, shard int, n_shards int")
        rest = T.StructType.fromDDL("slot int, e_load double, v_load double")
        return T.StructType([T.StructField("bkey", self.key_type), *plain.fields, T.StructField("lo", self.sub_type), T.StructField("hi", self.sub_type), *rest.fields])

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([tuple(r.__dict__.values()) for r in self.rows], self.schema())

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace, TRACE)

    def save(self, spark: SparkSession, path: str) -> None:
        self.frame(spark).withColumns({"slots": F.lit(self.slots), "fingerprint": F.lit(self.fingerprint)}).write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str, fingerprint: str | None = None) -> DataFrame:
    """A saved plan; refused if it was made for another input or map."""
    df = spark.read.parquet(path)
    if fingerprint is not None and df.where(F.col("fingerprint") != fingerprint).limit(1).count():
        raise ValueError("the plan was made for another input")
    return df.drop("slots", "fingerprint")


def fingerprint(inp: KeyedInput) -> str:
    """Of the input's files and the map: its analysed plan, without the numbers that Spark gives to columns on each run."""
    plan = re.sub(r"#\d+L?|(?<=x_)\d+|plan_id=\d+", "", inp.mapped()._jdf.queryExecution().analyzed().toString())
    return hashlib.md5(("".join(sorted(inp.source.inputFiles())) + "|" + plan).encode()).hexdigest()


@dataclass
class Placed:
    """A plan: each slot's (mean, variance) of the load with hashed keys, the part of it that no sample removes, the planned load factor."""

    rows: list[Row]
    loads: list[tuple[float, float]]
    fixed: list[tuple[float, float]]
    planned: float


@dataclass(frozen=True)
class Light:
    """What is known of all keys together, where stats has those above the cut-off only."""

    u: float
    phi: float
    e_total: float
    records: int


def place(
    stats: Sequence[tuple],
    slots: int,
    total: float,
    sampled: float,
    objective: Objective,
    model: LoadModel,
    options: Options = Options(),
    pivots: dict | None = None,
    base_load: Sequence[float] | None = None,
) -> tuple[list[Row], list[tuple[float, float]], float]:
    """Rows of the plan, each slot's (mean, variance) with hashed keys, and the planned load factor; from sampled key statistics."""
    p = arrange(stats, slots, total, sampled, objective, model, options, pivots, base_load)
    return p.rows, p.loads, p.planned


def arrange(
    stats: Sequence[tuple],
    slots: int,
    total: float,
    sampled: float,
    objective: Objective,
    model: LoadModel,
    options: Options = Options(),
    pivots: dict | None = None,
    base_load: Sequence[float] | None = None,
    light: Light | None = None,
    known_bytes: bool = False,
) -> Placed:
    """The plan from sampled key statistics (key, n, bytes, bytes_sq): of all keys, or, with light, of those above the cut-off.

    Moments of shards of one key on one slot are not added as if they were independent: m of q shards on a slot are one shard of
    m / q of the key. sampled: how many independent records the sample is worth. known_bytes: a record's bytes are constant.
    """
    c = options
    n_all = light.records if light else sum(s[1] for s in stats)
    moments, e_sum = [], 0.0
    for key, n, b, bb in stats:
        p, mean = n / n_all, b / n
        var_b = 0.0 if known_bytes else max(0.0, bb / n - mean * mean)
        e, v = load_moments(count_moments(p, total, sampled, c.variance, c.finite), model, mean, var_b, c.constants)
        moments.append((key, p, mean, var_b, e, v))
        e_sum += e
    e_total = light.e_total if light else e_sum
    a = e_total / slots
    limit = objective.threshold(slots, model, int(min(sampled, 1 << 60)))
    budget = c.light_budget if c.light_budget is not None else LIGHT_PART * limit
    u, phi = (light.u, light.phi) if light else light_cutoff([m[4] for m in moments], slots, budget, e_total)
    items: list[Row] = []
    for key, p, mean, var_b, e, v in moments:
        big = c.heavy_rule(e, a) if c.heavy_rule else bool(model.heavy(e, a))
        if big and c.split != "never":
            q = shard_count(e, a, c.s, c.min_shard_load)
            cuts = (pivots or {}).get(key) if c.split == "range" else None
            if c.split == "range" and cuts is not None:
                q = len(cuts) + 1
            if q > 1:
                kind = {"range": "range", "weighted_hash": "weighted"}.get(c.split, "hash")
                parts = shard_weights(e, a / c.s, q) if kind == "weighted" else [1 / q] * q
                edges = [None, *(cuts or [None] * (q - 1)), None]
                for k, w in enumerate(parts):
                    se, sv = _shard(kind, 1 / w, p, mean, var_b, total, sampled, c, model)
                    items.append(Row(key, "heavy", kind, k, q, edges[k], edges[k + 1], -1, se, sv))
                continue
        if e > u * a:
            items.append(Row(key, "heavy" if big else "middle", "whole", 0, 1, None, None, -1, e, v))
    base = [phi * a + (base_load[s] if base_load else 0.0) for s in range(slots)]
    if c.packer == "variance_aware":
        put = packing.variance_aware([r.e_load for r in items], [r.v_load for r in items], slots, base=base)
    else:
        put = packing.PACKERS[c.packer]([packing.risk_weight(r.e_load, r.v_load, c.weight) for r in items], slots, base)
    rows = [replace(r, slot=s) for r, s in zip(items, put, strict=True)]
    known = {m[0]: m for m in moments}
    loads, fixed = (slot_moments(rows, slots, phi * a, u, a, known, total, n, c, model) for n in (sampled, math.inf))
    return Placed(rows, loads, fixed, max((e for e, _ in _sums(rows, base)), default=0.0) / a if a else math.nan)


def _shard(kind: str, q: float, p: float, mean: float, var_b: float, total: float, sampled: float, c: Options, model) -> tuple[float, float]:
    """Moments of a shard with 1 / q of a key's records."""
    if kind == "whole":
        counts = count_moments(p, total, sampled, c.variance, c.finite)
    elif kind == "range":
        counts = range_shard_moments(q, sampled, p, total, c.shard_variance)
    else:
        counts = hash_shard_moments(q, p, total, sampled)
    return load_moments(counts, model, mean, var_b, c.constants)


def _sums(rows: Sequence[Row], base: Sequence[float]) -> list[tuple[float, float]]:
    out = [[b, 0.0] for b in base]
    for r in rows:
        out[r.slot][0] += r.e_load
        out[r.slot][1] += r.v_load
    return [tuple(x) for x in out]


def collapse_shards(rows: Sequence[Row]) -> dict[tuple[int, object], tuple[str, float]]:
    """(slot, key) -> (kind, 1 / the part of the key that is there): shards of a key on one slot are one larger shard."""
    e_key: dict[object, float] = defaultdict(float)
    for r in rows:
        e_key[r.bkey] += r.e_load
    part: dict[tuple[int, object], float] = defaultdict(float)
    kind: dict[object, str] = {}
    for r in rows:
        part[r.slot, r.bkey] += r.e_load / e_key[r.bkey] if r.kind == "weighted" and e_key[r.bkey] else 1 / r.n_shards
        kind[r.bkey] = r.kind
    return {at: (kind[at[1]] if w < 1 - 1e-9 else "whole", 1 / max(w, 1e-12)) for at, w in part.items()}


def slot_moments(rows: Sequence[Row], slots: int, light: float, u: float, a: float, known: dict, total: float, sampled: float, c: Options, model) -> list[tuple[float, float]]:
    """Mean and variance of each slot's load."""
    e, v = [light] * slots, [light * u * a] * slots  # light keys: at most u * a each
    for r in rows:
        e[r.slot] += r.e_load
    for (slot, key), (kind, q) in collapse_shards(rows).items():
        _, p, mean, var_b, _, _ = known[key]
        v[slot] += _shard(kind, q, p, mean, var_b, total, sampled, c, model)[1]
    return list(zip(e, v, strict=True))


def build_plan(inp: KeyedInput, slots: int, objective: Objective = Objective(), model: LoadModel = LinearLoad(), limits: Limits = Limits(), options: Options = Options(), base_load: Sequence[float] | None = None) -> PlanResult:
    """Sample more and more of the input until every slot passes the objective's test, or a limit is met.

    A round reads chunks not seen before, maps them, and adds up their statistics. These stay distributed: the driver gets
    their sums, a profile of the loads of some thousand steps, and the keys above the light cut-off, of which there are fewer than
    slots / budget whatever the input. Pivots come from the rows sampled so far; nothing is read twice. Rounds grow geometrically.
    """
    model.validate()
    if options.split != "never" and inp.distributive == "none":
        raise ValueError("this reducer's keys must not be split; use split='never'")
    if options.split in ("hash", "weighted_hash") and inp.distributive == "concat":
        raise ValueError("an order-keeping reducer needs split='range'")
    began, sampling = time.time(), Sampling(inp, options.seed)
    keys = inp.mapped().schema
    out = PlanResult([], slots, fingerprint=fingerprint(inp), key_type=keys["bkey"].dataType, sub_type=keys[inp.sub].dataType if inp.sub else T.LongType())
    if not sampling.total:
        out.reason = "empty"
        return out
    columns = ["bkey", "nbytes", *([inp.sub] if options.split == "range" and inp.sub else []), *(["block"] if options.correlated else [])]
    parts: list[DataFrame] = []
    sums: list[DataFrame] = []
    goal, n, probability = min(1.0, limits.min_records / sampling.total), 0, objective.probability(slots)
    try:
        for number in range(limits.max_rounds):
            goal = min(max(goal, sampling.share + 1e-9), limits.fraction, 1.0)
            part = sampling.more(goal)
            if part is not None:
                if len(columns) > 2:
                    parts.append(part.select(*columns).persist())
                sums.append(key_stats(parts[-1] if len(columns) > 2 else part).persist())
            stats = merge_stats(*sums) if sums else None
            whole = stats.agg(F.sum("n").alias("n"), F.sum("bytes").alias("b"), F.sum("bytes_sq").alias("bb"), F.count("*").alias("k")).first() if sums else None
            n = (whole.n or 0) if whole else 0
            done, full = sampling.share, sampling.share >= 1.0
            total = float(n) if full else n / max(done, 1e-12)
            passed, worst, limit, placed, light = False, math.inf, objective.threshold(slots, model, n), None, 0
            if n:
                worth = float(n)
                loads = stats.withColumn("load", model.expr(F.col("n") * (total / n), F.col("bytes") * (total / n)).cast("double"))
                steps = light_steps(loads)
                budget = options.light_budget if options.light_budget is not None else LIGHT_PART * limit
                u, phi = light_cutoff_of(steps, slots, budget)
                e_total = math.fsum(m for _, m, _ in steps)
                above = [(r.bkey, r.n, r.bytes or 0, r.bytes_sq or 0.0) for r in loads.where(F.col("load") > u * e_total / slots).collect()]
                above.sort(key=lambda r: (r[0] is None, str(r[0])))
                light = whole.k - len(above)
                if options.correlated:
                    out.design_effect = _design_effect(parts)
                    worth = effective_sample(n, out.design_effect)
                if options.side_error is not None:
                    out.side_certain = mean_is_certain(worth, (whole.b or 0) * worth / n, (whole.bb or 0.0) * worth / n, options.side_error, objective.alpha)
                pivots = _pivots(inp, parts, above, slots, model, options, total / n, e_total) if options.split == "range" else None
                placed = arrange(above, slots, total, worth, objective, model, options, pivots, base_load, Light(u, phi, e_total, n), bool(out.side_certain))
                limit = objective.threshold(slots, model, int(worth))
                tested = [(r.e_load, r.v_load) for r in placed.rows if r.kind != "whole"] or placed.loads if options.scope == "shard" else placed.loads
                passed, worst = stop_test(tested, limit)
                passed &= out.side_certain is not False
                if options.planned_factor and placed.planned > options.planned_factor and options.s < 64:
                    options, passed = replace(options, s=options.s * 2), False
                if hasattr(model, "sample_size"):
                    out.n_required = float(model.sample_size(slots, total, limit))
                else:
                    out.n_required = required_for(placed.loads, placed.fixed, worth, total, limit, options.finite) * n / worth
                out.delta_min = least_overload(placed.fixed, objective.delta / math.sqrt(limit))
                out.rows, out.planned_factor = placed.rows, placed.planned
            heavy = {r.bkey for r in out.rows if r.tier == "heavy"}
            middle = sum(r.tier == "middle" for r in out.rows)
            out.trace.append((number, done, n, float(worst), limit, passed, float(out.n_required), len(heavy), middle, light, int((time.time() - began) * 1000)))
            unreachable = n > 0 and (out.n_required > total or (limits.records is not None and out.n_required > limits.records))
            if passed and n >= limits.min_records:
                out.reason = "passed"
            elif sampling.spent or done >= limits.fraction:
                out.reason = "everything sampled" if full else "fraction"
            elif limits.records is not None and n >= limits.records:
                out.reason = "records"
            elif limits.seconds is not None and time.time() - began >= limits.seconds:
                out.reason = "seconds"
            elif unreachable and n >= limits.min_records and limits.on_unreachable == "quit":
                out.reason, out.rows = "unreachable", []
            elif unreachable and done >= limits.best_effort_share:
                out.reason = "best effort"
            if out.reason:
                break
            goal = done * limits.growth
            if limits.two_phase and n and math.isfinite(out.n_required):
                goal = max(goal, min(1.0, 1.05 * out.n_required / max(total, 1.0)))
            goal = max(goal, min(1.0, done + 1.0 / sampling.total))
    finally:
        for df in (*parts, *sums):
            df.unpersist()
    out.sampled_bytes = sampling.chunks.bytes_read if sampling.chunks else 0
    return out


def _union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _design_effect(parts: list[DataFrame]) -> float:
    """How many records of the sample are worth one independent record: the keys' effects, weighted by their records."""
    deff = design_effect(_union(parts).select("block", "bkey")).where("deff is not null")
    row = deff.agg((F.sum(F.col("deff") * F.col("nk")) / F.sum("nk")).alias("d")).first()
    return max(1.0, row.d or 1.0)


def _pivots(inp: KeyedInput, parts: list[DataFrame], above: Sequence[tuple], slots: int, model, options: Options, scale: float, e_total: float) -> dict:
    """Pivots of the heavy keys, from the rows of these keys sampled so far, at equal shares of load."""
    if inp.sub is None or not parts:
        return {}
    a = e_total / slots
    loads = {k: model.load(n * scale, b * scale) for k, n, b, _ in above}
    big = options.heavy_rule or model.heavy
    q = {k: shard_count(x, a, options.s, options.min_shard_load) for k, x in loads.items() if k is not None and big(x, a)}
    if not q:
        return {}
    rows = _union(parts)
    known = rows.sparkSession.createDataFrame(list(q.items()), T.StructType([T.StructField("bkey", rows.schema["bkey"].dataType), T.StructField("__shards", T.IntegerType())]))
    heavy = rows.join(F.broadcast(known), "bkey").withColumn("__load", model.expr(F.lit(1), F.col("nbytes")) - model.expr(F.lit(0), F.lit(0)))
    out: dict = defaultdict(list)
    for r in range_pivots(heavy, "bkey", inp.sub, "__shards", "__load").where("lo is not null").orderBy("bkey", "shard").collect():
        out[r.bkey].append(r.lo)
    return {k: out.get(k, []) for k in q}
