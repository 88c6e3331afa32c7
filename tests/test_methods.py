"""The balancer's methods against brute force, exact values and invariants."""

import math
import random
from statistics import NormalDist

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evenload import workloads as W
from evenload.operators import baselines, measure, pack, reducers, route, sampler, skewjoin, split, tiers, variance
from evenload.operators.loadmodel import PRESETS, LinearLoad, empirical_quantile
from evenload.operators.variance import Objective
from evenload.plans.job import run_job
from evenload.plans.placement import Limits, Options, PlanResult, build_plan, load, place

LOADS = st.lists(st.integers(1, 50).map(float), min_size=0, max_size=8)


def fullest(loads, put, slots):
    return max(pack._sums(loads, put, slots, [0.0] * slots), default=0.0)


@settings(max_examples=40, deadline=None)
@given(LOADS, st.integers(1, 4))
def test_packers_against_the_optimum(loads, slots):
    best = pack.best_possible(loads, slots)
    first = fullest(loads, pack.largest_first(loads, slots), slots)
    assert best <= first <= best * (4 / 3 - 1 / (3 * slots)) + 1e-9
    assert best <= fullest(loads, pack.multifit(loads, slots), slots) <= first + 1e-9
    assert fullest(loads, pack.snake(loads, slots), slots) >= best
    assert fullest(loads, pack.variance_aware(loads, loads, slots), slots) >= best


def test_worked_example():
    """Keys 50, 20, 12, 9, 6, 3 on 4 slots: split 26, unsplit 50."""
    stats = [(k, n, n, n) for k, n in zip("abcdef", (50, 20, 12, 9, 6, 3), strict=True)]
    rows, _, factor = place(stats, 4, 100, 100, Objective(), LinearLoad(), Options(s=1.0, light_budget=0.0))
    sums = [0.0] * 4
    for r in rows:
        sums[r.slot] += r.e_load
    assert sorted(sums) == [24, 25, 25, 26] and factor == pytest.approx(1.04)
    whole, _, factor = place(stats, 4, 100, 100, Objective(), LinearLoad(), Options(split="never", light_budget=0.0))
    assert factor == pytest.approx(2.0) and {r.kind for r in whole} == {"whole"}


def test_base_load_and_risk():
    assert pack.largest_first([5.0, 5.0], 2, [10.0, 0.0]) == [1, 1]
    assert pack.risk_weight(4, 9, "mean_plus_2var") == 22 and pack.risk_weight(4, 9, "mean_plus_z_sd") == 10


def test_thresholds_and_quantiles():
    for r, z in ((8, 2.490), (32, 2.948), (128, 3.352)):
        assert NormalDist().inv_cdf(Objective(0.1, 0.95).probability(r)) == pytest.approx(z, abs=2e-3)
    assert Objective(0.1, 0.95, "single").threshold(32) > Objective(0.1, 0.95).threshold(32)
    assert LinearLoad(distribution="student").quantile(0.975, 11) == pytest.approx(2.228, abs=0.01)
    assert empirical_quantile([3.0, 1.0, 2.0])(0.5) == 2.0


def test_moments_against_simulation():
    rng = np.random.default_rng(0)
    t, n, p, q = 200_000, 4_000, 0.2, 4
    share = p / q
    drawn = rng.binomial(t, share, 20_000)
    assert variance.hash_shard_moments(q, p, t)[1] == pytest.approx(drawn.var(), rel=0.05)
    a = n * p / q
    d = rng.beta(a, n * p - a + 1, 20_000)
    counts = rng.binomial(rng.binomial(t, p, 20_000), d)
    exact = variance.range_shard_moments(q, n, p, t)
    assert exact[0] == pytest.approx(counts.mean(), rel=0.02) and exact[1] == pytest.approx(counts.var(), rel=0.06)
    assert variance.range_shard_moments(q, n, p, t, "printed")[1] > exact[1]
    e = rng.binomial(n, p, 20_000) / n
    assert variance.count_moments(p, t, n)[1] == pytest.approx(rng.binomial(t, e).var(), rel=0.06)
    assert variance.count_moments(p, t, t, finite=True)[1] == pytest.approx(variance.count_moments(p, t, None)[1])


def test_sample_size_solves_the_stop_test():
    for r, k in ((16, 1.0), (64, 4.0)):
        t, limit = 6e7, Objective(0.1, 0.95).threshold(r)
        n = variance.required_sample(r, k, t, limit)
        f0 = t / (r * k)
        assert (k * f0 + t * t / (r * n)) / (k * f0) ** 2 == pytest.approx(limit, rel=1e-9)
        assert n == pytest.approx(r / limit, rel=0.05)
    assert math.isinf(variance.required_sample(64, 1.0, 1000, Objective(0.01, 0.99).threshold(64)))
    z = NormalDist().inv_cdf(Objective(0.1, 0.95).probability(16))
    least = variance.delta_min(16, 1.0, 1e6, z)
    assert variance.required_sample(16, 1.0, 1e6, (least / z) ** 2) == pytest.approx(1e6, rel=1e-6)


def test_other_tests():
    assert variance.stop_test([(10.0, 1.0)], 0.02) == (True, 0.01) and not variance.stop_test([(10.0, 1.0), (1.0, 1.0)], 0.02)[0]
    assert variance.mean_is_certain(10_000, 10_000 * 5.0, 10_000 * 26.0, 0.05) and not variance.mean_is_certain(3, 15.0, 200.0, 0.05)
    u, phi = tiers.light_cutoff([1.0] * 90 + [10.0], 10, 0.1)
    assert (u, phi) == (0.1, 0.9) and tiers.light_cutoff([], 3, 0.1) == (0.0, 1.0)
    assert [split.shard_count(*a) for a in ((50, 25), (51, 25), (50, 25, 4.0), (50, 25, 4.0, 20.0), (3, 25))] == [2, 3, 8, 2, 1]
    with pytest.raises(ValueError):
        LinearLoad(0, -1, 0).validate()


def test_fit_finds_the_weights(spark):
    rng = random.Random(1)
    rows = [(k, n, b, 2.0 * k + 0.5 * n + 0.001 * b) for k, n, b in ((rng.randint(1, 9), rng.randint(10, 999), rng.randint(100, 99_999)) for _ in range(60))]
    m = LinearLoad.fit(spark.createDataFrame(rows, "keys int, records int, bytes int, seconds double"))
    assert (m.key_cost, m.record_cost, m.byte_cost) == (pytest.approx(2.0, rel=1e-4), pytest.approx(0.5, rel=1e-4), pytest.approx(0.001, rel=1e-4))


@pytest.mark.parametrize("model", PRESETS.values(), ids=PRESETS.keys())
def test_slot_load_is_the_sum_of_key_loads(spark, sf001, model):
    rows = baselines.hashed(W.loader(spark, sf001).mapped(), 8)
    slots = {r.slot: r.load for r in measure.slot_loads(rows, 8, model).collect()}
    keys = sampler.key_stats(rows).withColumn("slot", F.pmod(F.xxhash64("bkey"), F.lit(8)).cast("int"))
    for r in keys.groupBy("slot").agg(F.sum(model.expr(F.col("n"), F.col("bytes"))).alias("x")).collect():
        assert slots[r.slot] == pytest.approx(r.x)


def test_routing_is_total_repeatable_and_even(spark, sf001):
    rows = W.loader(spark, sf001).mapped()
    plan = PlanResult(baselines.exact_plan(rows, 8), 8, key_type=T.IntegerType()).frame(spark)
    a = route.route(rows, plan, 8, W.record_number())
    assert a.count() == rows.count() and a.where("slot is null or slot < 0 or slot >= 8").count() == 0
    assert a.exceptAll(route.route(rows.repartition(7), plan, 8, W.record_number())).count() == 0
    factor = lambda d: measure.load_factors(measure.slot_loads(d, 8), "x").first().load_factor
    assert 1 <= factor(a) < 1.15 < factor(baselines.hashed(rows, 8))
    where = route.shuffle_by_slot(a, 8).select("slot", F.spark_partition_id().alias("p")).distinct().collect()
    assert all(r.slot == r.p for r in where)


def test_reduce_needs_one_exchange(spark, sf001):
    rows = W.loader(spark, sf001).mapped()
    plan = PlanResult(baselines.exact_plan(rows, 8), 8, key_type=T.IntegerType()).frame(spark)
    out = route.reduce_slots(route.route(rows, plan, 8), 8, F.count("*").alias("n"))
    out.collect()
    text = out._jdf.queryExecution().executedPlan().toString().split("+- == Initial Plan ==")[0]
    assert text.count("REPARTITION_BY_NUM") == 1 and "BroadcastHashJoin" in text
    import re

    below = text[: text.index("REPARTITION_BY_NUM")]
    assert not re.search(r"Exchange hashpartitioning", below)


def test_progressive_plan(spark, sf01, tmp_path):
    inp = W.loader(spark, sf01)
    got = build_plan(inp, 8, Objective(0.3, 0.9), options=Options(s=2.0))
    assert got.reason == "passed" and got.trace[-1][2] < 60_000 * 0.5
    assert got.sampled_bytes == 0  # one row group: filtered
    assert [t[2] for t in got.trace] == sorted(t[2] for t in got.trace)
    again = build_plan(inp, 8, Objective(0.3, 0.9), options=Options(s=2.0))
    assert again.rows == got.rows
    got.save(spark, str(tmp_path / "p"))
    assert load(spark, str(tmp_path / "p"), got.fingerprint).count() == len(got.rows)
    with pytest.raises(ValueError):
        load(spark, str(tmp_path / "p"), "other")
    harder = build_plan(inp, 8, Objective(0.2, 0.9), options=Options(s=2.0))
    assert harder.trace[-1][2] >= got.trace[-1][2]
    quit_early = build_plan(inp, 8, Objective(0.05, 0.99), limits=Limits(records=500))
    assert quit_early.reason == "records"
    assert build_plan(inp, 64, Objective(0.01, 0.99), limits=Limits(on_unreachable="quit")).reason == "unreachable"
    assert build_plan(inp, 8, Objective(0.1, 0.9), limits=Limits(fraction=0.02)).reason == "fraction"
    assert build_plan(inp, 8, Objective(0.2, 0.9), limits=Limits(two_phase=True)).trace[-1][0] <= harder.trace[-1][0]


def rows_in_groups(spark, sf_dir, path, name, group):
    """A copy of a table in several files of small row groups, in random order."""
    import os

    import pyarrow.parquet as pq

    rows = pq.read_table(f"{sf_dir}/{name}.parquet")
    rows = rows.take(np.random.default_rng(3).permutation(rows.num_rows))
    folder = path / f"{name}.parquet"
    os.makedirs(folder / "more")
    half = rows.num_rows // 2
    pq.write_table(rows.slice(0, half), str(folder / "a.parquet"), row_group_size=group)
    pq.write_table(rows.slice(half), str(folder / "more" / "b.parquet"), row_group_size=group)
    return str(path)


@pytest.mark.parametrize("store", ["", "viewfs://chunks"])
def test_sampling_reads_only_what_it_needs(spark, sf01, tmp_path, store, monkeypatch):
    """Row groups are read once, a share of them, through any file system; the pivots need no reading of their own."""
    path = rows_in_groups(spark, sf01, tmp_path, "lineitem", 200)
    if store:
        spark.sparkContext._jsc.hadoopConfiguration().set("fs.viewfs.mounttable.chunks.link./t", f"file://{path}")
        path = f"{store}/t"
    made = []
    inp = W.loader(spark, path, "zipf10")
    from dataclasses import replace

    inp = replace(inp, reader=lambda seed, reader=inp.reader: made.append(reader(seed)) or made[-1])
    monkeypatch.setattr(sampler, "sample", None)  # no scan of the source
    plan = build_plan(inp, 8, Objective(0.3, 0.9), options=Options(split="range", s=2.0))
    assert plan.reason == "passed" and any(r.kind == "range" for r in plan.rows)
    (read,) = made
    size = sum(n for _, n in read.files)
    assert read.n_files == 2 and read.groups() == 300
    assert read.rows_read == plan.trace[-1][2] < 0.5 * 60_000 and read.groups_read * 200 == read.rows_read
    assert plan.sampled_bytes == read.bytes_read < (0.5 if not store else 0.8) * size
    routed = route.route(inp.mapped(), plan.frame(spark), 8, sub="l_orderkey")
    assert measure.load_factors(measure.slot_loads(routed, 8), "x").first().load_factor < 1.3 * plan.planned_factor
    again = build_plan(W.loader(spark, path, "zipf10"), 8, Objective(0.3, 0.9), options=Options(split="range", s=2.0))
    assert again.rows == plan.rows


def test_sampled_bytes_do_not_grow_with_the_input(spark, sf01, tmp_path):
    """Ten times the input, about the same sample."""
    got = {}
    for name in ("sf0.01", "sf0.1"):
        path = rows_in_groups(spark, sf01.replace("sf0.01", name), tmp_path / name, "lineitem", 250)
        got[name] = build_plan(W.loader(spark, path, "zipf10"), 8, Objective(0.3, 0.9), options=Options(s=2.0))
    assert got["sf0.1"].reason == "passed" and got["sf0.1"].sampled_bytes < 2.5 * got["sf0.01"].sampled_bytes
    assert got["sf0.1"].trace[-1][1] < 0.04


def test_rows_per_visit_and_a_capped_listing(spark, sf01, tmp_path):
    from evenload.sources.chunks import Chunks

    path = rows_in_groups(spark, sf01, tmp_path, "events", 500)
    some = Chunks(spark, f"{path}/events.parquet", ["event_id"], rows_per_visit=40)
    assert some.read(600).count() == 600 and some.groups_read == 15
    one = Chunks(spark, f"{path}/events.parquet", cap=1)
    assert len(one.files) == 1 and one.n_files == 2 and one.rows() == pytest.approx(10_000, rel=0.1)
    everything = Chunks(spark, f"{path}/events.parquet")
    assert everything.read(10**9).count() == 10_000 and everything.exhausted and everything.read(1) is None


def test_required_sample_of_the_plan_at_hand(spark, sf01):
    """The forecast, made from the plan, is met by the sample that passes; quit doesn't give up a plan that can pass."""
    inp = W.loader(spark, sf01, "zipf10")
    plan = build_plan(inp, 32, Objective(0.3, 0.9), limits=Limits(on_unreachable="quit"))
    assert plan.reason == "passed" and plan.trace[-1][6] <= plan.trace[-1][2] * 1.05
    early = next(t for t in plan.trace if t[2] >= 256)
    assert plan.trace[-1][2] / 3 < early[6] < plan.trace[-1][2] * 2
    assert plan.delta_min < 0.3
    p = [(100.0, 4.0 + 400.0 / 50), (100.0, 4.0 + 100.0 / 50)]
    n = variance.required_for(p, [(100.0, 4.0)] * 2, 50, 1e9, 0.001)
    assert 4.0 + 400.0 / n == pytest.approx(0.001 * 100**2) and math.isinf(variance.required_for(p, [(100.0, 11.0)] * 2, 50, 1e9, 0.001))
    assert variance.least_overload([(100.0, 4.0), (50.0, 4.0)], 2.0) == pytest.approx(0.08)


def test_quantiles_of_small_samples_and_of_earlier_jobs(spark, sf01):
    assert Objective().threshold(8, LinearLoad(distribution="student"), 30) < Objective().threshold(8, LinearLoad(), 30)
    flat = empirical_quantile([0.5] * 10)
    assert Objective(0.1).threshold(8, LinearLoad(distribution=flat), 30) == pytest.approx(0.04)
    easy, usual = (build_plan(W.loader(spark, sf01, "zipf10"), 8, Objective(0.2, 0.9), model=LinearLoad(distribution=d)) for d in (flat, "student"))
    assert easy.trace[-1][2] < usual.trace[-1][2]


class Quadratic:
    """A user's model: bytes count one and a half fold, keys over two thirds of a slot are split."""

    def expr(self, n, nbytes):
        return n + 1.5 * nbytes

    load = expr

    def moments(self, count, mean_bytes, var_bytes, constants="derived"):
        each = 1 + 1.5 * mean_bytes
        return each * count[0], each**2 * count[1] + 2.25 * var_bytes * count[0]

    def quantile(self, probability, n=0):
        return NormalDist().inv_cdf(probability)

    def heavy(self, load, mean):
        return load > mean * 2 / 3

    def sample_size(self, slots, total, limit):
        return 12_345

    def validate(self):
        pass


def test_a_model_of_the_users_own(spark, sf01):
    plan = build_plan(W.loader(spark, sf01), 8, Objective(0.3, 0.9), model=Quadratic())
    assert plan.reason == "passed" and plan.n_required == 12_345
    sums = {}
    for r in plan.rows:
        sums[r.bkey] = sums.get(r.bkey, 0.0) + r.e_load
    mean = sum(e for e, _ in arrange_all(spark, sf01)) / 8
    assert {r.bkey for r in plan.rows if r.tier == "heavy"} == {k for k, x in sums.items() if x > mean * 2 / 3} != set()


def arrange_all(spark, sf01):
    """Loads of all keys under the same model, unsampled."""
    m = Quadratic()
    return [(m.load(r.n, r.bytes), 0) for r in sampler.key_stats(W.loader(spark, sf01).mapped()).collect()]


def test_weighted_hash_shards_follow_their_weights(spark, sf01):
    inp = W.loader(spark, sf01)
    job = run_job(inp, 16, F.count("*").alias("n"), objective=Objective(0.2, 0.9), options=Options(split="weighted_hash", s=1.0))
    parts = [r for r in job.plan.rows if r.bkey == 1]
    assert {r.kind for r in parts} == {"weighted"} and parts[-1].e_load < parts[0].e_load * 0.999
    got = {r.shard: r["count"] for r in job.routed.where("bkey = 1").groupBy("shard").count().collect()}
    part = sum(r.e_load for r in parts) / sum(got.values())
    assert all(got[r.shard] * part == pytest.approx(r.e_load, rel=0.12) for r in parts)
    assert split.shard_weights(10.0, 4.0, 3) == pytest.approx([0.4, 0.4, 0.2]) and split.shard_weights(1.0, 4.0, 2) == [0.5, 0.5]


def test_shards_of_a_key_on_one_slot_count_as_one(spark):
    from evenload.plans.placement import arrange, collapse_shards

    stats = [("a", 900, 900, 900), ("b", 100, 100, 100)]
    for kind in ("hash", "range", "weighted_hash"):
        p = arrange(stats, 2, 100_000, 1000, Objective(), LinearLoad(), Options(split=kind, s=8.0, light_budget=0.0))
        assert all(q == pytest.approx(1 / sum(r.e_load / 90_000 for r in p.rows if (r.slot, r.bkey) == at)) for at, (_, q) in collapse_shards(p.rows).items() if at[1] == "a")
        assert all(0 < f <= v for (_, v), (_, f) in zip(p.loads, p.fixed, strict=True))


def test_fingerprints_tell_maps_apart(spark, sf001):
    from evenload.plans.placement import fingerprint

    rows = W.table(spark, sf001, "events")
    one, two = (sampler.KeyedInput(rows, lambda d, k=k: d.select((F.col("user_id") % k).alias("bkey"), F.lit(1).alias("nbytes")), F.lit(0)) for k in (3, 4))
    assert fingerprint(one) == fingerprint(one) != fingerprint(two)


def test_side_statistics_and_correlated_blocks(spark, sf01):
    inp = W.events(spark, sf01, "day")
    plain, careful = (build_plan(inp, 4, Objective(0.4, 0.9), options=Options(correlated=c)) for c in (False, True))
    assert careful.design_effect > 3 and careful.trace[-1][2] > plain.trace[-1][2]
    sure = build_plan(W.languages(spark, sf01), 2, Objective(0.5, 0.9), options=Options(side_error=0.2, split="never"))
    assert sure.side_certain is True or sure.reason != "passed"


def test_a_shard_at_a_time_needs_more_samples(spark, sf01):
    """The per-shard test and a fixed sample size, compared with the test of whole slots."""
    inp, objective = W.loader(spark, sf01, "zipf10"), Objective(0.3, 0.9)
    slot, shard = (build_plan(inp, 8, objective, options=Options(s=4.0, scope=x, finite=False)) for x in ("slot", "shard"))
    assert shard.trace[-1][2] > slot.trace[-1][2]
    fixed = baselines.fixed_sample_plan(inp, 8, 1000)
    assert len(fixed.trace) == 1 and 700 < fixed.trace[0][2] < 1400 and fixed.rows


def test_ranges_of_documents(spark, sf01):
    from evenload.queries.workloads import _index_job

    job = _index_job(spark, sf01, 64)
    heavy = [r for r in job.plan.rows if r.kind == "range"]
    assert heavy and all(a.hi == b.lo for a, b in zip(heavy, heavy[1:], strict=False) if a.bkey == b.bkey)
    spans = job.routed.where(F.col("bkey") == heavy[0].bkey).groupBy("shard").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).orderBy("shard").collect()
    assert all(x.b < y.a for x, y in zip(spans, spans[1:], strict=False))


def test_rule_for_heavy_keys_and_task_times(spark, tmp_path):
    stats = [(k, n, n, n) for k, n in zip("abcdef", (50, 20, 12, 9, 6, 3), strict=True)]
    rows, _, _ = place(stats, 4, 100, 100, Objective(), LinearLoad(), Options(s=2.0, light_budget=0.0, heavy_rule=lambda e, a: e > a / 2))
    assert {r.bkey for r in rows if r.tier == "heavy"} == {"a", "b"} and sum(r.bkey == "b" for r in rows) == 2
    assert sampler.effective_sample(100, 4.0) == 25 and sampler.effective_sample(100, 0.5) == 100
    line = '{"Event":"%s","Stage ID":3,"Task Info":{"Index":7,"Launch Time":1,"Finish Time":9},"Task Metrics":{"Executor Run Time":5,"Disk Bytes Spilled":0,"Shuffle Read Metrics":{"Remote Bytes Read":2,"Local Bytes Read":3,"Fetch Wait Time":1,"Total Records Read":11},"Output Metrics":{"Bytes Written":4}}}'
    (tmp_path / "log").write_text("\n".join(line % e for e in ("SparkListenerTaskEnd", "SparkListenerTaskStart")))
    assert [tuple(r) for r in measure.task_times(spark, str(tmp_path / "log")).collect()] == [(3, 7, 5, 1, 11, 5, 0, 4)]


def test_balancer_off_and_classes(spark, sf001):
    inp = W.suppliers(spark, sf001)
    on, off = (run_job(inp, 4, F.count("*").alias("n"), balance=b, objective=Objective(0.5, 0.9)) for b in (True, False))
    total = lambda j: j.result.groupBy("bkey").agg(F.sum("n").alias("n"))
    assert total(on).exceptAll(total(off)).count() == 0
    for kind, how in (("none", "hash"), ("none", "range"), ("concat", "hash")):
        with pytest.raises(ValueError):
            reducers.check_class(kind, how)
    reducers.check_class("none", "never")


@pytest.mark.parametrize("how", ["inner", "left", "left_semi", "left_anti"])
def test_split_join_equals_join(spark, sf001, how):
    rows = W.loader(spark, sf001).mapped().select("bkey", "l_orderkey", "l_linenumber", "nbytes")
    dim = spark.createDataFrame([(k, f"d{k}") for k in range(1, 100, 2)] + [(1, "again")], "k int, name string")
    plan = PlanResult(baselines.exact_plan(rows, 8), 8, key_type=T.IntegerType()).frame(spark)
    got = skewjoin.split_join(rows, dim, plan, 8, "k", how)
    want = rows.join(dim, rows.bkey == dim.k, how).drop("k")
    assert got.exceptAll(want.select(got.columns)).count() == 0 and got.count() == want.count()
    with pytest.raises(ValueError):
        skewjoin.split_join(rows, dim, plan, 8, "k", "full")


def test_sources_tagged(spark):
    a, b = spark.range(3), spark.range(2).withColumn("x", F.lit(1))
    assert {(r.src, r["count"]) for r in skewjoin.tag_sources(a=a, b=b).groupBy("src").count().collect()} == {("a", 3), ("b", 2)}


def test_edges(spark):
    rows = spark.createDataFrame([(None, 1, 8), ("a", 2, 8), ("a", 2, 8), ("a", None, 8)], "bkey string, sub int, nbytes long")
    inp = sampler.KeyedInput(rows, lambda d: d, F.lit(0), sub="sub")
    for slots in (1, 7):
        plan = build_plan(inp, slots, Objective(0.5, 0.9), limits=Limits(min_records=1))
        out = route.route(rows, plan.frame(spark), slots)
        assert out.count() == 4 and out.where(F.col("slot").between(0, slots - 1)).count() == 4
    assert build_plan(sampler.KeyedInput(rows.where("false"), lambda d: d, F.lit(0)), 4).reason == "empty"
    ties = rows.withColumn("q", F.lit(5)).where("sub is not null")
    assert split.range_pivots(ties, "bkey", "sub", "q").where("bkey = 'a'").count() == 1
    assert rows.select(split.range_shard(F.col("sub"), F.array(F.lit(2))).alias("s")).where("s > 1").count() == 0


def test_no_slot_over_its_promise():
    """Of many sampled plans, those with a slot over (1 + delta) times its expected load are at most the share promised."""
    rng = np.random.default_rng(5)
    t, slots, keys = 200_000, 16, 128
    p = 1 / np.arange(1, keys + 1)
    p /= p.sum()
    objective, ok, runs = Objective(0.2, 0.9), 0, 200
    true = rng.multinomial(t, p)
    for _ in range(runs):
        n = 256
        while True:
            seen = rng.multivariate_hypergeometric(true, n)
            stats = [(k, int(c), int(c), float(c)) for k, c in enumerate(seen) if c]
            rows, loads, _ = place(stats, slots, t, n, objective, LinearLoad(), Options(s=1.0, light_budget=0.0, finite=False))
            if variance.stop_test(loads, objective.threshold(slots))[0]:
                break
            n = int(n * 1.6)
        got = np.zeros(slots)
        for r in rows:
            got[r.slot] += true[r.bkey] / r.n_shards
        ok += all(g <= (1 + objective.delta) * e for g, (e, _) in zip(got, loads, strict=True))
    assert ok / runs >= 0.87


def test_sample_size_grows_with_slots_and_not_with_input(spark, sf01):
    from evenload.queries.methods import sample_sizes

    small, large = sample_sizes(spark, sf01, [8, 64]), sample_sizes(spark, sf01.replace("sf0.01", "sf0.1"), [8, 64])
    print(small, large)
    assert small[1][1] > 3 * small[0][1] and large[1][1] > 3 * large[0][1]
    assert 0.4 < large[1][1] / small[1][1] < 2.5


def test_experiments_by_the_method_itself(spark, sf01):
    """Sampled plans: every slot within its promise, results as without balance, factors far under those of one key a slot."""
    from evenload.queries import workloads as Q

    rows = {(r.data, r.method): r for r in Q.sampled_factors(spark, sf01).collect()}
    for data in ("zipf128", "zipf10", "poisson"):
        r = rows[data, "balanced"]
        assert r.load_factor <= 1.3 * r.planned and r.planned < 1.3 and r.load_factor < rows[data, "identity"].load_factor
        assert 0 < r.sampled_share <= 1
    assert rows["zipf128", "identity"].load_factor > 20 and rows["zipf128", "balanced"].load_factor < 1.7
    assert rows["poisson", "identity"].load_factor / rows["zipf10", "identity"].load_factor > 1.4
    words = {r.method: r for r in Q.load_factors_words_balanced(spark, sf01).collect()}
    hashed = {r.method: r.load_factor for r in Q.load_factors_words(spark, sf01).collect()}
    assert all(words[f"balanced{r}"].load_factor < min(1.6, hashed[f"hash{r}"]) for r in Q._SLOTS_OF)
    assert hashed["hash75"] > hashed["hash10"]
    even = {r.data: r for r in Q.uniform_balanced(spark, sf01).collect()}
    assert all(r.heavy == 0 and r.load_factor < 1.3 for r in even.values())
    both = {r.method: r.load_factor for r in Q.bytes_factors(spark, sf01).collect()}
    assert both["balanced"] < both["hash"] / 2


def test_packers_compared_lose_no_load(spark, sf01):
    from evenload.queries.methods import R, packers_compared

    rows = {r.method: r for r in packers_compared(spark, sf01).collect()}
    total = W.words(spark, sf01).mapped().count()
    assert all(r.mean_load == pytest.approx(total / R) for r in rows.values())
    assert rows["multifit"].max_load <= rows["largest_first"].max_load + 1e-6 <= rows["snake"].max_load + 1e-6


def test_task_times_of_a_real_job(spark, sf001, tmp_path):
    """A job in a session of its own writes an event log; slots with more records are in it as tasks that read more."""
    import subprocess
    import sys

    code = f"""
from pyspark.sql import SparkSession, functions as F
spark = SparkSession.builder.master("local[2]").config("spark.eventLog.enabled", "true").config("spark.eventLog.dir", "file://{tmp_path}").config("spark.eventLog.compress", "false").config("spark.eventLog.rolling.enabled", "false").config("spark.ui.enabled", "false").getOrCreate()
from evenload import workloads as W
from evenload.operators import baselines, route
rows = baselines.identity(W.loader(spark, "{sf001}", "zipf10").mapped())
route.reduce_slots(rows.select("slot", "bkey", "shard", "nbytes"), 10, F.collect_list("nbytes").alias("x")).write.format("noop").mode("overwrite").save()
spark.stop()
"""
    import os

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    subprocess.run([sys.executable, "-c", code], check=True, env=os.environ | {"PYTHONPATH": root}, capture_output=True, timeout=300)
    times = measure.task_times(spark, str(tmp_path)).collect()
    reduce = [r for r in times if r.stage == max(t.stage for t in times)]
    by_slot = {r.slot: r.records for r in reduce}
    want = {k - 1: r["count"] for k, r in ((r.bkey, r) for r in W.loader(spark, sf001, "zipf10").mapped().groupBy("bkey").count().collect())}
    assert by_slot == want and all(r.run_ms >= 0 for r in reduce)


def test_packing_stays_flat_and_hashing_gets_worse(spark, sf01):
    from evenload.queries.methods import pack_vs_hash_sim, pack_vs_hash_sim_pack

    h = {(r.r, r.m): r.hash_factor for r in pack_vs_hash_sim(spark, sf01).collect()}
    k = {(r.r, r.m): r.pack_factor for r in pack_vs_hash_sim_pack(spark, sf01).collect()}
    print(k, h)
    assert all(k[x] < h[x] and k[x] < 1.3 for x in h)
    assert all(abs(k[100, m] - k[10, m]) < 0.2 for m in (0.1, 0.5, 1.0))
    assert h[100, 1.0] > h[100, 0.1] and h[100, 0.1] > h[10, 0.1]


def test_packing_simulation_takes_every_order(spark, tmp_path):
    """Runs of 20 keys on 10 slots, the last one shorter, from keys in no order; before, the simulation read no table."""
    import hashlib

    from evenload.queries.methods import pack_vs_hash_sim, pack_vs_hash_sim_pack

    keys = list(range(9_990, 10_035))
    random.Random(1).shuffle(keys)
    spark.createDataFrame([(k,) for k in keys], "o_orderkey long").repartition(3).write.parquet(f"{tmp_path}/orders.parquet")
    number = lambda x: int(hashlib.md5(x.encode()).hexdigest()[:8], 16)
    hashed, packed = [], []
    for run in sorted({k // 20 for k in keys}):
        loads = {k: number(f"u{k}") / 2**32 for k in sorted(keys) if k // 20 == run}
        slots = [sum(x for k, x in loads.items() if number(str(k)) % 10 == s) for s in range(10)]
        hashed.append(max(slots) * 10 / sum(slots))
        packed.append(fullest(list(loads.values()), pack.largest_first(list(loads.values()), 10), 10) * 10 / sum(loads.values()))
    for df, name, want in ((pack_vs_hash_sim(spark, str(tmp_path)), "hash_factor", hashed), (pack_vs_hash_sim_pack(spark, str(tmp_path)), "pack_factor", packed)):
        assert len(df.inputFiles()) == 3
        assert {(r.r, r.m): r[name] for r in df.collect()}[10, 1.0] == pytest.approx(sum(want) / len(want), abs=1e-6)
