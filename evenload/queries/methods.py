"""Queries for the methods, variants, baselines and measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import workloads as W
from ..functions.keying import md5_number, md5_slot, md5_sql
from ..operators import baselines, loadmodel, measure, pack, reducers, route, sampler, skewjoin, split, tiers, variance
from ..plans.placement import Limits, Options, PlanResult, build_plan
from ..registry import query
from ..sources.tables import table

ZIPF = W.loader_sql("zipf128")
ZIPF10 = W.loader_sql("zipf10")
R = 16
FULL = loadmodel.PRESETS["full"]


def _keyed(spark: SparkSession, sf_dir: str, kind: str = "zipf128") -> DataFrame:
    return W.loader(spark, sf_dir, kind).mapped()


@query("block_order", "SELECT DISTINCT l_orderkey // 16 AS block, md5('7|' || (l_orderkey // 16)) AS rank FROM lineitem")
def block_order(spark, sf_dir):
    blocks = table(spark, sf_dir, "lineitem", "l_orderkey").select(sampler.block_of(F.col("l_orderkey"), 16).alias("block")).distinct()
    return sampler.block_order(blocks, 7)


_AT = sampler.block_position_sql("l_orderkey // 16")
SAMPLED = f"(SELECT * FROM {ZIPF} WHERE {_AT} < {int(0.2 * 2**32)})"


@query("sample_key_stats", f"SELECT bkey, count(*) AS n, sum(nbytes)::BIGINT AS bytes, sum((nbytes * nbytes)::DOUBLE) AS bytes_sq FROM {SAMPLED} GROUP BY bkey")
def sample_key_stats(spark, sf_dir):
    return sampler.key_stats(sampler.sample(W.loader(spark, sf_dir), 0.0, 0.2).mapped())


@query("sample_first_rows", "SELECT event_id FROM (SELECT event_id, row_number() OVER (PARTITION BY event_id // 64 ORDER BY event_id) AS r FROM events) WHERE r <= 5")
def sample_first_rows(spark, sf_dir):
    return sampler.first_rows(table(spark, sf_dir, "events", "event_id"), sampler.block_of(F.col("event_id"), 64), "event_id", 5)


@query("record_size_ci", f"""SELECT n, round(mean, 6) AS mean, round(1.96 * sqrt(var / n), 6) AS half_width, 1.96 * sqrt(var / n) <= 0.05 * mean AS certain
FROM (SELECT count(*) AS n, avg(nbytes) AS mean, var_samp(nbytes) AS var FROM (SELECT octet_length(encode(text)) AS nbytes FROM documents WHERE {sampler.block_position_sql("doc_id // 8")} < {int(0.5 * 2**32)}))""")
def record_size_ci(spark, sf_dir):
    rows = sampler.sample(W.languages(spark, sf_dir), 0.0, 0.5).mapped()
    one = rows.agg(F.count("*").alias("n"), F.avg("nbytes").alias("mean"), F.var_samp("nbytes").alias("var"))
    half = 1.96 * F.sqrt(F.col("var") / F.col("n"))
    return one.select("n", F.round("mean", 6).alias("mean"), F.round(half, 6).alias("half_width"), (half <= 0.05 * F.col("mean")).alias("certain"))


@query("design_effect", """WITH e AS (SELECT event_id // 64 AS block, date_trunc('day', ts) AS bkey FROM events),
b AS (SELECT block, count(*) AS m FROM e GROUP BY 1), k AS (SELECT block, bkey, count(*) AS k FROM e GROUP BY 1, 2),
t AS (SELECT sum(m) AS n, sum(m * m) AS mm FROM b)
SELECT bkey, nk, round((kk - 2 * p * km + p * p * mm) / (n * p * (1 - p)), 6) AS deff FROM (
  SELECT bkey, sum(k)::BIGINT AS nk, sum(k * k) AS kk, sum(k * m) AS km, any_value(n) AS n, any_value(mm) AS mm, sum(k) / any_value(n) AS p
  FROM k JOIN b USING (block), t GROUP BY bkey)""")
def design_effect(spark, sf_dir):
    rows = W.events(spark, sf_dir, "day").mapped().withColumn("block", sampler.block_of(F.col("event_id"), 64))
    return sampler.design_effect(rows).withColumn("deff", F.round("deff", 6))


@query("fanout_profile", """SELECT count(*) AS inputs, sum(f)::BIGINT AS outputs, max(f)::BIGINT AS largest, round(sum(CASE WHEN f > 10 * mean THEN f ELSE 0 END) / sum(f), 9) AS tail_share
FROM (SELECT f, avg(f) OVER () AS mean FROM (SELECT len(regexp_extract_all(lower(text), '[a-z0-9]+')) AS f FROM documents))""")
def fanout_profile(spark, sf_dir):
    from ..functions.keying import words

    return sampler.fanout(table(spark, sf_dir, "documents", "text"), F.size(words(F.col("text")))).withColumn("tail_share", F.round("tail_share", 9))


@query("linear_key_load", f"SELECT bkey, n, bytes, round(10.0::DOUBLE + n + 0.01::DOUBLE * bytes, 6) AS load FROM (SELECT bkey, count(*) AS n, sum(nbytes)::BIGINT AS bytes FROM {ZIPF} GROUP BY bkey)")
def linear_key_load(spark, sf_dir):
    return sampler.key_stats(_keyed(spark, sf_dir)).select("bkey", "n", "bytes", F.round(FULL.expr(F.col("n"), F.col("bytes")), 6).alias("load"))


_HASHED = f"(SELECT *, {md5_sql('bkey')} % {R} AS slot FROM {ZIPF})"


@query("linear_slot_load", f"SELECT slot::INT AS slot, round(10.0::DOUBLE * count(DISTINCT bkey) + count(*) + 0.01::DOUBLE * sum(nbytes), 6) AS load FROM {_HASHED} GROUP BY slot")
def linear_slot_load(spark, sf_dir):
    loads = measure.slot_loads(baselines.hashed(_keyed(spark, sf_dir), R, md5_slot), R, FULL)
    return loads.where("records > 0").select("slot", F.round("load", 6).alias("load"))


@query("slot_moments", f"""SELECT (bk_slot % {R})::INT AS slot, round(sum(e), 4) AS e_load, round(sum(v), 4) AS v_load FROM (
SELECT {md5_sql('bkey')} AS bk_slot, t * n / s AS e, t * (n / s) * (1 - n / s) AS v FROM (SELECT bkey, count(*)::DOUBLE AS n FROM {SAMPLED} GROUP BY bkey),
(SELECT count(*)::DOUBLE AS s FROM {SAMPLED}), (SELECT count(*)::DOUBLE AS t FROM lineitem)) GROUP BY 1""")
def slot_moments(spark, sf_dir):
    inp = W.loader(spark, sf_dir)
    stats = sampler.key_stats(sampler.sample(inp, 0.0, 0.2).mapped())
    sums = stats.agg(F.sum("n").cast("double").alias("s"))
    t, p = F.lit(float(inp.rows())), F.col("n") / F.col("s")
    per = stats.crossJoin(F.broadcast(sums)).select(md5_slot(F.col("bkey"), R).alias("slot"), (t * p).alias("e"), (t * p * (1 - p)).alias("v"))
    return per.groupBy("slot").agg(F.round(F.sum("e"), 4).alias("e_load"), F.round(F.sum("v"), 4).alias("v_load"))


@query("scaled_key_load", f"""SELECT bkey, n, round(t * n / s, 4) AS e_records, round(bytes * (t * n / s) / n, 4) AS e_bytes FROM
(SELECT bkey, count(*) AS n, sum(nbytes)::BIGINT AS bytes FROM {SAMPLED} GROUP BY bkey), (SELECT count(*)::DOUBLE AS s FROM {SAMPLED}), (SELECT count(*)::DOUBLE AS t FROM lineitem)""")
def scaled_key_load(spark, sf_dir):
    inp = W.loader(spark, sf_dir)
    out = loadmodel.scaled(sampler.key_stats(sampler.sample(inp, 0.0, 0.2).mapped()), inp.rows())
    return out.select("bkey", "n", F.round("e_records", 4).alias("e_records"), F.round("e_bytes", 4).alias("e_bytes"))


@query("key_count_moments", f"""SELECT bkey, round(t * p, 4) AS e, round(t * p * (1 - p), 4) AS v_printed, round(t * p * (1 - p) + t * t * p * (1 - p) / s, 3) AS v_predictive FROM
(SELECT bkey, count(*) / (SELECT count(*)::DOUBLE FROM {SAMPLED}) AS p FROM {SAMPLED} GROUP BY bkey), (SELECT count(*)::DOUBLE AS s FROM {SAMPLED}), (SELECT count(*)::DOUBLE AS t FROM lineitem)""")
def key_count_moments(spark, sf_dir):
    inp = W.loader(spark, sf_dir)
    stats = [tuple(r) for r in sampler.key_stats(sampler.sample(inp, 0.0, 0.2).mapped()).select("bkey", "n").collect()]  # 128 keys
    t, s = float(inp.rows()), float(sum(n for _, n in stats))
    rows = []
    for k, n in stats:
        e, printed = variance.count_moments(n / s, t, s, "printed")
        rows.append((k, e, printed, variance.count_moments(n / s, t, s)[1]))
    out = spark.createDataFrame(rows, "bkey int, e double, v_printed double, v_predictive double")
    return out.select("bkey", F.round("e", 4).alias("e"), F.round("v_printed", 4).alias("v_printed"), F.round("v_predictive", 3).alias("v_predictive"))


Z95 = variance.Objective(0.1, 0.95).threshold(R)


@query("stop_test", f"""SELECT max(v / (e * e)) <= {Z95!r} AS passed, round(max(v / (e * e)), 9) AS max_cv2, round({Z95!r}::DOUBLE, 9) AS "limit" FROM (
SELECT {md5_sql('bkey')} % {R} AS slot, sum(t * n / s) AS e, sum(t * (n / s) * (1 - n / s) + t * t * (n / s) * (1 - n / s) / s) AS v FROM (SELECT bkey, count(*)::DOUBLE AS n FROM {SAMPLED} GROUP BY bkey),
(SELECT count(*)::DOUBLE AS s FROM {SAMPLED}), (SELECT count(*)::DOUBLE AS t FROM lineitem) GROUP BY 1)""")
def stop_test(spark, sf_dir):
    inp = W.loader(spark, sf_dir)
    stats = sampler.key_stats(sampler.sample(inp, 0.0, 0.2).mapped())
    t, s, p = F.lit(float(inp.rows())), F.col("s"), F.col("n") / F.col("s")
    v = t * p * (1 - p) + t * t * p * (1 - p) / s
    per = stats.crossJoin(F.broadcast(stats.agg(F.sum("n").cast("double").alias("s")))).groupBy(md5_slot(F.col("bkey"), R)).agg(F.sum(t * p).alias("e"), F.sum(v).alias("v"))
    loads = [(r.e, r.v) for r in per.collect()]  # R rows
    limit = variance.Objective(0.1, 0.95).threshold(R)
    passed, worst = variance.stop_test(loads, limit)
    return spark.createDataFrame([(passed, round(worst, 9), round(limit, 9))], "passed boolean, max_cv2 double, limit double")


_SLOTS = "(SELECT unnest([8, 16, 32, 64]) AS r)"
_LIMITS = " ".join(f"WHEN {r} THEN {variance.Objective(0.1, 0.95).threshold(r)!r}" for r in (8, 16, 32, 64))


@query("required_sample", f"""SELECT r::INT AS slots, k::DOUBLE AS shards_per_slot, CASE WHEN r * k * (k * f0 * f0 * v - f0) <= 0 THEN NULL ELSE round(t * t / (r * k * (k * f0 * f0 * v - f0)), 3) END AS n_required
FROM (SELECT r, k, t, t / (r * k) AS f0, CASE r {_LIMITS} END AS v FROM {_SLOTS}, (SELECT unnest([1, 4]) AS k), (SELECT 100.0::DOUBLE * count(*) AS t FROM lineitem))""")
def required_sample(spark, sf_dir):
    import math

    t = 100.0 * table(spark, sf_dir, "lineitem").count()
    rows = []
    for r in (8, 16, 32, 64):
        for k in (1.0, 4.0):
            n = variance.required_sample(r, k, t, variance.Objective(0.1, 0.95).threshold(r))
            rows.append((r, k, None if math.isinf(n) else round(n, 3)))
    return spark.createDataFrame(rows, "slots int, shards_per_slot double, n_required double")


_Z = " ".join(f"WHEN {r} THEN {0.1 / variance.Objective(0.1, 0.95).threshold(r) ** 0.5!r}" for r in (8, 16, 32, 64))


@query("delta_min", f"""SELECT r::INT AS slots, round(z * sqrt(t / r + t / r) / (t / r), 9) AS delta_min FROM (SELECT r, t, CASE r {_Z} END AS z FROM {_SLOTS}, (SELECT count(*)::DOUBLE AS t FROM lineitem))""")
def delta_min(spark, sf_dir):
    t = float(table(spark, sf_dir, "lineitem").count())
    rows = [(r, round(variance.delta_min(r, 1.0, t, 0.1 / variance.Objective(0.1, 0.95).threshold(r) ** 0.5), 9)) for r in (8, 16, 32, 64)]
    return spark.createDataFrame(rows, "slots int, delta_min double")


_STATS = f"(SELECT bkey, count(*) AS n, sum(nbytes)::BIGINT AS bytes FROM {ZIPF} GROUP BY bkey)"


@query("heavy_keys", f"SELECT bkey, n FROM {_STATS} WHERE n > (SELECT sum(n) / {R}.0 FROM {_STATS})")
def heavy_keys(spark, sf_dir):
    return tiers.heavy(sampler.key_stats(_keyed(spark, sf_dir)), R, "n").select("bkey", "n")


@query("shard_counts", f"SELECT bkey, n, ceil(4.0 * n / a)::INT AS shards FROM {_STATS}, (SELECT sum(n) / {R}.0 AS a FROM {_STATS}) WHERE n > a")
def shard_counts(spark, sf_dir):
    stats = sampler.key_stats(_keyed(spark, sf_dir)).select("bkey", "n")
    mean = stats.agg((F.sum("n") / R).alias("a"))
    return stats.crossJoin(F.broadcast(mean)).where("n > a").select("bkey", "n", split.shard_count_column(F.col("n"), F.col("a"), 4.0).alias("shards"))


_WORD_STATS = f"(SELECT bkey, count(*) AS n FROM {W.WORDS_SQL} GROUP BY bkey)"


def _cutoff_sql(budget: str, slots: int) -> str:
    return f"""SELECT coalesce(max(x), 0)::BIGINT AS cutoff, round(coalesce(max(mass), 0) / any_value(total), 9) AS light_share, (any_value(keys) - coalesce(sum(k) , 0))::BIGINT AS plan_rows FROM (
SELECT x, k, mass, total, keys, CASE WHEN (mass / total) * (x * {slots} / total) <= {budget} THEN 1 ELSE 0 END AS ok FROM (
SELECT n AS x, count(*) AS k, sum(n * count(*)) OVER (ORDER BY n)::DOUBLE AS mass FROM {_WORD_STATS} GROUP BY n), (SELECT sum(n)::DOUBLE AS total, count(*) AS keys FROM {_WORD_STATS})) WHERE ok = 1"""


@query("light_cutoff", _cutoff_sql("0.005", 32))
def light_cutoff(spark, sf_dir):
    stats = sampler.key_stats(W.words(spark, sf_dir).mapped()).select("bkey", "n")
    return tiers.light_cutoff_rows(stats, 32, 0.005, "n").select(F.col("cutoff").cast("long").alias("cutoff"), F.round("light_share", 9).alias("light_share"), F.col("plan_rows").cast("long").alias("plan_rows"))


@query("light_cutoff_sweep", " UNION ALL ".join(f"SELECT {b} AS budget, * FROM ({_cutoff_sql(b, 32)})" for b in ("0.001::DOUBLE", "0.005::DOUBLE", "0.02::DOUBLE")))
def light_cutoff_sweep(spark, sf_dir):
    stats = sampler.key_stats(W.words(spark, sf_dir).mapped()).select("bkey", "n")
    out = None
    for b in (0.001, 0.005, 0.02):
        one = tiers.light_cutoff_rows(stats, 32, b, "n").select(F.lit(b).alias("budget"), F.col("cutoff").cast("long").alias("cutoff"), F.round("light_share", 9).alias("light_share"), F.col("plan_rows").cast("long").alias("plan_rows"))
        out = one if out is None else out.union(one)
    return out


@query("unseen_share", f"SELECT round(sum(CASE WHEN n = 1 THEN 1 ELSE 0 END) / sum(n), 9) AS unseen_share FROM {_WORD_STATS}")
def unseen_share(spark, sf_dir):
    return tiers.unseen_share(sampler.key_stats(W.words(spark, sf_dir).mapped())).select(F.round("unseen_share", 9).alias("unseen_share"))


_Q = f"(SELECT bkey, greatest(ceil(n * {R} / t), 1)::INT AS q FROM {_STATS}, (SELECT sum(n)::DOUBLE AS t FROM {_STATS}))"


@query("hash_split_loads", f"SELECT bkey, (h % q)::INT AS shard, count(*) AS n FROM {ZIPF} JOIN {_Q} USING (bkey) WHERE q > 1 GROUP BY 1, 2")
def hash_split_loads(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    stats = sampler.key_stats(rows)
    total = stats.agg(F.sum("n").alias("t"))
    q = stats.crossJoin(F.broadcast(total)).select("bkey", F.greatest(F.ceil(F.col("n") * R / F.col("t")), F.lit(1)).cast("int").alias("q")).where("q > 1")
    return rows.withColumn("h", W.record_number()).join(F.broadcast(q), "bkey").groupBy("bkey", split.hash_shard(F.col("h"), F.col("q")).alias("shard")).agg(F.count("*").alias("n"))


@query("weighted_hash_split", f"""SELECT bkey, ((h >= {int(0.5 / 1.0 * 2**32)})::INT + (h >= {int((0.5 + 0.3) / 1.0 * 2**32)})::INT)::INT AS shard, count(*) AS n FROM {ZIPF} GROUP BY 1, 2""")
def weighted_hash_split(spark, sf_dir):
    rows = _keyed(spark, sf_dir).withColumn("h", W.record_number())
    return rows.groupBy("bkey", split.weighted_hash_shard(F.col("h"), [0.5, 0.3, 0.2]).alias("shard")).agg(F.count("*").alias("n"))


@query("range_pivots", f"""WITH w AS (SELECT bkey, l_orderkey AS sub, count(*)::DOUBLE AS w FROM {SAMPLED} GROUP BY 1, 2),
c AS (SELECT bkey, sub, least(floor((sum(w) OVER (PARTITION BY bkey ORDER BY sub) - w / 2) * 4 / sum(w) OVER (PARTITION BY bkey)), 3) AS s FROM w)
SELECT bkey, (row_number() OVER (PARTITION BY bkey ORDER BY lo) - 1)::INT AS shard, CASE WHEN row_number() OVER (PARTITION BY bkey ORDER BY lo) > 1 THEN lo ELSE -1 END AS lo FROM (SELECT bkey, s, min(sub) AS lo FROM c GROUP BY 1, 2)""")
def range_pivots(spark, sf_dir):
    rows = sampler.sample(W.loader(spark, sf_dir), 0.0, 0.2).mapped().withColumn("q", F.lit(4))
    return split.range_pivots(rows, "bkey", "l_orderkey", "q").withColumn("lo", F.coalesce("lo", F.lit(-1)))


def _lpt_sql(items: str, slots: int, extra: str = "") -> str:
    """Largest first over items(bkey, shard, load, w): w decides the order and the loads."""
    return f"""WITH RECURSIVE src AS ({items}), items AS (SELECT *, row_number() OVER (ORDER BY w DESC, bkey, shard) AS i FROM src),
run AS (SELECT 0::BIGINT AS i, list_transform(range({slots}), lambda k: 0::DOUBLE) AS loads, -1 AS slot
UNION ALL SELECT r.i + 1, list_transform(range({slots}), lambda k: r.loads[k + 1] + CASE WHEN k + 1 = list_position(r.loads, list_min(r.loads)) THEN it.w ELSE 0 END), (list_position(r.loads, list_min(r.loads)) - 1)::INT FROM run r JOIN items it ON it.i = r.i + 1),
placed AS (SELECT items.*, run.slot FROM items JOIN run USING (i)) {extra or 'SELECT bkey, shard, round(load, 6) AS load, slot FROM placed'}"""


_T = "(SELECT count(*)::DOUBLE AS t FROM lineitem)"
_ITEMS = f"""SELECT bkey, s::INT AS shard, q, (t * (n / t)) / q AS load, (t * (n / t)) / q AS w FROM (SELECT bkey, n, t, CASE WHEN t * (n / t) > t / {R} THEN ceil(t * (n / t) / (t / {R}) - 1e-9)::INT ELSE 1 END AS q FROM {_STATS}, {_T}), LATERAL (SELECT unnest(range(q)) AS s)"""


def _rows_of(spark: SparkSession, rows, key_type=None) -> DataFrame:
    return PlanResult(rows, R, key_type=key_type or T.IntegerType()).frame(spark)


@query("lpt_pack", _lpt_sql(_ITEMS, R))
def lpt_pack(spark, sf_dir):
    return _rows_of(spark, baselines.exact_plan(_keyed(spark, sf_dir), R)).select("bkey", "shard", F.round("e_load", 6).alias("load"), "slot")


@query("lpt_pack_risk", _lpt_sql(f"SELECT bkey, 0 AS shard, n::DOUBLE AS load, n + 2 * sqrt(n::DOUBLE) AS w FROM {_STATS}", R))
def lpt_pack_risk(spark, sf_dir):
    stats = [tuple(r) for r in sampler.key_stats(_keyed(spark, sf_dir)).orderBy("bkey").select("bkey", "n").collect()]  # 128 keys
    put = pack.largest_first([pack.risk_weight(float(n), float(n), "mean_plus_z_sd") for _, n in stats], R)
    return spark.createDataFrame([(k, 0, float(n), s) for (k, n), s in zip(stats, put, strict=True)], "bkey int, shard int, load double, slot int")


@query("snake_pack", f"SELECT bkey, n, (CASE WHEN (r // {R}) % 2 = 0 THEN r % {R} ELSE {R} - 1 - r % {R} END)::INT AS slot FROM (SELECT bkey, n, row_number() OVER (ORDER BY n DESC, bkey) - 1 AS r FROM {_STATS})")
def snake_pack(spark, sf_dir):
    return pack.snake_rows(sampler.key_stats(_keyed(spark, sf_dir)), R, "n").select("bkey", "n", "slot")


@query("packers_compared")
def packers_compared(spark, sf_dir):
    """Words above the light cut-off, packed on top of the light words' even share."""
    stats = sampler.key_stats(W.words(spark, sf_dir).mapped()).withColumn("load", F.col("n").cast("double")).persist()
    steps = tiers.light_steps(stats)
    total = sum(m for _, m, _ in steps)
    u, phi = tiers.light_cutoff_of(steps, R, 0.001)
    loads = [r.load for r in stats.where(F.col("load") > u * total / R).orderBy("bkey").collect()]  # under R / 0.001
    stats.unpersist()
    base, rows = [phi * total / R] * R, []
    for name, f in pack.PACKERS.items():
        sums = pack._sums(loads, f(loads, R, base), R, base)
        rows.append((name, max(sums), sum(sums) / R))
    sums = pack._sums(loads, pack.variance_aware(loads, loads, R, base=base), R, base)
    rows.append(("variance_aware", max(sums), sum(sums) / R))
    return spark.createDataFrame(rows, "method string, max_load double, mean_load double").withColumn("load_factor", F.round(F.col("max_load") / F.col("mean_load"), 6))


_PLACED = "SELECT z.slot, z.shard, count(*) AS n, sum(z.nbytes)::BIGINT AS bytes FROM (SELECT b.*, p.slot, p.shard FROM {rows} b JOIN placed p ON p.bkey = b.bkey AND p.shard = b.h % p.q) z GROUP BY 1, 2"


@query("route_slots", _lpt_sql(_ITEMS, R, _PLACED.format(rows=ZIPF)))
def route_slots(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    plan = _rows_of(spark, baselines.exact_plan(rows, R))
    return route.route(rows, plan, R, W.record_number()).groupBy("slot", "shard").agg(F.count("*").alias("n"), F.sum("nbytes").alias("bytes"))


def _factors_sql(method: str, slots: int, loads: str) -> str:
    """loads: a query with slot and n; slots without rows count."""
    return f"""SELECT '{method}' AS method, count(*) AS slots, max(n)::DOUBLE AS max_load, avg(n)::DOUBLE AS mean_load, round(max(n) / avg(n), 6) AS load_factor, round(max(n) / avg(n) - 1, 6) AS overload_mean, round(1 - avg(n) / max(n), 6) AS overload_max
FROM (SELECT s.slot, coalesce(l.n, 0) AS n FROM (SELECT unnest(range({slots})) AS slot) s LEFT JOIN ({loads}) l USING (slot))"""


def _factors(df: DataFrame, slots: int, method: str) -> DataFrame:
    return measure.load_factors(measure.slot_loads(df, slots), method)


@query("hash_loads", _factors_sql("hash", R, f"SELECT {md5_sql('bkey')} % {R} AS slot, count(*) AS n FROM {ZIPF} GROUP BY 1"))
def hash_loads(spark, sf_dir):
    return _factors(baselines.hashed(_keyed(spark, sf_dir), R, md5_slot), R, "hash")


@query("identity_loads", _factors_sql("identity", 128, f"SELECT bkey - 1 AS slot, count(*) AS n FROM {ZIPF} GROUP BY 1"))
def identity_loads(spark, sf_dir):
    return _factors(baselines.identity(_keyed(spark, sf_dir)), 128, "identity")


@query("exact_plan_loads", _lpt_sql(_ITEMS, R, _factors_sql("exact", R, _PLACED.format(rows=ZIPF).replace("z.slot, z.shard, count", "z.slot, count").replace("GROUP BY 1, 2", "GROUP BY 1"))))
def exact_plan_loads(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    return _factors(route.route(rows, _rows_of(spark, baselines.exact_plan(rows, R)), R, W.record_number()), R, "exact")


_WHOLE = f"SELECT bkey, 0 AS shard, 1 AS q, t * (n / t) AS load, t * (n / t) AS w FROM {_STATS}, {_T}"


@query("pack_only_loads", _lpt_sql(_WHOLE, R, _factors_sql("pack_only", R, f"SELECT p.slot, count(*) AS n FROM {ZIPF} b JOIN placed p USING (bkey) GROUP BY 1")))
def pack_only_loads(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    return _factors(route.route(rows, _rows_of(spark, baselines.pack_only(rows, R)), R, W.record_number()), R, "pack_only")


@query("split_only_loads", _factors_sql("split_only", R, f"SELECT {md5_sql("bkey || '|' || (h % q)")} % {R} AS slot, count(*) AS n FROM {ZIPF} JOIN {_Q} USING (bkey) GROUP BY 1"))
def split_only_loads(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    stats = {r.bkey: r.n for r in sampler.key_stats(rows).collect()}
    mean = sum(stats.values()) / R
    q = {k: split.shard_count(n, mean) for k, n in stats.items() if n > mean}
    return _factors(baselines.split_only(rows, R, q, W.record_number(), md5_slot), R, "split_only")


@query("fixed_sample_ranges", f"""WITH p AS (SELECT l_extendedprice AS v, count(*) AS n FROM lineitem WHERE {md5_sql(W.RECORD_SQL)} % 10 = 0 GROUP BY 1),
c AS (SELECT v, least(floor((sum(n) OVER (ORDER BY v) - 1) * 8 / sum(n) OVER ()), 7)::INT AS slot FROM p) SELECT slot, min(v) AS lo FROM c GROUP BY slot""")
def fixed_sample_ranges(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem", *W.LINE, "l_extendedprice")
    return baselines.fixed_sample_ranges(rows, "l_extendedprice", 8, 10, W.record_number())


@query("input_space_stats", f"SELECT 'input' AS space, lang AS bkey, count(*) AS n FROM documents GROUP BY 2 UNION ALL SELECT 'map output', lang, count(*) FROM {W.WORDS_SQL} JOIN (SELECT doc_id, lang FROM documents) USING (doc_id) GROUP BY 2")
def input_space_stats(spark, sf_dir):
    docs = table(spark, sf_dir, "documents", "doc_id", "lang", "text")
    from ..functions.keying import words

    out = docs.select("lang", F.explode(words(F.col("text")))).groupBy(F.col("lang").alias("bkey")).agg(F.count("*").alias("n"))
    return baselines.input_space_stats(docs, "lang").select(F.lit("input").alias("space"), "bkey", "n").union(out.select(F.lit("map output"), "bkey", "n"))


@query("random_rows", f"SELECT event_id FROM events WHERE {md5_sql("'3|' || event_id")} < {int(0.1 * 2**32)}")
def random_rows(spark, sf_dir):
    return baselines.random_rows(table(spark, sf_dir, "events", "event_id"), "event_id", 0.1, 3)


@query("two_stage_agg", f"SELECT bkey, count(*) AS n, round(sum(l_extendedprice), 2) AS price, min(l_orderkey) AS first_order, max(l_orderkey) AS last_order, round(avg(l_quantity), 6) AS quantity FROM {ZIPF} GROUP BY bkey")
def two_stage_agg(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    routed = route.route(rows, _rows_of(spark, baselines.exact_plan(rows, R)), R, W.record_number())
    out = reducers.two_stage(routed, R, n=("count", "l_orderkey"), price=("sum", "l_extendedprice"), first_order=("min", "l_orderkey"), last_order=("max", "l_orderkey"), quantity=("avg", "l_quantity"))
    return out.select("bkey", "n", F.round("price", 2).alias("price"), "first_order", "last_order", F.round("quantity", 6).alias("quantity"))


@query("distributive_check", "SELECT 0::BIGINT AS only_a, 0::BIGINT AS only_b")
def distributive_check(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    routed = route.route(rows, _rows_of(spark, baselines.exact_plan(rows, R)), R, W.record_number())
    split_way = reducers.two_stage(routed, R, n=("count", "l_orderkey"), bytes=("sum", "nbytes")).select("bkey", "n", "bytes")
    return reducers.same_rows(split_way, rows.groupBy("bkey").agg(F.count("*").alias("n"), F.sum("nbytes").alias("bytes")))


@query("posting_gaps", f"SELECT bkey, doc_id, n, doc_id - coalesce(lag(doc_id) OVER (PARTITION BY bkey ORDER BY doc_id), 0) AS gap FROM (SELECT bkey, doc_id, count(*) AS n FROM {W.WORDS_SQL} GROUP BY 1, 2)")
def posting_gaps(spark, sf_dir):
    routed = baselines.hashed(W.words(spark, sf_dir).mapped(), R)
    return reducers.posting_gaps(routed, R).select("bkey", "doc_id", "n", "gap")


def _join_parts(spark: SparkSession, sf_dir: str):
    rows = _keyed(spark, sf_dir).select("bkey", *W.LINE, "nbytes")
    dim = rows.where("bkey % 3 <> 0").groupBy("bkey").agg(F.min("l_orderkey").alias("least_order")).withColumnRenamed("bkey", "k")
    return rows, dim, _rows_of(spark, baselines.exact_plan(rows, R))


_DIM = f"(SELECT bkey, min(l_orderkey) AS least_order FROM {ZIPF} WHERE bkey % 3 <> 0 GROUP BY bkey)"
_SUMS = "count(*) AS n, sum(l_orderkey)::BIGINT AS orders"


def _register_join(how: str, name: str, sql: str) -> None:
    @query(name, sql)
    def run(spark, sf_dir):
        rows, dim, plan = _join_parts(spark, sf_dir)
        out = skewjoin.split_join(rows, dim, plan, R, "k", how, W.record_number())
        keys = ["bkey", "least_order"] if how in ("inner", "left") else ["bkey"]
        out = out.withColumn("least_order", F.coalesce("least_order", F.lit(-1))) if how == "left" else out
        return out.groupBy(*keys).agg(F.count("*").alias("n"), F.sum("l_orderkey").alias("orders"))


_register_join("inner", "split_join_inner", f"SELECT bkey, least_order, {_SUMS} FROM {ZIPF} JOIN {_DIM} USING (bkey) GROUP BY 1, 2")
_register_join("left", "split_join_left", f"SELECT bkey, coalesce(least_order, -1) AS least_order, {_SUMS} FROM {ZIPF} LEFT JOIN {_DIM} USING (bkey) GROUP BY 1, 2")
_register_join("left_semi", "split_join_semi", f"SELECT bkey, {_SUMS} FROM {ZIPF} WHERE bkey IN (SELECT bkey FROM {_DIM}) GROUP BY 1")
_register_join("left_anti", "split_join_anti", f"SELECT bkey, {_SUMS} FROM {ZIPF} WHERE bkey NOT IN (SELECT bkey FROM {_DIM}) GROUP BY 1")


@query("load_factors", _factors_sql("hash", 32, f"SELECT {md5_sql('bkey')} % 32 AS slot, count(*) AS n FROM {W.WORDS_SQL} GROUP BY 1"))
def load_factors(spark, sf_dir):
    return _factors(baselines.hashed(W.words(spark, sf_dir).mapped(), 32, md5_slot), 32, "hash")


@query("estimate_error", f"""SELECT bkey, true_n, round(coalesce(n, 0) * t / s, 6) AS estimate, round((coalesce(n, 0) * t / s - true_n) / true_n, 6) AS error FROM (SELECT bkey, count(*) AS true_n FROM {ZIPF} GROUP BY 1)
LEFT JOIN (SELECT bkey, count(*) AS n FROM {SAMPLED} GROUP BY 1) USING (bkey), (SELECT count(*)::DOUBLE AS s FROM {SAMPLED}), {_T}""")
def estimate_error(spark, sf_dir):
    inp = W.loader(spark, sf_dir)
    return measure.estimate_error(sampler.key_stats(sampler.sample(inp, 0.0, 0.2).mapped()), sampler.key_stats(inp.mapped()), inp.rows())


@query("tier_profile", f"""SELECT CASE WHEN n > t / {R} THEN 'heavy' WHEN n <= 50 THEN 'light' ELSE 'middle' END AS tier, count(*) AS keys, round(sum(n) / any_value(t), 9) AS share FROM {_WORD_STATS}, (SELECT sum(n)::DOUBLE AS t FROM {_WORD_STATS}) GROUP BY 1""")
def tier_profile(spark, sf_dir):
    return measure.tier_profile(sampler.key_stats(W.words(spark, sf_dir).mapped()), R, 50, "n")


@query("key_share", f"SELECT bkey, n, round(n / (SELECT count(*) FROM lineitem), 9) AS share FROM {_STATS}")
def key_share(spark, sf_dir):
    return measure.key_share(sampler.key_stats(_keyed(spark, sf_dir)))


_PLAN_FACTOR = f"round((SELECT max(w) FROM (SELECT sum(w) AS w FROM placed GROUP BY slot)) / ((SELECT t FROM {_T}) / {R}), 6)"


@query("planned_vs_true", _lpt_sql(_ITEMS, R, f"SELECT {_PLAN_FACTOR} AS planned, round(max(n) / avg(n), 6) AS true_factor FROM ({_PLACED.format(rows=ZIPF).replace('z.slot, z.shard, count', 'z.slot, count').replace('GROUP BY 1, 2', 'GROUP BY 1')})"))
def planned_vs_true(spark, sf_dir):
    rows = _keyed(spark, sf_dir)
    plan = baselines.exact_plan(rows, R)
    sums = [0.0] * R
    for r in plan:
        sums[r.slot] += r.e_load
    true = measure.load_factors(measure.slot_loads(route.route(rows, _rows_of(spark, plan), R, W.record_number()), R), "x")
    return true.select(F.lit(round(max(sums) / (sum(sums) / R), 6)).alias("planned"), F.col("load_factor").alias("true_factor"))


@query("progressive_trace")
def progressive_trace(spark, sf_dir):
    return build_plan(W.loader(spark, sf_dir), 8, variance.Objective(0.25, 0.9)).trace_frame(spark).drop("ms")


@query("progressive_plan_loads")
def progressive_plan_loads(spark, sf_dir):
    """The whole method against hashing and one key a slot, over all rows."""
    inp = W.loader(spark, sf_dir)
    rows, slots = inp.mapped(), 32
    plan = build_plan(inp, slots, variance.Objective(0.2, 0.9))
    out = _factors(route.route(rows, plan.frame(spark), slots, plan_rows=len(plan.rows)), slots, "balanced")
    return out.union(_factors(baselines.hashed(rows, slots), slots, "hash"))


@query("unreachable_objective")
def unreachable_objective(spark, sf_dir):
    rows = []
    for mode in ("quit", "best_effort"):
        r = build_plan(W.loader(spark, sf_dir), 64, variance.Objective(0.01, 0.99), limits=Limits(on_unreachable=mode, growth=4.0))
        rows.append((mode, r.reason, len(r.rows) > 0, float(r.delta_min) > 0.01))
    return spark.createDataFrame(rows, "mode string, reason string, has_plan boolean, needs_more boolean")


def sample_sizes(spark: SparkSession, sf_dir: str, slots: list[int], **options) -> list[tuple]:
    out = []
    for r in slots:
        plan = build_plan(W.loader(spark, sf_dir, "zipf10"), r, variance.Objective(0.3, 0.9), limits=Limits(growth=1.5), options=Options(**{"split": "range", "s": 1.0, "finite": False} | options))
        out.append((r, plan.trace[-1][2], plan.reason, round(plan.planned_factor, 4)))
    return out


@query("sample_size_grid")
def sample_size_grid(spark, sf_dir):
    return spark.createDataFrame(sample_sizes(spark, sf_dir, [8, 16, 32]), "slots int, records long, reason string, planned double")


#: Slots and largest loads of the packing simulation, and a number of keys that every run's number of keys divides.
_SIM_GRID = [(r, m, round(2 * r / m)) for r in (10, 100, 500) for m in (0.1, 0.5, 1.0)]
_SIM_BLOCK = 10_000
_SIM = f"""SELECT r, m, o_orderkey // n AS run, h % r AS slot, u * m AS load FROM (SELECT o_orderkey, {md5_sql("o_orderkey")} AS h, {md5_sql("'u' || o_orderkey")} / 4294967296.0 AS u FROM orders), (VALUES {', '.join(f'({r}, {m}::DOUBLE, {n})' for r, m, n in _SIM_GRID)}) g(r, m, n)"""


def simulated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys of the packing simulation, with a number to hash and one uniform in 0..1: all orders.

    For each r and m a run is the next 2 r / m keys, with loads uniform in 0..m, about r in sum; a table's last run may be shorter.
    """
    key = F.col("o_orderkey").cast("string")
    return table(spark, sf_dir, "orders", "o_orderkey").select("o_orderkey", md5_number(key).alias("h"), (md5_number(F.concat(F.lit("u"), key)) / 4294967296.0).alias("u"))


@query("pack_vs_hash_sim", f"""SELECT r, m, round(avg(f), 6) AS hash_factor FROM (SELECT r, m, run, max(s) * r / sum(s) AS f FROM (SELECT r, m, run, slot, sum(load) AS s FROM ({_SIM}) GROUP BY 1, 2, 3, 4) GROUP BY r, m, run) GROUP BY 1, 2""")
def pack_vs_hash_sim(spark, sf_dir):
    grid = F.explode(F.array(*(F.struct(F.lit(r).alias("r"), F.lit(m).alias("m"), F.lit(n).alias("n")) for r, m, n in _SIM_GRID))).alias("g")
    keys = simulated(spark, sf_dir).select("*", grid).select("g.r", "g.m", F.expr("o_orderkey div g.n").alias("run"), F.pmod("h", "g.r").cast("int").alias("slot"), (F.col("u") * F.col("g.m")).alias("load"))
    per = keys.groupBy("r", "m", "run", "slot").agg(F.sum("load").alias("s")).groupBy("r", "m", "run").agg((F.max("s") * F.col("r") / F.sum("s")).alias("f"))
    return per.groupBy("r", "m").agg(F.round(F.avg("f"), 6).alias("hash_factor"))


@query("pack_vs_hash_sim_pack")
def pack_vs_hash_sim_pack(spark, sf_dir):
    """The same keys packed by largest first: a task has whole runs, of 10,000 keys together, which is a run of the longest kind."""
    import pandas as pd

    def run(frame):
        out, keys = [], frame.sort_values("o_orderkey")
        for r, m, n in _SIM_GRID:
            for _, u in keys["u"].groupby(keys["o_orderkey"] // n):
                loads = (u * m).tolist()
                sums = pack._sums(loads, pack.largest_first(loads, r), r, [0.0] * r)
                out.append((r, m, max(sums) * r / sum(sums)))
        return pd.DataFrame(out, columns=["r", "m", "f"])

    keys = simulated(spark, sf_dir).where("o_orderkey is not null").select("o_orderkey", "u", F.expr(f"o_orderkey div {_SIM_BLOCK}").alias("block"))
    per = keys.groupBy("block").applyInPandas(run, "r int, m double, f double")
    return per.groupBy("r", "m").agg(F.round(F.avg("f"), 6).alias("pack_factor"))


