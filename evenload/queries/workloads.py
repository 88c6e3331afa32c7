"""Queries for the experiments' workloads."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .. import workloads as W
from ..functions.keying import md5_number, md5_slot, md5_sql
from ..operators import baselines, measure, postings, reducers, route, sampler
from ..operators.loadmodel import PRESETS, LinearLoad
from ..operators.sampler import KeyedInput
from ..operators.variance import Objective
from ..plans.job import run_job
from ..plans.placement import Limits, Options, PlanResult, build_plan
from ..registry import query
from ..streaming import loads as streams
from ..sources.tables import table
from .methods import _factors, _factors_sql, _lpt_sql

ONE = Options(s=1.0, light_budget=0.0)


def _items(keyed: str, slots: int) -> str:
    """The exact plan's items over any keyed sub-query."""
    stats = f"(SELECT bkey, count(*) AS n FROM {keyed} GROUP BY bkey)"
    total = f"(SELECT count(*)::DOUBLE AS t FROM {keyed})"
    return f"""SELECT bkey, s::INT AS shard, q, (t * (n / t)) / q AS load, (t * (n / t)) / q AS w FROM (SELECT bkey, n, t, CASE WHEN t * (n / t) > t / {slots} THEN ceil(t * (n / t) / (t / {slots}) - 1e-9)::INT ELSE 1 END AS q FROM {stats}, {total}), LATERAL (SELECT unnest(range(q)) AS s)"""


def _placed(keyed: str, h: str) -> str:
    return f"SELECT p.slot, count(*) AS n FROM (SELECT *, {h} AS h FROM {keyed}) b JOIN placed p ON p.bkey = b.bkey AND p.shard = b.h % p.q GROUP BY 1"


def _balanced(df: DataFrame, slots: int, record: F.Column, kind=None) -> DataFrame:
    """By the plan from all keys' true statistics, the baseline that SQL can follow."""
    plan = PlanResult(baselines.exact_plan(df, slots, options=ONE), slots, key_type=kind or T.IntegerType())
    return route.route(df, plan.frame(df.sparkSession), slots, record, plan_rows=len(plan.rows))


#: The experiments' objective and sampling: a forecast after the first round, then the sample that it asks for.
OBJECTIVE, TWO_PHASE = Objective(0.3, 0.9), Limits(two_phase=True)


def sampled(inp: KeyedInput, slots: int, record: F.Column, objective: Objective = OBJECTIVE, model: LinearLoad = LinearLoad(), options: Options = Options()) -> tuple[DataFrame, PlanResult]:
    """All rows, placed by the method itself: sample, split, pack."""
    plan = build_plan(inp, slots, objective, model, TWO_PHASE, options)
    rows = inp.mapped()
    return route.route(rows, plan.frame(rows.sparkSession), slots, record, inp.sub if options.split == "range" else None, plan_rows=len(plan.rows)), plan


def _loader_query(name: str, kind: str, slots: int, sql: str) -> None:
    """Records and bytes by partition of the load, and the slots that wrote them."""

    @query(name, sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        routed, _ = sampled(W.loader(spark, sf_dir, kind), slots, W.record_number())
        done = route.reduce_slots(routed, slots, F.count("*").alias("n"), F.sum("nbytes").alias("bytes"), F.min("l_orderkey").alias("first_order"))
        return done.groupBy("bkey").agg(F.sum("n").alias("n"), F.sum("bytes").alias("bytes"), F.min("first_order").alias("first_order"))


for _name, _kind, _slots in (("loader_zipf128", "zipf128", 128), ("loader_zipf10", "zipf10", 10), ("loader_poisson", "poisson", 10)):
    _loader_query(_name, _kind, _slots, f"SELECT bkey, count(*) AS n, sum(nbytes)::BIGINT AS bytes, min(l_orderkey) AS first_order FROM {W.loader_sql(_kind)} GROUP BY bkey")


def _factor_query(name: str, kind: str, slots: int) -> None:
    keyed = W.loader_sql(kind)

    @query(name, f"SELECT * FROM ({_lpt_sql(_items(keyed, slots), slots, _factors_sql('balanced', slots, _placed(keyed, 'h')))}) UNION ALL SELECT * FROM ({_factors_sql('identity', slots, f'SELECT bkey - 1 AS slot, count(*) AS n FROM {keyed} GROUP BY 1')})")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = W.loader(spark, sf_dir, kind).mapped()
        return _factors(_balanced(rows, slots, W.record_number()), slots, "balanced").union(_factors(baselines.identity(rows), slots, "identity"))


for _name, _kind, _slots in (("load_factors_zipf128", "zipf128", 128), ("load_factors_zipf10", "zipf10", 10), ("load_factors_poisson", "poisson", 10)):
    _factor_query(_name, _kind, _slots)


@query("sampled_factors")
def sampled_factors(spark, sf_dir):
    """The loader by sampled plans beside one key a slot and hashing: rows (data, slots, method, load_factor, planned, sampled_share)."""
    out = None
    for kind, slots in (("zipf128", 128), ("zipf10", 10), ("poisson", 10)):
        inp = W.loader(spark, sf_dir, kind)
        routed, plan = sampled(inp, slots, W.record_number())
        planned, share = F.lit(float(plan.planned_factor)), F.lit(float(plan.trace[-1][1]))
        for method, df, p, q in (("balanced", routed, planned, share), ("identity", baselines.identity(inp.mapped()), None, None), ("hash", baselines.hashed(inp.mapped(), slots), None, None)):
            none = F.lit(None).cast("double")
            one = _factors(df, slots, method).select(F.lit(kind).alias("data"), "slots", "method", "load_factor", (none if p is None else p).alias("planned"), (none if q is None else q).alias("sampled_share"))
            out = one if out is None else out.union(one)
    return out


@query("bytes_factors")
def bytes_factors(spark, sf_dir):
    """Documents by language with a load of bytes: the heavy language is split, and the plan is of bytes and not of records."""
    model, inp = PRESETS["bytes"], W.languages(spark, sf_dir)
    routed, _ = sampled(inp, 8, md5_number(F.col("doc_id").cast("string")), Objective(0.5, 0.9), model, Options(s=8.0))
    factor = lambda df, name: measure.load_factors(measure.slot_loads(df, 8, model), name)
    return factor(routed, "balanced").union(factor(baselines.hashed(inp.mapped(), 8), "hash"))


@query("uniform_balanced")
def uniform_balanced(spark, sf_dir):
    """The balancer on data without skew: nothing is split, little is sampled, the factors stay those of even data."""
    rows = []
    for name, inp in (("suppliers", W.suppliers(spark, sf_dir)), ("users", W.events(spark, sf_dir))):
        plan = build_plan(inp, 8, OBJECTIVE, limits=TWO_PHASE)
        routed = route.route(inp.mapped(), plan.frame(spark), 8, plan_rows=len(plan.rows))
        factor = measure.load_factors(measure.slot_loads(routed, 8), name).first().load_factor
        rows.append((name, plan.reason, len({r.bkey for r in plan.rows if r.tier == "heavy"}), plan.trace[-1][1], factor))
    return spark.createDataFrame(rows, "data string, reason string, heavy int, sampled_share double, load_factor double")


@query("balanced_sort", "SELECT (l_discount * 100)::INT AS bkey, count(*) AS n, min(l_orderkey) AS lowest, max(l_orderkey) AS highest FROM lineitem GROUP BY 1")
def balanced_sort(spark, sf_dir):
    """A sort on eleven values, each too heavy for a slot: ranges of the order key, each sorted where it lands; ranges of a value don't overlap."""
    inp = W.discounts(spark, sf_dir)
    routed, _ = sampled(inp, 32, W.record_number(), options=Options(split="range", s=1.0))
    ordered = route.shuffle_by_slot(routed, 32, ["slot", "bkey", "shard", "l_orderkey"])
    runs = ordered.groupBy("slot", "bkey", "shard").agg(F.count("*").alias("n"), F.min("l_orderkey").alias("lowest"), F.max("l_orderkey").alias("highest"))
    return runs.groupBy("bkey").agg(F.sum("n").alias("n"), F.min("lowest").alias("lowest"), F.max("highest").alias("highest"))


GRID = [(s, r) for s in (0.0, 0.5, 1.0, 1.5) for r in (10, 32, 128)]


@query("skew_sweep", " UNION ALL ".join(f"SELECT {s}::DOUBLE AS exponent, slots, load_factor FROM ({_factors_sql('identity', r, f'SELECT bkey - 1 AS slot, count(*) AS n FROM {W.loader_sql(f'zipf{r}@{s}')} GROUP BY 1')})" for s, r in GRID))
def skew_sweep(spark, sf_dir):
    """Skew by number of partitions, one partition a slot."""
    out = None
    for s, r in GRID:
        one = _factors(baselines.identity(W.loader(spark, sf_dir, f"zipf{r}@{s}").mapped()), r, "identity").select(F.lit(s).alias("exponent"), "slots", "load_factor")
        out = one if out is None else out.union(one)
    return out


@query("loader_bytes_lang", "SELECT bkey, n, bytes, round(bytes / sum(bytes) OVER (), 9) AS share FROM (SELECT lang AS bkey, count(*) AS n, sum(strlen(text))::BIGINT AS bytes FROM documents GROUP BY 1)")
def loader_bytes_lang(spark, sf_dir):
    stats = sampler.key_stats(W.languages(spark, sf_dir).mapped()).select("bkey", "n", "bytes")
    return measure.key_share(stats, "bytes").join(stats.drop("bytes"), "bkey").select("bkey", "n", "bytes", "share")


_POSTING = md5_sql("doc_id || ':' || pos")
_INDEX = f"SELECT bkey, count(*) AS n, count(DISTINCT doc_id) AS docs, min(doc_id) AS first_doc, sum({_POSTING})::BIGINT AS digest FROM {W.WORDS_SQL} GROUP BY bkey"


def _digest(pieces: DataFrame) -> DataFrame:
    """Of (bkey, postings) pieces whose documents don't overlap: one row a word, from numbers of each piece; no piece is joined to another.

    Null documents count as locations only, as in SQL.
    """
    p = F.col("postings")
    number = lambda x: md5_number(F.concat(x["doc_id"].cast("string"), F.lit(":"), x["pos"].cast("string")))
    digest = F.aggregate(p, F.lit(None).cast("long"), lambda a, x: F.coalesce(a + number(x), a, number(x)))
    ids = F.array_except(p["doc_id"], F.array(F.lit(None).cast("long")))  # each once, without null
    one = pieces.select("bkey", F.size(p).alias("n"), F.size(ids).alias("docs"), F.array_min(p["doc_id"]).alias("first"), digest.alias("digest"))
    return one.groupBy("bkey").agg(F.sum("n").alias("n"), F.sum("docs").alias("docs"), F.min("first").alias("first_doc"), F.sum("digest").alias("digest"))


@query("inverted_index", _INDEX)
def inverted_index(spark, sf_dir):
    return _digest(reducers.postings(baselines.hashed(W.words(spark, sf_dir).mapped(), 32), 32))


@query("inverted_index_split", _INDEX)
def inverted_index_split(spark, sf_dir):
    """Heavy words in ranges of documents. Their lists stay pieces: the consumer reads them one after the other (late combination)."""
    return _digest(reducers.union_view(_index_job(spark, sf_dir, 32).result))


def _index_job(spark: SparkSession, sf_dir: str, slots: int):
    return run_job(W.words(spark, sf_dir), slots, combiner=postings.gather, reducer=postings.merge, objective=Objective(0.4, 0.9), limits=TWO_PHASE, options=Options(split="range", s=2.0))


@query("inverted_index_balanced", f"SELECT bkey, count(*) AS n FROM {W.WORDS_SQL} GROUP BY bkey")
def inverted_index_balanced(spark, sf_dir):
    """The flagship: sampled plan, direct shuffle, index; the postings of each word over all its pieces."""
    pieces = _index_job(spark, sf_dir, 16).result.select("bkey", F.size("postings").alias("n"))
    return pieces.groupBy("bkey").agg(F.sum("n").cast("long").alias("n"))


@query("inverted_zipf1000", f"SELECT bkey, count(*) AS n, count(DISTINCT doc_id) AS docs FROM {W.zipf_words_sql('zipf1000', 'thousand')} GROUP BY bkey")
def inverted_zipf1000(spark, sf_dir):
    """Heavy words are cut by document, so each document's postings of a word meet in one piece and are counted there."""
    inp = W.zipf_words(spark, sf_dir)
    routed, _ = sampled(inp, 75, F.xxhash64("doc_id"))
    per = route.shuffle_by_slot(routed.select("slot", "bkey", "shard", "doc_id"), 75).groupBy("slot", "bkey", "shard", "doc_id").agg(F.count("*").alias("n"))
    return per.groupBy("bkey").agg(F.sum("n").alias("n"), F.count("*").alias("docs"))


_SLOTS_OF = [10, 25, 50, 75]


@query("load_factors_words", f"""WITH c AS (SELECT bkey, count(*) AS n FROM {W.zipf_words_sql('zipf1000', 'thousand')} GROUP BY bkey)
""" + " UNION ALL ".join(f"SELECT * FROM ({_factors_sql(f'hash{r}', r, f'SELECT {md5_sql('bkey')} % {r} AS slot, sum(n)::BIGINT AS n FROM c GROUP BY 1')})" for r in _SLOTS_OF))
def load_factors_words(spark, sf_dir):
    """Words are counted once; the slots of each number of reducers come from the 1,000 counts."""
    counts = sampler.key_stats(W.zipf_words(spark, sf_dir).mapped()).select("bkey", "n")
    reducer = F.explode(F.array(*map(F.lit, _SLOTS_OF)))
    loads = counts.withColumn("r", reducer).groupBy("r", F.pmod(md5_number(F.col("bkey").cast("string")), F.col("r")).cast("int").alias("slot")).agg(F.sum("n").alias("n"))
    total = loads.groupBy("r").agg(F.max("n").cast("double").alias("max_load"), (F.sum("n") / F.col("r")).alias("mean_load"))
    f = F.col("max_load") / F.col("mean_load")
    return total.select(F.concat(F.lit("hash"), F.col("r").cast("string")).alias("method"), F.col("r").cast("long").alias("slots"), "max_load", "mean_load", F.round(f, 6).alias("load_factor"), F.round(f - 1, 6).alias("overload_mean"), F.round(1 - 1 / f, 6).alias("overload_max"))


@query("load_factors_words_balanced")
def load_factors_words_balanced(spark, sf_dir):
    """The same reducers by the method: the sampled plan, judged by the true counts of each word's shards."""
    out = None
    for r in _SLOTS_OF:
        routed, plan = sampled(W.zipf_words(spark, sf_dir), r, F.xxhash64("doc_id", "pos"))
        one = _factors(routed, r, f"balanced{r}").select("method", "slots", "load_factor", F.lit(float(plan.planned_factor)).alias("planned"))
        out = one if out is None else out.union(one)
    return out


@query("global_sort_ranges", f"""WITH p AS (SELECT l_extendedprice AS v, count(*) AS n FROM lineitem WHERE {md5_sql(W.RECORD_SQL)} % 10 = 0 GROUP BY 1),
c AS (SELECT min(v) AS lo, slot FROM (SELECT v, least(floor((sum(n) OVER (ORDER BY v) - 1) * 8 / sum(n) OVER ()), 7)::INT AS slot FROM p) GROUP BY slot),
cuts AS (SELECT list(lo ORDER BY lo) AS los FROM c WHERE slot > 0)
SELECT len(list_filter(los, lambda x: x <= l_extendedprice))::INT AS slot, count(*) AS n, min(l_extendedprice) AS lowest, max(l_extendedprice) AS highest FROM lineitem, cuts GROUP BY 1""")
def global_sort_ranges(spark, sf_dir):
    """Total order: ranges by a fixed sample, each sorted in its slot."""
    rows = table(spark, sf_dir, "lineitem", *W.LINE, "l_extendedprice")
    cuts = [r.lo for r in baselines.fixed_sample_ranges(rows, "l_extendedprice", 8, 10, W.record_number()).where("slot > 0").orderBy("lo").collect()]
    slot = sum((F.when(F.col("l_extendedprice") >= c, 1).otherwise(0) for c in cuts), F.lit(0)).cast("int")
    ordered = route.shuffle_by_slot(rows.withColumn("slot", slot), 8, ["slot", "l_extendedprice"])
    return ordered.groupBy("slot").agg(F.count("*").alias("n"), F.min("l_extendedprice").alias("lowest"), F.max("l_extendedprice").alias("highest"))


@query("uniform_overhead", f"SELECT * FROM ({_factors_sql('suppliers', 8, f'SELECT {md5_sql('l_suppkey')} % 8 AS slot, count(*) AS n FROM lineitem GROUP BY 1')}) UNION ALL SELECT * FROM ({_factors_sql('users', 8, f'SELECT {md5_sql('user_id')} % 8 AS slot, count(*) AS n FROM events GROUP BY 1')})")
def uniform_overhead(spark, sf_dir):
    a = _factors(baselines.hashed(W.suppliers(spark, sf_dir).mapped(), 8, md5_slot), 8, "suppliers")
    return a.union(_factors(baselines.hashed(W.events(spark, sf_dir).mapped(), 8, md5_slot), 8, "users"))


@query("chained_jobs", f"SELECT length, count(*) AS words, sum(n)::BIGINT AS postings FROM (SELECT bkey, count(*) AS n, floor(log2(count(*)))::INT AS length FROM {W.WORDS_SQL} GROUP BY bkey) GROUP BY length")
def chained_jobs(spark, sf_dir):
    """Words to lists, lists to lengths: each stage has its own sample and its own placement."""
    words = W.words(spark, sf_dir)
    routed, _ = sampled(replace(words, distributive="union"), 16, F.xxhash64("doc_id", "pos"))
    first = route.reduce_slots(routed, 16, F.count("*").alias("n"))
    lists = first.groupBy("bkey").agg(F.sum("n").alias("n")).persist()
    stage = KeyedInput(lists, lambda d: d.select(F.floor(F.log2("n")).cast("int").alias("bkey"), F.col("bkey").alias("word"), "n", F.lit(1).cast("long").alias("nbytes")), F.xxhash64("bkey"))
    second, _ = sampled(stage, 4, F.xxhash64("word"))
    out = route.reduce_slots(second, 4, F.count("*").alias("words"), F.sum("n").alias("postings"))
    return out.groupBy(F.col("bkey").alias("length")).agg(F.sum("words").alias("words"), F.sum("postings").alias("postings"))


@query("stream_tumbling_batch", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling_batch(spark, sf_dir):
    return streams.tumbling(table(spark, sf_dir, "events", "ts", "event_type"), "ts", "1 hour", "event_type")


@query("stream_sliding_batch", "SELECT b - INTERVAL 1 HOUR * k AS start, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS b, event_type FROM events), (SELECT unnest(range(2)) AS k) GROUP BY 1, 2")
def stream_sliding_batch(spark, sf_dir):
    return streams.sliding(table(spark, sf_dir, "events", "ts", "event_type"), "ts", "2 hours", "1 hour", "event_type")


@query("stream_session_batch", """SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (
SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s""")
def stream_session_batch(spark, sf_dir):
    return streams.sessions(table(spark, sf_dir, "events", "ts", "user_id"), "ts", "30 minutes", "user_id")
