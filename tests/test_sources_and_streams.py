import os
import shutil

import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

from evenload.operators import baselines, measure
from evenload.plans.placement import PlanResult
from evenload.sources import chunks, files
from evenload.sources.tables import record_bytes, table
from evenload.streaming import loads


def test_chunks_read_only_what_is_chosen(spark, sf001, tmp_path):
    path = str(tmp_path / "e")
    os.makedirs(path)
    for k in range(2):
        pq.write_table(pq.read_table(f"{sf001}/events.parquet"), f"{path}/{k}.parquet", row_group_size=100)
    got = chunks.read_chunks(spark, path, 3, seed=1)
    assert got.count() == 300 and got.schema["event_id"].dataType == T.LongType()
    names, number, size = chunks.choose_files(chunks.list_files(spark, path), 1)
    assert len(names) == 1 and number == 2 and size > names[0][1]
    assert chunks.choose_files(iter([]), 5) == ([], 0, 0)
    firsts = [chunks.choose_files(iter([("small", 1), ("large", 9)]), 1, seed)[0][0][0] for seed in range(400)]
    assert 320 < firsts.count("large") < 395  # nine in ten


@pytest.mark.parametrize("kind", ["csv", "json"])
def test_text_formats_round_trip(spark, sf001, tmp_path, kind):
    rows = table(spark, sf001, "documents")
    getattr(files, f"write_{kind}")(rows, str(tmp_path / "x"))
    back = getattr(files, f"read_{kind}")(spark, str(tmp_path / "x"), rows.schema)
    assert back.exceptAll(rows).count() == 0 and back.count() == rows.count()


def test_sinks(spark, sf001, tmp_path):
    rows = table(spark, sf001, "events").withColumn("slot", F.pmod("user_id", F.lit(4)).cast("int"))
    files.write_by_key(rows.repartitionById(4, "slot"), str(tmp_path / "k"), "event_type")
    assert spark.read.parquet(str(tmp_path / "k")).count() == rows.count()
    files.write_bucketed(rows, "evenload_bucketed", 4, "user_id")
    assert spark.table("evenload_bucketed").count() == rows.count()
    spark.sql("drop table evenload_bucketed")
    files.write_noop(rows)
    out = str(tmp_path / "c")
    os.makedirs(out)

    def connect():
        from pyspark import TaskContext

        return open(f"{out}/{TaskContext.get().partitionId()}", "w")

    files.write_by_connection(rows.repartitionById(4, "slot"), connect, lambda to, part: to.writelines(f"{r.slot}\n" for r in part))
    for p in range(4):
        assert set(open(f"{out}/{p}").read().split()) == {str(p)}
    assert files.read_text(spark, out).count() == rows.count()


def test_record_bytes(spark):
    df = spark.createDataFrame([(1, "é", [1.0, 2.0], None)], T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.StringType()), T.StructField("c", T.ArrayType(T.FloatType())), T.StructField("d", T.StringType())]))
    assert df.select(record_bytes(df)).first()[0] == 8 + 2 + 8


@pytest.fixture
def event_files(spark, sf001, tmp_path):
    """events in four files by time."""
    path = str(tmp_path / "in")
    rows = table(spark, sf001, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(4):
        rows.where(F.floor(F.col("event_id") / 250) == k).coalesce(1).write.mode("append").parquet(f"{path}-{k}")
    os.makedirs(path)
    for k in range(4):
        part = next(f for f in os.listdir(f"{path}-{k}") if f.endswith(".parquet"))
        shutil.copy(f"{path}-{k}/{part}", f"{path}/{k}.parquet")
        os.utime(f"{path}/{k}.parquet", (1000 + k, 1000 + k))
    return path, rows


def drain(stream, mode, tmp_path, name="out"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return stream.sparkSession.table(name)


def test_stream_equals_batch(spark, event_files, tmp_path):
    path, rows = event_files
    stream = loads.file_stream(spark, path, rows.schema)
    got = drain(loads.tumbling(stream, "ts", "1 hour", "event_type"), "complete", tmp_path, "tumbling")
    want = loads.tumbling(rows, "ts", "1 hour", "event_type")
    assert got.exceptAll(want).count() == 0 and got.count() == want.count()
    late = drain(loads.tumbling(stream, "ts", "1 hour", "event_type", late="1 hour"), "append", tmp_path, "appended")
    assert late.exceptAll(want).count() == 0
    got = drain(loads.sessions(stream, "ts", "30 minutes", "user_id", late="365 days"), "append", tmp_path, "sessions")
    assert got.exceptAll(loads.sessions(rows, "ts", "30 minutes", "user_id")).count() == 0


def test_repeats_and_state(spark, event_files, tmp_path):
    path, rows = event_files
    shutil.copy(f"{path}/0.parquet", f"{path}/4.parquet")
    stream = loads.file_stream(spark, path, rows.schema)
    assert drain(loads.without_repeats(stream, "ts", "3650 days", "event_id"), "append", tmp_path, "once").count() == rows.count()
    counts = drain(loads.counts_by_state(stream, "event_type"), "update", tmp_path, "counts")
    assert counts.groupBy().agg(F.sum("n")).count() == 1
    top = {r.event_type: r.n for r in counts.groupBy("event_type").agg(F.max("n").alias("n")).collect()}
    assert sum(top.values()) == rows.count() + 250


def test_balanced_sink(spark, event_files, tmp_path):
    path, rows = event_files
    key = F.when(F.col("event_id") % 2 == 0, "click").otherwise(F.col("event_type")).alias("bkey")
    stream = loads.file_stream(spark, path, rows.schema).select(key, "event_id", F.lit(1).cast("long").alias("nbytes"))

    def plan(batch):
        return PlanResult(baselines.exact_plan(batch, 4), 4).frame(spark)

    sink = loads.BalancedSink(str(tmp_path / "sink"), 4, plan, 1.2, lambda b: F.xxhash64("event_id"), least=200)
    stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination(120)
    out = spark.read.parquet(str(tmp_path / "sink"))
    assert out.count() == rows.count() and sink.plans >= 1 and len(sink.factors) == 4
    assert measure.load_factors(measure.slot_loads(out, 4), "x").first().load_factor < 1.3
    static = loads.with_plan(stream, plan(rows.select(F.col("event_type").alias("bkey"), F.lit(1).cast("long").alias("nbytes"))), 4)
    assert static.isStreaming and "slot" in static.columns
