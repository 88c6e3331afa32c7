"""Posting lists in blocks: odd rows against brute force, and bounded pieces."""

from collections import defaultdict

from pyspark.sql import functions as F

from evenload.operators import postings, route


def lists(rows):
    out = defaultdict(list)
    for r in rows:
        out[r.bkey, r.shard] += [(p.doc_id, p.pos) for p in r.postings]
    return out


def test_blocks_keep_every_location(spark):
    """Rows in no order, null and negative documents, null words, repeated rows, documents in far cells, a word of many blocks."""
    odd = [("x", None, 0), ("x", None, 2), ("x", -5, 1), ("x", -70_000, 0), (None, 3, 0), (None, 3, 0), ("y", 1 << 40, 7), ("y", 1, 65_536), ("y", 1, 9)]
    many = spark.range(30_000).select(F.lit("a").alias("bkey"), (F.col("id") * 7919 % 10_000 * 13).alias("doc_id"), (F.col("id") % 3).cast("int").alias("pos"))
    rows = spark.createDataFrame(odd, "bkey string, doc_id long, pos int").union(many).withColumn("shard", F.when(F.col("doc_id") > 60_000, 1).otherwise(0)).withColumn("slot", F.pmod(F.xxhash64("bkey", "shard"), F.lit(3)).cast("int"))
    merged = postings.merge(route.shuffle_by_slot(postings.gather(rows.repartition(5)), 3))
    got, want = merged.collect(), defaultdict(list)
    for r in rows.collect():
        want[r.bkey, r.shard].append((r.doc_id, r.pos))
    assert {k: sorted(v, key=repr) for k, v in lists(got).items()} == {k: sorted(v, key=repr) for k, v in want.items()}
    seen = defaultdict(set)
    for r in got:
        docs = {p.doc_id for p in r.postings}
        assert not docs & seen[r.bkey, r.shard]
        seen[r.bkey, r.shard] |= docs
        assert [tuple(p) for p in r.postings] == sorted((tuple(p) for p in r.postings), key=lambda p: (p[0] is not None, p))
    assert rows.where("false").transform(postings.gather).count() == 0


def test_a_list_is_never_in_one_row(spark, tmp_path):
    """Six documents of 40,000 times the same word: before, all of a shard's locations were one row on one heap."""
    from evenload.queries.workloads import _index_job, inverted_index_split

    docs = spark.range(6).select(F.col("id").alias("doc_id"), F.repeat(F.lit("Again "), 40_000).alias("text"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    job = _index_job(spark, str(tmp_path), 2)
    sizes = [r.n for r in job.result.select(F.size("postings").alias("n")).collect()]
    assert sum(sizes) == 240_000 and max(sizes) <= postings.PIECE + 40_000
    one = inverted_index_split(spark, str(tmp_path)).first()
    assert (one.bkey, one.n, one.docs, one.first_doc) == ("again", 240_000, 6, 0)


def test_null_documents_are_locations_only(spark, tmp_path):
    """As the queries' SQL has it; before, a null document counted as one of a word's documents, and inverted_index lost the digest."""
    import duckdb

    from evenload.queries.workloads import _INDEX, inverted_index, inverted_index_split

    docs = [(None, "both none none"), (None, "both"), (-3, "both last"), (7, "both Both last")]
    spark.createDataFrame(docs, "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = sorted(db.execute(f"SELECT bkey, n, docs, first_doc, digest FROM ({_INDEX})").fetchall())
    for f in (inverted_index_split, inverted_index):
        assert sorted(tuple(r) for r in f(spark, str(tmp_path)).select("bkey", "n", "docs", "first_doc", "digest").collect()) == want


def test_blocks_take_their_columns_one_by_one():
    """NumPy's arrays on the way to blocks are at most 1.5 times the table; before, twice."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    n = 400_000
    doc = np.arange(n) // 100
    word, zero = pa.array((np.arange(n) * 7919 % 5_003).astype(str)), pa.array(np.zeros(n, np.int32))
    held = [pa.RecordBatch.from_arrays([word, zero, zero, pa.array(doc), pa.array((np.arange(n) % 100).astype(np.int32))], ["bkey", "slot", "shard", "doc", "pos"])]
    size = held[0].nbytes
    tracemalloc.start()
    out = postings._blocks(postings._taken(held))
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert not held and out.num_rows and most < 1.5 * size
