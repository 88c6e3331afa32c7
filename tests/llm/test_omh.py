import hashlib
import random
import re
import struct

from pyspark.sql import functions as F
import xxhash

from evenload.llm import omh, queries

M = (1 << 64) - 1
MASK = (1 << omh.PLACE_BITS) - 1


def chain(*values):
    h = 42
    for v in values:
        data = v.encode() if isinstance(v, str) else struct.pack("<i", v[0]) if isinstance(v, tuple) else struct.pack("<Q", v)
        h = xxhash.xxh64_intdigest(data, h)
    return h


def plain(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    kmers = [chain(*w[i : i + 2]) for i in range(len(w) - 1)] or [chain(x) for x in w]
    seen, bins = {}, {}
    for place, h in enumerate(kmers):
        top = h >> omh.PLACE_BITS
        n = seen[top] = seen.get(top, -1) + 1
        o = chain(top, (n,)) >> omh.PLACE_BITS
        bits = 64 - omh.PLACE_BITS
        signed = o - (1 << bits) if o >> bits - 1 else o
        bins.setdefault(o >> bits - 6, []).append((signed, place, o))
    out = [0] * omh.BINS
    for b, items in bins.items():
        two = sorted(sorted(items)[:2], key=lambda x: x[1])
        out[b] = chain(*(x[2] for x in two)) >> 33 | 1
    return out


def test_whole_table_against_brute_force(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet").select("doc_id", "text")
    for r in omh.fingerprints(docs).collect():
        assert r.fingerprint == plain(r.text), r.doc_id


def test_query_against_brute_force(spark, sf01):
    docs = sorted(((r.doc_id, r.text or "") for r in spark.read.parquet(f"{sf01}/documents.parquet").collect()), reverse=True)
    got = {r.doc_id: r for r in queries.op9_fingerprints(spark, sf01).collect()}
    assert len(got) == len(docs)
    digits = lambda f: "".join(f"{x:08x}" for x in f)

    def near(a, b):
        some = [(x, y) for x, y in zip(a, b, strict=True) if x or y]
        return sum(x == y for x, y in some) / len(some) if some else 1.0

    for k, (i, text) in enumerate(docs):
        following = docs[(k + 1) % len(docs)][1]
        half = len(text) // 2
        edited = text[: len(text) - half] + following[:half]
        r = got[i]
        a, b, c = plain(text), plain(edited), plain(following)
        assert (r.n_chars, r.edited_sha256) == (len(text), hashlib.sha256(edited.encode()).hexdigest())
        assert (r.fingerprint, r.edited_fingerprint, r.near_edited, r.near_next) == (digits(a), digits(b), near(a, b), near(a, c))
    assert sum(r.near_edited > r.near_next for r in got.values()) > 0.97 * len(got)


def test_next_over_sparse_and_repeated_ids(spark, monkeypatch):
    rng = random.Random(2)
    for ids in ([5], [1, 1, 1], [None, 3, 3], rng.sample(range(10**12), 60), [*range(7000)], [-5, 10**15, 0, 7], [*range(2000), 10**15, -(2**63), 2**63 - 1], [4] * 1500 + [None] * 1500 + [9, 8]):
        monkeypatch.setattr(omh, "RUN", 1024 if len(ids) > 4000 else 16)
        rows = [(i, f"t{n}", "x") for n, i in enumerate(ids)]
        df = spark.createDataFrame(rows, "doc_id long, text string, next_text string").repartition(3)
        out = omh.with_next(df, "doc_id", ["text"]).collect()
        assert sorted((r.doc_id or -1, r.text) for r in out) == sorted((i or -1, t) for i, t, _ in rows)
        follow = {r.text: r.next_text for r in out}
        order, t = [], "t0"
        for _ in rows:
            order.append(t)
            t = follow[t]
        assert t == "t0" and sorted(order) == sorted(x for _, x, _ in rows)  # one ring through all
        value = {x: -(10**20) if i is None else i for i, x, _ in rows}
        assert sum(value[t] < value[follow[t]] for t in order) <= 1


def test_runs_stay_small_beside_far_off_ids(spark, monkeypatch):
    """One id of 10^15 among small ones, and a third of all rows without an id: no window gets many rows."""
    monkeypatch.setattr(omh, "RUN", 64)
    rows = [(i, f"t{i}") for i in range(4000)] + [(10**15, "far")] + [(None, f"n{i}") for i in range(2000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    sizes = []
    real = omh.durable

    def watched(heads):
        runs = real(heads)
        sizes.append(runs.count())
        return runs

    monkeypatch.setattr(omh, "durable", watched)
    out = omh.with_next(df.withColumn("_h", F.lit(1)), "doc_id", ["text"])  # a clashing name
    assert out.count() == len(rows) and "_h" in out.columns
    assert sizes[0] > len(rows) / 64 / 2  # runs that have rows


def test_edges(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, " \n "), (4, "one"), (5, "one"), (6, "a b " * 100_000), (7, "é ü x")], "doc_id long, text string")
    got = {r.doc_id: r.fingerprint for r in omh.fingerprints(df).collect()}
    assert got[1] == got[2] == got[3] == [0] * omh.BINS and got[4] == got[5]
    assert all(got[i] == plain(t) for i, t in [(4, "one"), (7, "é ü x")])
    assert omh.fingerprints(df.where("false")).count() == 0
    assert omh.with_next(df.where("false"), "doc_id", ["text"]).count() == 0
    one = df.select(omh.likeness(F.array(F.lit(0)), F.array(F.lit(0))).alias("a"), omh.likeness(F.array(F.lit(0), F.lit(3)), F.array(F.lit(2), F.lit(3))).alias("b")).first()
    assert tuple(one) == (1.0, 0.5)


def test_main_path_is_native(spark, sf01):
    plan = queries.op9_fingerprints(spark, sf01)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
