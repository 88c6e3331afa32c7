import re
from collections import Counter, defaultdict

import xxhash
from pyspark.sql import functions as F

from evenload.llm import simhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain_print(text):
    words = WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(prints):
    """id -> smallest id reachable, all pairs compared."""
    root = {i: i for i in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    items = sorted(prints.items())
    for k, (i, f) in enumerate(items):
        for j, g in items[:k]:
            if bin(f ^ g).count("1") <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in prints}


def test_whole_table_against_brute_force(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    got = {r.id: (r.fp & (1 << 64) - 1, r.component) for r in simhash.near_duplicates(docs).collect()}
    prints = {r.doc_id: plain_print(r.text) for r in docs.collect()}
    assert {i: f for i, (f, _) in got.items()} == prints
    assert {i: c for i, (_, c) in got.items()} == plain_components(prints)


def test_every_distance_to_three_links_and_four_does_not(spark, monkeypatch):
    import random

    rng = random.Random(1)
    prints, number = {}, 0
    for n in range(60):
        base = rng.getrandbits(64)
        for d in range(5):
            flipped = base
            for bit in rng.sample(range(64), d):
                flipped ^= 1 << bit
            prints[number] = flipped
            number += 1
    rows = [(f - (1 << 64) if f >> 63 else f,) for f in set(prints.values())]
    df = spark.createDataFrame(rows, "fp long")
    from evenload.llm.common import components

    want = plain_components(prints)
    parts = defaultdict(set)
    for i, c in want.items():
        parts[c].add(prints[i])

    def check():
        found = {r.node: r.root for r in components(simhash.links(df, df.count())).collect()}
        got = defaultdict(set)
        for f in set(prints.values()):
            s = f - (1 << 64) if f >> 63 else f
            got[found.get(s, s)].add(f)
        assert sorted(map(sorted, got.values())) == sorted(map(sorted, parts.values()))

    check()
    links = simhash._dense_links(df)
    found = {r.node: r.root for r in components(links).collect()}
    got = defaultdict(set)
    for f in set(prints.values()):
        s = f - (1 << 64) if f >> 63 else f
        got[found.get(s, s)].add(f)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, parts.values()))


def test_edges(spark):
    schema = "doc_id long, text string, fp string, component int, id string, key string"
    rows = [(1, None, "x", 1, "a", "k"), (2, "", "x", 1, "a", "k"), (3, " \n", "x", 1, "a", "k"), (4, "one", None, None, None, None), (4, "one", None, None, None, None), (5, "One", "x", 1, "a", "k"), (None, "one", "x", 1, "a", "k"), (6, "long word " * 200_000, "x", 1, "a", "k")]
    df = spark.createDataFrame(rows, schema)
    got = sorted((r.id is None, r.id or 0, r.component, r.fp == 0) for r in simhash.near_duplicates(df).collect())
    assert got == [(False, 1, 1, True), (False, 2, 1, True), (False, 3, 1, True), (False, 4, 4, False), (False, 4, 4, False), (False, 5, 4, False), (False, 6, 6, False), (True, 0, 4, False)]
    kept = simhash.keep_one(df)
    assert kept.columns == df.columns
    assert Counter(r.doc_id for r in kept.collect()) == Counter([1, 4, 6, None])
    assert simhash.near_duplicates(df.where(F.lit(False))).count() == 0
