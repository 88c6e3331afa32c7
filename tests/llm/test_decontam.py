import hashlib
import random
import re

import pytest

from evenload.llm import decontam

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def plain(docs, items):
    windows = {}
    for i, t in items:
        w = words(t)
        for k in range(max(1, len(w) - 9) if w else 0):
            windows.setdefault(tuple(w[k : k + 10]), set()).add(i)
    sizes = {len(w) for w in windows}
    for i, t in docs:
        w, hit, found = words(t), set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if got := windows.get(tuple(w[k : k + n])):
                    found |= got
                    hit.update(range(k, k + n))
        ids = ",".join(sorted(str(x) for x in found if x is not None))
        yield i, len(w), len(hit), len({x for x in found if x is not None}), hashlib.sha256(ids.encode()).hexdigest(), bool(hit)


def test_whole_table_against_brute_force(spark, sf01):
    docs, items = (spark.read.parquet(f"{sf01}/{t}.parquet") for t in ("documents", "benchmark"))
    got = sorted(tuple(r) for r in decontam.report(docs, items).collect())
    want = sorted(plain([(r.doc_id, r.text) for r in docs.collect()], [tuple(r) for r in items.select("item_id", "text").collect()]))
    assert got == want
    assert any(r[5] for r in want)


@pytest.mark.parametrize("block", [2_000_000, 30])
def test_random_overlaps(spark, monkeypatch, block):
    monkeypatch.setattr(decontam, "BLOCK_WORDS", block)
    rng = random.Random(3)
    vocabulary = ["a", "b", "ü", "7", "dd"]
    items = [(n, " ".join(rng.choices(vocabulary, k=rng.choice([0, 1, 3, 9, 10, 11, 25])))) for n in range(25)] + [(99, None), (3, "a b a b a b a b a b a b"), (None, "dd 7 dd 7 dd")]
    docs = []
    for n in range(80):
        w = rng.choices(vocabulary, k=rng.choice([0, 2, 12, 60]))
        for _ in range(rng.choice([0, 1, 3])):
            other = words(rng.choice(items)[1])
            a = rng.randrange(len(other) + 1)
            w[len(w) // 2 : len(w) // 2] = other[a : a + rng.choice([5, 9, 10, 14])]
        docs.append((n, ", ".join(w).upper() if n % 3 else None))
    a = spark.createDataFrame(docs, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string").repartition(3)
    assert sorted(tuple(r) for r in decontam.report(a, b).collect()) == sorted(plain(docs, items))


def test_edges_and_cut(spark):
    passage = "one two three four five six seven eight nine ten eleven"
    rows = [(1, f"Start here, {passage}. The end", "x", 7), (1, f"Start here, {passage}. The end", "x", 7), (2, None, "x", 7), (3, "", "x", 7), (4, "clean words " * 100_000, "x", 7), (None, passage, "x", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, hit_spans string, n_words int")
    items = spark.createDataFrame([(5, passage.upper())], "item_id long, text string")
    cut = decontam.cut_hits(docs, items)
    assert sorted(((r.doc_id or 0), r.text) for r in cut.collect() if r.doc_id != 4 and r.text is not None) == [(0, ""), (1, "Start here, . The end"), (1, "Start here, . The end"), (3, "")]
    assert cut.where("doc_id = 2").first().text is None
    assert decontam.report(docs, items.where("false")).where("contaminated").count() == 0
    assert decontam.report(docs.where("false"), items).count() == 0
