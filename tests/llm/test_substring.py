import random
import re

import pytest

from evenload.llm import blobs, substring

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def plain(docs, size=13):
    least = {}
    for i, t in docs:
        w = WORD.findall(t or "")
        for k in range(len(w) - size + 1):
            g = tuple(w[k : k + size])
            least[g] = min(least.get(g, i), i)
    for i, t in docs:
        w, gone = WORD.findall(t or ""), set()
        for k in range(len(w) - size + 1):
            if least[tuple(w[k : k + size])] < i:
                gone.update(range(k, k + size))
        yield i, len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone)


def test_whole_table_against_brute_force(spark, sf01):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    got = sorted(tuple(r) for r in substring.remove_repeats(docs).collect())
    assert got == sorted(plain([(r.doc_id, r.text) for r in docs.collect()]))


@pytest.mark.parametrize("small", [False, True])
def test_random_overlaps_over_many_batches(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(blobs.batches, "__defaults__", (200,))
        monkeypatch.setattr(substring, "ENTRIES_PER_BUCKET", 100)
    rng = random.Random(5)
    docs, pool = [], []
    for n in range(150):
        w = [f"w{rng.randrange(400)}" for _ in range(rng.choice([0, 5, 13, 40]))]
        for _ in range(rng.choice([0, 1, 2])):
            if pool:
                other = rng.choice(pool)
                a, k = rng.randrange(len(other) + 1), rng.choice([12, 13, 14, 30])
                w[len(w) // 2 : len(w) // 2] = other[a : a + k]
        pool.append(w)
        docs.append((rng.randrange(100_000), rng.choice([" ", "\n", "\t "]).join(w)))
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    assert sorted(tuple(r) for r in substring.remove_repeats(df).collect()) == sorted(plain(docs))


def test_sequences_of_equal_first_hash_stay_apart(spark, monkeypatch):
    """With a first hash of 10 bits nearly all windows meet by chance; the second hash tells them apart."""
    from evenload.llm import common

    real = common.rolled
    monkeypatch.setattr(substring, "rolled", lambda h, k, *f: real(h, k, *f) if f else real(h, k) >> substring._U(54) << substring._U(54))
    rng = random.Random(9)
    passage = " ".join(f"p{k}" for k in range(15))
    docs = [(n, " ".join(f"w{rng.randrange(10**6)}" for _ in range(40)) + (f" {passage}" if n % 5 == 0 else "")) for n in range(60)]
    df = spark.createDataFrame(docs, "doc_id long, text string").coalesce(1)
    ids, texts = substring.np.asarray([i for i, _ in docs]), [t.encode() for _, t in docs]
    words, ends = substring._words(texts)
    start, _, h = substring._windows(words, ends, 13)
    assert len(set(h.tolist())) < len(h) / 2
    check = substring._checks(words, start, 13)
    assert len(set(zip(h.tolist(), check.tolist(), strict=True))) > 0.8 * len(h)
    assert sorted(tuple(r) for r in substring.remove_repeats(df).collect()) == sorted(plain(docs)) and len(ids)


def test_edges(spark):
    passage = " ".join(f"p{k}" for k in range(20))
    rows = [(1, None, 1), (2, "", 1), (3, passage, 1), (3, passage, 1), (None, passage, 1), (4, f"x {passage} y", 1), (5, "a " * 150_000, 1), (6, "a " * 20, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, id int")
    got = {(r.id, r.n_words, r.n_removed) for r in substring.remove_repeats(df).collect()}
    assert got == {(1, 0, 0), (2, 0, 0), (3, 20, 0), (None, 20, 20), (4, 22, 20), (5, 150_000, 0), (6, 20, 20)}
    assert substring.remove_repeats(df.where("false")).count() == 0
