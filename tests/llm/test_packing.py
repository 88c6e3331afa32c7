import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from evenload.llm import packing
from evenload.llm.common import tokenizer_path


def best_fit(lengths, size):
    """How full each bin is, one piece at a time; which of equally full bins is taken is open, so contents aren't compared."""
    bins = []
    for n in sorted(lengths, reverse=True):
        open_bins = [b for b in bins if b[0] >= n]
        if open_bins:
            b = min(open_bins, key=lambda b: b[0])
        else:
            bins.append(b := [size, []])
        b[0] -= n
        b[1].append(n)
    return sorted(sum(b[1]) for b in bins)


@pytest.mark.parametrize("seed", range(12))
def test_plan_equals_one_at_a_time(seed):
    rng = random.Random(seed)
    size = rng.choice([10, 50, 100])
    lengths = [rng.randint(1, size if seed % 2 else size // 3) for _ in range(rng.choice([1, 40, 300]))]
    lengths += [rng.randint(1, size)] * rng.choice([0, 50])
    histogram = {n: lengths.count(n) for n in set(lengths)}
    runs, bins = packing.plan(histogram, size)
    got = {}
    for n, parts in runs.items():
        starts = [*[p[0] for p in parts], histogram[n]]
        for (start, first, each, at), end in zip(parts, starts[1:], strict=True):
            for m in range(end - start):
                got.setdefault(first + m // each, []).append((at + m % each * n, n))
    assert len(got) == bins
    for places in got.values():
        at = 0
        for offset, n in sorted(places):
            assert offset == at
            at += n
        assert at <= size
    assert sorted(sum(n for _, n in p) for p in got.values()) == best_fit(lengths, size)


def test_round_trip_on_whole_table(spark, sf01):
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    pieces = packing.token_pieces(docs.select("doc_id", "text"), tokenizer_path())
    packed = packing.pack(pieces)
    rows = packed.collect()
    model = Tokenizer.from_file(tokenizer_path())
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    whole = {i: [*e.ids, 1] for i, e in zip(texts, model.encode_batch(list(texts.values()), add_special_tokens=False), strict=True)}
    parts, bins = {}, {}
    for r in rows:
        parts.setdefault(r.doc_id, []).append((r.piece, r.start, np.frombuffer(bytes(r.ids), "<u4").tolist()))
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for i, got in parts.items():
        assert sum((x for _, _, x in sorted(got)), []) == whole[i]
        assert all(len(x) == packing.SIZE for _, _, x in sorted(got)[:-1])
    assert parts.keys() == whole.keys()
    for places in bins.values():
        at = 0
        for offset, n in sorted(places):
            assert offset == at
            at += n
        assert at <= packing.SIZE
    assert len(bins) == len(best_fit([r.length for r in rows], packing.SIZE))
    made = {r.sequence_id: r for r in packing.sequences(packed).collect()}
    assert made.keys() == bins.keys()
    assert zlib.crc32(np.asarray(made[0].input_ids, "<u4").tobytes()) == zlib.crc32(b"".join(bytes(r.ids) for r in sorted(rows, key=lambda r: r.offset) if r.sequence_id == 0))


def test_edges(spark):
    rows = [(1, None, 5), (1, None, 5), (2, "", 5), (None, "a b", 5), (3, "word " * 10_000, 5), (4, "<|endoftext|> É́ x", 5), (5, "z" * 70_000, 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, offset int")
    packed = packing.pack(packing.token_pieces(df, tokenizer_path()).withColumn("piece", F.col("piece")))
    out = packed.collect()
    assert sorted((r.doc_id, r.length) for r in out if r.doc_id in (1, 2)) == [(1, 1), (1, 1), (2, 1)]
    assert [r.length for r in sorted((r for r in out if r.doc_id == 3), key=lambda r: r.piece)] == [4096, 4096, 10_001 - 8192]
    assert len({(r.sequence_id, r.offset) for r in out}) == len(out)
    empty = packing.pack(packing.token_pieces(df.where("false"), tokenizer_path()))
    assert empty.count() == 0 and {"sequence_id", "offset"} <= set(empty.columns)


def test_a_large_vocabulary_is_encoded_once():
    """300,000 different words, twice: the second time all are in the worker's table."""
    from itertools import islice, product

    from evenload.llm.common import tokenizer_path
    from evenload.llm.packing import WordTokens

    words = ["".join(w) for w in islice(product("aeioklmnrst", repeat=6), 300_000)]
    texts = [" ".join(words[at : at + 20_000]).encode() for at in range(0, len(words), 20_000)]
    tokens, learnt = WordTokens(tokenizer_path()), []
    learn = tokens._learn
    tokens._learn = lambda new: (learnt.append(len(new)), learn(new))
    first = [tokens.encode([t])[0] for t in texts]
    assert sum(learnt) == len(words) and first[0] == tokens._whole([texts[0].decode()])[0]
    assert [tokens.encode([t])[0] for t in texts] == first and sum(learnt) == len(words)
