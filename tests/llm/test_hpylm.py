import math
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from evenload.llm import hpylm

def held_out():
    return F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 1


def test_stirling_numbers_against_recursion():
    d = 0.3
    s = {(0, 0): 1.0}
    for c in range(8):
        for t in range(9):
            s[c + 1, t] = s.get((c, t - 1), 0.0) + (c - d * t) * s.get((c, t), 0.0)
    for c in range(1, 9):
        for t in range(1, c + 1):
            assert math.exp(hpylm._stirling(d)[c, t]) == pytest.approx(s[c, t])


def test_tables_follow_their_conditional():
    """Against the probability of every seating, counted one customer at a time."""
    d, strength, others, p, c = 0.5, 1.0, 3, 0.2, 5
    weight = Counter({1: (strength + d * others) * p})
    for n in range(1, c):
        after = Counter()
        for t, w in weight.items():
            after[t] += w * (n - d * t)
            after[t + 1] += w * (strength + d * (others + t)) * p
        weight = after
    total = sum(weight.values())
    n = 40_000
    got = Counter(hpylm.sample_tables(np.full(n, c), np.full(n, others), np.full(n, math.log(p)), d, strength, np.random.default_rng(0)).tolist())
    for t in range(1, c + 1):
        share = weight[t] / total
        assert abs(got[t] / n - share) < 5 * math.sqrt(share / n) + 1e-3


def test_normal_form_meets_exact_form():
    rng = np.random.default_rng(1)
    n, c = 4000, hpylm.EXACT
    for others, p in ((1000, 0.01), (20, 0.3), (5000, 0.1)):
        exact = hpylm.sample_tables(np.full(n, c), np.full(n, others), np.full(n, math.log(p)), 0.6, 1.0, rng)
        near = hpylm._sample_many(np.full(n, float(c)), np.full(n, 1.0 + 0.6 * others), np.full(n, math.log(p)), 0.6, rng)
        assert abs(exact.mean() - near.mean()) < 0.04 * exact.mean() + 1.0
        assert 0.6 < (near.std() + 0.3) / (exact.std() + 0.3) < 1.6


def test_spelling_is_a_distribution():
    words = [b"ab", b"ba", b"a", b"", b"abba"]
    keys, counts = np.unique(hpylm.Spelling.codes(words)[0], return_counts=True)
    s = hpylm.Spelling(keys, counts)
    assert np.exp(s.log([b"ab"]))[0] > np.exp(s.log([b"zz"]))[0] > 0
    one = np.exp(s.log([bytes([b]) for b in range(256) if b != 32]))  # each string of one byte, with its end
    assert one.sum() < 1 - np.exp(s.log([b""]))[0]


def plain_base(docs):
    toks = {i: [*(t or "").encode().lower().split(), b""] for i, t in docs}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 1 for i in toks}
    c = Counter(w for i, ws in toks.items() if not held[i] for w in ws)
    n, v = sum(c.values()), len(c)
    return {i: (held[i], len(ws), sum(c[w] > 0 for w in ws), n, sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws)) for i, ws in toks.items()}


def test_whole_table(spark, sf01, monkeypatch):
    docs = spark.read.parquet(f"{sf01}/documents.parquet")
    rows = hpylm.score(docs, ~held_out()).collect()
    want = plain_base([(r.doc_id, r.text) for r in docs.collect()])
    assert len(rows) == len(want)
    for r in rows:
        held, tokens, known, n, base = want[r.id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held, tokens, known, n)
        assert r.base_score == pytest.approx(base, rel=1e-9)
        assert r.score < 0
    sums = {h: [sum(x) for x in zip(*((r.score, r.base_score) for r in rows if r.held_out == h), strict=True)] for h in (True, False)}
    assert sums[True][0] > sums[True][1]
    assert sums[False][0] > sums[False][1]


def corpus(n, seed=0):
    rng = np.random.default_rng(seed)
    words = [f"w{k}" for k in range(60)]
    p = 1 / np.arange(1, 61)
    return [(i, " ".join(words[k] for k in rng.choice(60, rng.integers(3, 14), p=p / p.sum()))) for i in range(n)]


@pytest.mark.parametrize("hot_share", [0.002, 0.05, 1.0])
def test_probabilities_sum_to_one_in_every_context(spark, monkeypatch, hot_share):
    """All words of the training vocabulary and the one other type, in seen and unseen contexts, over several buckets."""
    monkeypatch.setattr(hpylm, "HOT_SHARE", hot_share)
    df = spark.createDataFrame(corpus(300), "doc_id long, text string")
    model = hpylm.fit(df, F.lit(True))
    states = [hpylm.State.of(r.asDict()) for r in model.states.collect()]
    assert len(states) > 2 and len(model.samples) == hpylm.SAMPLES
    pairs = Counter((a.encode(), b.encode()) for _, t in corpus(300) for a, b in zip(["", *t.split()], [*t.split(), ""], strict=True))
    words = sorted({w for w, _ in pairs})
    for k, totals in enumerate(model.samples):
        mean = dict.fromkeys(words, 0.0)
        tables = {}
        for b in states:
            t, s = hpylm.from_planes(b.kept_t[k], np.uint32).astype(np.int64), hpylm.from_planes(b.kept_s[k], np.uint32).astype(np.int64)
            for w, p in zip(b.words, hpylm._parent(b, totals, t, s, totals.log_base(b.words)), strict=True):
                mean[w] = p
            tables |= {(int(c), b.words[n]): x for c, n, x in zip(b.contexts, b.word, t, strict=True)}
        other = totals.parent(np.zeros(1), np.zeros(1), totals.log_base([b"?"]))[0]
        assert sum(mean.values()) + other == pytest.approx(1, abs=1e-9)
        for u in [*words, b"never seen"]:
            (place,), (known,) = totals.find(own := hpylm._context_of([u]))
            seated, laid = (int(totals.customers[place]), int(totals.tables[place])) if known else (0, 0)
            assert seated == sum(n for (a, _), n in pairs.items() if a == u)
            t = [tables.get((int(own[0]), w), min(pairs[u, w], 1)) for w in words]
            assert sum(t) == laid
            p = [hpylm.predictive(pairs[u, w], x, seated, laid, mean[w], totals.discount) for w, x in zip(words, t, strict=True)]
            assert sum(p) + hpylm.predictive(0, 0, seated, laid, other, totals.discount) == pytest.approx(1, abs=1e-6)


def plain_scores(docs, held, sweeps, seed=0):
    """One customer at a time on one machine: mean log10 probabilities of the held-out texts, with the same discounts."""
    rng = np.random.default_rng(seed)
    toks = {i: [*t.split(), ""] for i, t in docs}
    pairs = [(a, b) for i, ws in toks.items() if not held(i) for a, b in zip(["", *ws[:-1]], ws, strict=True)]
    counts = Counter(pairs)
    words = {w for _, w in pairs}
    kinds = Counter(w for _, w in counts)
    d, r = (hpylm._discount(sum(c == 1 for c in x.values()), sum(c == 2 for c in x.values())) for x in (counts, kinds))
    seats, root = {}, {}  # (u, w) -> customers by table; w -> customers by table
    size, all_t = Counter(), Counter()
    state = {"m": 0, "s": 0}

    def parent(w):
        m = sum(root.get(w, ()))
        return (m - r * len(root.get(w, ())) + (1 + r * state["s"]) / (len(words) + 1)) / (1 + state["m"])

    def join_root(w):
        own = root.setdefault(w, [])
        p = np.asarray([n - r for n in own] + [(1 + r * state["s"]) / (len(words) + 1)])
        k = rng.choice(len(p), p=p / p.sum())
        state["m"] += 1
        if k == len(own):
            own.append(1)
            state["s"] += 1
        else:
            own[k] += 1

    def leave_root(w):
        own = root[w]
        k = rng.choice(len(own), p=np.asarray(own) / sum(own))
        own[k] -= 1
        state["m"] -= 1
        if not own[k]:
            own.pop(k)
            state["s"] -= 1

    def join(u, w):
        own = seats.setdefault((u, w), [])
        p = np.asarray([n - d for n in own] + [(1 + d * all_t[u]) * parent(w)])
        k = rng.choice(len(p), p=p / p.sum())
        size[u] += 1
        if k == len(own):
            own.append(1)
            all_t[u] += 1
            join_root(w)
        else:
            own[k] += 1

    def leave(u, w):
        own = seats[u, w]
        k = rng.choice(len(own), p=np.asarray(own) / sum(own))
        own[k] -= 1
        size[u] -= 1
        if not own[k]:
            own.pop(k)
            all_t[u] -= 1
            leave_root(w)

    for u, w in pairs:
        join(u, w)
    sums = Counter()
    test = Counter((a, b) for i, ws in toks.items() if held(i) for a, b in zip(["", *ws[:-1]], ws, strict=True))
    for n in range(sweeps):
        for u, w in pairs:
            leave(u, w)
            join(u, w)
        if n >= sweeps // 2:
            for u, w in test:
                own = seats.get((u, w), [])
                sums[u, w] += (sum(own) - d * len(own) + (1 + d * all_t[u]) * parent(w)) / (1 + size[u])
    return {i: sum(math.log10(sums[a, b] / (sweeps - sweeps // 2)) for a, b in zip(["", *ws[:-1]], ws, strict=True)) for i, ws in toks.items() if held(i)}


def test_scores_against_a_plain_sampler(spark):
    docs = corpus(240, 1)
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.id: r.score for r in hpylm.score(df, F.col("doc_id") % 4 != 0).collect()}
    want = plain_scores(docs, lambda i: i % 4 == 0, 16)
    assert abs(sum(got[i] for i in want) / sum(want.values()) - 1) < 0.01
    assert np.corrcoef([got[i] for i in want], list(want.values()))[0, 1] > 0.995


def test_cutting_the_work_does_not_move_scores_much(spark, sf001, monkeypatch):
    docs = spark.read.parquet(f"{sf001}/documents.parquet")
    one = {r.id: r for r in hpylm.score(docs, ~held_out()).collect()}
    for name, value in (("BATCH_BYTES", 20_000), ("TOKENS_PER_BUCKET", 700), ("HOT_SHARE", 0.02)):
        monkeypatch.setattr(hpylm, name, value)
    two = {r.id: r for r in hpylm.score(docs, ~held_out()).collect()}
    assert all(one[i].base_score == pytest.approx(two[i].base_score) and one[i].n_known == two[i].n_known for i in one)
    assert sum(r.score for r in one.values()) == pytest.approx(sum(r.score for r in two.values()), rel=0.005)


def test_sampling_settles(spark, sf001):
    """The numbers of tables move less after the burn-in than in its first sweep."""
    trace = hpylm.fit(spark.read.parquet(f"{sf001}/documents.parquet"), ~held_out()).trace
    step = [abs(b[1] - a[1]) for a, b in zip(trace, trace[1:], strict=False)]
    assert len(trace) == 1 + hpylm.BURN_IN + hpylm.SAMPLES and max(step[hpylm.BURN_IN :]) < 0.25 * step[0]


def test_ids_of_any_text(spark):
    ids = ["a\nb", "", "\n", None, "ü", "a\nb"]
    df = spark.createDataFrame([(i, "x y") for i in ids], "doc_id string, text string")
    assert sorted((r.id is None, r.id or "") for r in hpylm.score(df, F.lit(True)).collect()) == sorted((i is None, i or "") for i in ids)


def test_a_pair_that_is_a_third_of_all_is_dealt_out(spark, monkeypatch):
    monkeypatch.setattr(hpylm, "BATCH_BYTES", 2000)
    docs = [(i, "hot pair " * 40 + t) for i, t in corpus(120, 2)]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    got = {r.id: (r.score, r.n_known) for r in hpylm.score(df, F.col("doc_id") % 5 != 0).collect()}
    monkeypatch.setattr(hpylm, "HOT_SHARE", 2.0)  # nothing is hot
    want = {r.id: (r.score, r.n_known) for r in hpylm.score(df, F.col("doc_id") % 5 != 0).collect()}
    assert all(got[i][1] == want[i][1] and got[i][0] == pytest.approx(want[i][0], rel=0.1) for i in want)  # other draws
    assert sum(x[0] for x in got.values()) == pytest.approx(sum(x[0] for x in want.values()), rel=0.01)


def test_contexts_of_equal_short_hash_stay_apart(spark):
    """Two words whose hashes agree in their upper 20 bits don't share a restaurant."""
    words = [f"w{n}" for n in range(8000)]
    short = hpylm.mixed(np.asarray([xxhash.xxh64_intdigest(w.encode()) for w in words], np.uint64)) >> np.uint64(44)
    first, pair = {}, None
    for w, s in zip(words, short.tolist(), strict=True):
        if s in first:
            pair = first[s], w
            break
        first[s] = w
    a, b = pair
    docs = [(n, f"{a} x" if n % 2 else f"{b} y") for n in range(80)] + [(100, f"{a} x"), (101, f"{a} y")]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.id: 10 ** r.score for r in hpylm.score(df, F.col("doc_id") < 100).collect()}
    assert got[100] > 0.4 and got[101] < 0.05


def test_spelling_base(spark, sf001):
    docs = spark.read.parquet(f"{sf001}/documents.parquet")
    flat, spelled = ({r.id: r for r in hpylm.score(docs, ~held_out(), base=b).collect()} for b in ("uniform", "spelling"))
    assert flat.keys() == spelled.keys()
    assert all(flat[i].base_score == spelled[i].base_score and spelled[i].score < 0 for i in flat)
    assert any(abs(flat[i].score - spelled[i].score) > 1e-6 for i in flat)


def test_edges(spark):
    rows = [(1, None), (1, None), (None, "A b"), (2, ""), (3, "x\ny\tz " * 60_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for train in (F.lit(True), F.lit(False), F.lit(None).cast("boolean")):
        out = hpylm.score(df, train).collect()
        assert sorted((r.id is None, r.id or 0, r.n_tokens) for r in out) == [(False, 1, 1), (False, 1, 1), (False, 2, 1), (False, 3, 180_001), (True, 0, 3)]
        assert all(r.score <= 0 and math.isfinite(r.score) for r in out)
        assert all(r.score == r.base_score == 0 for r in out if not r.train_tokens)  # one type, for all words: certain
    assert hpylm.score(df.where("false"), F.lit(True)).count() == 0
    assert {r.held_out for r in hpylm.perplexity(hpylm.score(df, F.col("doc_id") == 3)).collect()} == {True, False}
