import heapq
import random
from collections import Counter, defaultdict

import pytest
import xxhash

from evenload.llm import chat, sharding


def plain_cost(roles):
    """Dijkstra over (turns read, last role) with single edits."""
    nxt = {None: ("system", "user"), "system": ("user",), "user": ("assistant",), "assistant": ("user",)}
    todo, seen = [(0.0, 0, "")], set()
    while todo:
        cost, k, last = heapq.heappop(todo)
        if (k, last) in seen:
            continue
        seen.add((k, last))
        state = last or None
        if k == len(roles) and state == "assistant":
            return cost
        for to in nxt[state]:
            heapq.heappush(todo, (cost + chat.INSERT, k, to))
            if k < len(roles):
                heapq.heappush(todo, (cost + (0 if roles[k] == to else chat.RELABEL), k + 1, to))
        if k < len(roles) and state:
            heapq.heappush(todo, (cost + chat.MERGE + (0 if roles[k] == state else chat.RELABEL), k + 1, state))


def test_cost_is_least():
    rng = random.Random(0)
    for _ in range(400):
        roles = [rng.choice(["system", "user", "assistant", None]) for _ in range(rng.randint(1, 9))]
        cost, path = chat.repair(roles)
        assert cost == plain_cost(roles)
        cut = rng.randint(0, len(roles))
        assert (chat.summed(roles) == (chat.summed(roles[:cut])[:, :, None] + chat.summed(roles[cut:])[None]).min(axis=1)).all()


def check(rows, out):
    """Against brute force: costs, legality, all texts in order."""
    turns, made = defaultdict(list), defaultdict(list)
    for i, t, r, x in rows:
        turns[i].append((t is not None, t or 0, r, x))
    for r in out:
        made[r.id].append(r)
    assert turns.keys() == made.keys()
    for i, got in made.items():
        got.sort(key=lambda r: (r.seq, r.part))
        messages = [r.role for r in got if r.action in ("keep", "relabel", "insert")]
        assert messages[-1] == "assistant" and messages[messages[0] == "system" :][::2] == ["user"] * ((len(messages) - (messages[0] == "system")) // 2)
        own = [r for r in got if r.action in ("keep", "relabel", "merge")]
        assert [r.seq for r in own] == list(range(len(own)))
        assert Counter(r.turn for r in own) == Counter(t if k else None for k, t, *_ in turns[i])
        if len({t for _, t, *_ in turns[i]}) == len(turns[i]):
            roles = [chat.known_role(r) for _, _, r, _ in sorted(turns[i], key=lambda x: x[:2])]
            assert sum(r.cost for r in got) == plain_cost(roles)
            text = "".join(r.rendered for r in got)
            at = 0
            for _, _, _, x in sorted(turns[i], key=lambda x: x[:2]):
                at = text.index(x or "", at) + len(x or "")
            assert text.count("<|end|>") == len(messages)


def test_whole_table_against_brute_force(spark, sf01):
    turns = spark.read.parquet(f"{sf01}/conversations.parquet")
    check([tuple(r) for r in turns.select("conv_id", "turn", "role", "text").collect()], chat.format_chats(turns).collect())


def test_one_long_conversation_over_many_tasks(spark):
    rng = random.Random(4)
    rows = [(7, n, rng.choice(["user", "assistant", "system", "tool"]), f"t{n}.") for n in range(3000)] + [(n, 0, "user", "x") for n in range(3)] + [(9, n, "user", f"y{n}.") for n in range(5)]
    check(rows, chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect())


def test_long_turns_make_more_tasks_and_few_objects(spark, monkeypatch):
    monkeypatch.setattr(chat, "BYTES_PER_TASK", 1 << 20)
    rng = random.Random(6)
    rows = [(n // 40, n, rng.choice(["user", "assistant", "tool"]), f"t{n}." + "x" * 10_000) for n in range(1200)]
    out = chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    assert out.rdd.getNumPartitions() >= 11
    check(rows, out.collect())


def test_fill_of_the_registered_query_against_brute_force():
    """256 shards, 65,537 slots, by whole permutations."""
    import numpy as np

    from evenload.llm import queries

    size = len(sharding.lookup_table(queries.SHARDS))
    step = np.arange(size, dtype=np.uint64)
    orders = []
    for s in queries.SHARDS:
        first, by = xxhash.xxh64_intdigest(s, 1) % size, xxhash.xxh64_intdigest(s, 2) % (size - 1) + 1
        orders.append(iter(((np.uint64(first) + step * np.uint64(by)) % np.uint64(size)).tolist()))
    table, free = [-1] * size, size
    while free:
        for n, order in enumerate(orders):
            if free:
                k = next(k for k in order if table[k] < 0)
                table[k], free = n, free - 1
    assert size == 65_537 and sharding.lookup_table(queries.SHARDS).tolist() == table


def test_chat_edges(spark):
    rows = [(None, 1, "user", "a"), (None, None, None, None), (1, 1, "user", "b"), (1, 1, "user", "b"), (2, 0, " Assistant ", "long " * 100_000), (3, 5, "system", "")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    check(rows, chat.format_chats(df.withColumn("seq", df.turn)).collect())
    assert chat.format_chats(df.where("false")).count() == 0


def test_table_is_even_and_stable():
    names = [f"shard-{n:03d}" for n in range(50)]
    table = sharding.lookup_table(names, 5003)
    counts = Counter(table.tolist())
    assert max(counts.values()) - min(counts.values()) <= 1
    less = sharding.lookup_table(names[:-1], 5003)
    moved = sum(a != b for a, b in zip(table.tolist(), less.tolist(), strict=True) if a != 49) / 5003
    assert moved < 0.05
    heavy = Counter(sharding.lookup_table(names, 5003, {names[0]: 3}).tolist())
    assert 2.8 < heavy[0] / heavy[1] < 3.2
    for bad in ([], ["a", "a"]):
        with pytest.raises(ValueError):
            sharding.lookup_table(bad)
    with pytest.raises(ValueError):
        sharding.lookup_table(["a"], 100)


def plain_fill(names, size):
    """Turn by turn, from whole permutations."""
    import xxhash

    orders = [[(xxhash.xxh64_intdigest(s, 1) + k * (xxhash.xxh64_intdigest(s, 2) % (size - 1) + 1)) % size for k in range(size)] for s in names]
    assert all(sorted(o) == list(range(size)) for o in orders)
    table = {}
    while len(table) < size:
        for n, order in enumerate(orders):
            if len(table) < size:
                table[next(k for k in order if k not in table)] = n
    return [table[k] for k in range(size)]


def test_fill_against_brute_force():
    names = list("abcdefg")
    assert sharding.lookup_table(names, 101).tolist() == plain_fill(names, 101)


def test_assign(spark, sf001, tmp_path):
    docs = spark.read.parquet(f"{sf001}/documents.parquet").withColumn("shard", sharding.F.lit("clash"))
    out = sharding.assign(docs, ["a", "b", "c"], ["doc_id"], 10_007)
    assert out.count() == docs.count() and out.select("doc_id").distinct().count() == docs.select("doc_id").distinct().count()
    table = sharding.lookup_table(["a", "b", "c"], 10_007)
    assert all(r.shard == "abc"[table[r.slot]] for r in out.collect())
    sharding.write(out, str(tmp_path / "x"))
    assert spark.read.parquet(str(tmp_path / "x")).count() == docs.count()
    nulls = spark.createDataFrame([(None, "x"), (None, "x")], "doc_id long, text string")
    assert sharding.assign(nulls, ["a"], ["doc_id"], 11).count() == 2
    assert sharding.assign(nulls.where("false"), ["a"], ["doc_id"], 11).count() == 0
