"""Chat formatting with minimum-cost role repair.

A legal conversation is an optional system turn, then user and assistant turns in alternation, from user to assistant. A
dynamic program over this automaton turns any sequence of turns into a legal one at minimum cost: a turn is kept (0), merged
into the message before it (MERGE, plus RELABEL if the roles differ), relabelled (RELABEL), and empty turns may be inserted
before it or at the end (INSERT each). Ties go to the smaller action code, then the earlier state, so the result is unique.
The repaired sequence is rendered in pieces, one row a turn, that give the text when put together in order.

Turns are range-partitioned by conversation and turn, so one endless conversation is spread over many tasks: each task sums its
part of such a conversation as a (min, +) matrix over the automaton's states, the driver links the two parts a partition can
share with its neighbours (two rows a partition), and each task then repairs its part between known states. Partitions are
bounded in rows and, with texts of even sizes, in bytes; a task holds one conversation's part of its partition at a time, as
columns, and makes objects of a few hundred texts.

Cases: a null or unknown role is relabelled; null text is empty; a null conversation id is one conversation, null turns come
first; turns of equal number follow in the order of a hash of role and text, repeated rows stay; an empty table gives an empty
result. Extra columns are dropped.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby, islice

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, lean, partitions_for

MERGE, RELABEL, INSERT = 1.0, 2.0, 3.0
ROLES = ("system", "user", "assistant")
#: States: nothing yet, after system, after user, after assistant.
STATES = ("start", *ROLES)
NEXT = {0: (1, 2), 1: (2,), 2: (3,), 3: (2,)}
END_COST = (2 * INSERT, 2 * INSERT, INSERT, 0.0)
ROWS_PER_TASK = 200_000
BYTES_PER_TASK = 64 << 20
ROWS_AT_ONCE = 500
OUT = "seq long, part int, turn long, role string, action string, cost double, rendered string"
Step = tuple[float, int, tuple[int, ...], str]


def _steps(role: str | None) -> dict[tuple[int, int], Step]:
    """The cheapest way from state to state over a turn of this role: (cost, code, inserted states, action)."""
    out: dict[tuple[int, int], Step] = {}
    for s in range(4):
        ways = [(s, ())] + [(a, (a,)) for a in NEXT[s]] + [(b, (a, b)) for a in NEXT[s] for b in NEXT[a]]
        for now, inserted in ways:
            cost = INSERT * len(inserted)
            moves = [(to, cost + (0.0 if STATES[to] == role else RELABEL), 0 if STATES[to] == role else 2, "keep" if STATES[to] == role else "relabel") for to in NEXT[now]]
            if now and not inserted:
                moves.append((now, MERGE + (0.0 if STATES[now] == role else RELABEL), 1, "merge"))
            for to, c, code, action in moves:
                step = (c, 10 * len(inserted) + code, inserted, action)
                if (s, to) not in out or step < out[s, to]:
                    out[s, to] = step
    return out


STEPS = {r: _steps(r) for r in (*ROLES, None)}
MATRIX = {r: np.array([[STEPS[r].get((s, t), (np.inf,))[0] for t in range(4)] for s in range(4)]) for r in STEPS}


def known_role(role: str | None) -> str | None:
    role = (role or "").strip().lower()
    return role if role in ROLES else None


def repair(roles: list[str | None], entry: int = 0, leave: int | None = None) -> tuple[float, list[tuple[int, int]]]:
    """The cheapest path: its cost and each turn's (state before, state after). leave: the state to end in, else any, with its end cost."""
    cost, back = np.full(4, np.inf), []
    cost[entry] = 0.0
    for r in roles:
        through = cost[:, None] + MATRIX[r]
        back.append(through.argmin(axis=0))
        cost = through.min(axis=0)
    state = int((cost + END_COST).argmin()) if leave is None else leave
    total = float(cost[state] + (END_COST[state] if leave is None else 0.0))
    path = []
    for b in reversed(back):
        path.append((int(b[state]), state))
        state = int(b[state])
    return total, path[::-1]


def summed(roles: list[str | None]) -> np.ndarray:
    out = np.where(np.eye(4) > 0, 0.0, np.inf)
    for r in roles:
        out = (out[:, :, None] + MATRIX[r][None, :, :]).min(axis=1)
    return out


Slice = tuple[list, list, pa.Array]


def _parts(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[object, list[Slice]]]:
    """The conversations of a partition (id, turn, role, text), in order: each id with its slices (turns, known roles, texts)."""
    now, held = None, []
    for batch in batches:
        ids, turns, known = (batch.column(k).to_pylist() for k in range(3))
        known = [known_role(r) for r in known]
        at = 0
        for i, group in groupby(ids):
            end = at + sum(1 for _ in group)
            if held and i != now:
                yield now, held
                held = []
            now = i
            held.append((turns[at:end], known[at:end], batch.column(3).slice(at, end - at)))
            at = end
    if held:
        yield now, held


def _summaries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of (id, role): the first and the last conversation of a partition, summed."""
    ends, last, parts = [], None, 0
    for batch in batches:
        ids, roles = (batch.column(k).to_pylist() for k in range(2))
        for i, group in groupby(zip(ids, roles, strict=True), key=lambda r: r[0]):
            own = [known_role(r) for _, r in group]
            if last is None or last[0] != i:
                parts += 1
                ends, last = [*ends[:1], (i, 0, summed([]))], None
            i, n, matrix = ends[-1]
            last = ends[-1] = (i, n + len(own), (matrix[:, :, None] + summed(own)[None, :, :]).min(axis=1))
    if ends:
        yield pa.RecordBatch.from_arrays(
            [pa.array([TaskContext.get().partitionId()] * len(ends), pa.int32()), pa.array(range(len(ends))), pa.array([parts == 1] * len(ends)), pa.array([str(i) if i is not None else None for i, _, _ in ends], pa.string()), pa.array([n for _, n, _ in ends]), pa.array([m.ravel().tolist() for _, _, m in ends], pa.list_(pa.float64()))],
            ["task", "which", "alone", "conv", "n", "matrix"],
        )


def _linked(ends: list) -> dict[tuple[int, int], tuple[int, int | None, int, bool]]:
    """(task, which) -> entry state, exit state (none at the conversation's end), turns before, whether the conversation goes on."""
    out = {}
    for _, group in groupby(ends, key=lambda r: (r.conv is None, r.conv)):
        group = list(group)
        reach = [np.array([0.0, np.inf, np.inf, np.inf])]
        for r in group:
            reach.append((reach[-1][:, None] + np.array(r.matrix).reshape(4, 4)).min(axis=0))
        state, before = int((reach[-1] + END_COST).argmin()), sum(r.n for r in group)
        for k in reversed(range(len(group))):
            entry = int((reach[k] + np.array(group[k].matrix).reshape(4, 4)[:, state]).argmin())
            before -= group[k].n
            out[group[k].task, group[k].which] = (entry, state, before, k < len(group) - 1)
            state = entry
    return out


def _render(slices: list[Slice], entry: int, leave: int | None, before: int, goes_on: bool) -> Iterator[tuple]:
    _, path = repair([r for _, known, _ in slices for r in known], entry, leave)
    steps, open_message, n = iter(path), before > 0, before
    for turns, known, texts in slices:
        for at in range(0, len(turns), ROWS_AT_ONCE):
            for turn, role, text in zip(turns[at : at + ROWS_AT_ONCE], known[at : at + ROWS_AT_ONCE], texts.slice(at, ROWS_AT_ONCE).to_pylist(), strict=True):
                s, t = next(steps)
                cost, _, inserted, action = STEPS[role][s, t]
                for k, q in enumerate(inserted):
                    yield n, k, turn, STATES[q], "insert", INSERT, ("<|end|>\n" if open_message else "") + f"<|{STATES[q]}|>\n"
                    open_message = True
                piece = "\n" + (text or "") if action == "merge" else ("<|end|>\n" if open_message else "") + f"<|{STATES[t]}|>\n" + (text or "")
                yield n, len(inserted), turn, STATES[t], action, cost - INSERT * len(inserted), piece
                open_message = True
                n += 1
    if not goes_on:
        for k, q in enumerate({1: (2, 3), 2: (3,)}.get(path[-1][1], ())):
            yield n, k, None, STATES[q], "insert", INSERT, f"<|end|>\n<|{STATES[q]}|>\n"
        yield n, 9, None, None, "close", 0.0, "<|end|>\n"


def format_chats(turns: DataFrame, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """Rows (id, seq, part, turn, role, action, cost, rendered); rendered, in order of seq and part, is the conversation's text."""
    spark = turns.sparkSession
    kind = turns.schema[id_col].dataType
    base = turns.select(F.col(id_col).alias("id"), F.col(turn_col).cast("long").alias("turn"), F.col(role_col).cast("string").alias("role"), F.col(text_col).cast("string").alias("text"))
    keys = ["id", "turn", F.xxhash64("role", "text")]
    count, size = base.agg(F.count("*"), F.sum(F.octet_length("text"))).first()
    tasks = max(partitions_for(spark, count, ROWS_PER_TASK), (size or 0) // BYTES_PER_TASK + 1)
    rows = durable(base.repartitionByRange(tasks, *keys).sortWithinPartitions(*keys))
    ends = rows.select("id", "role").mapInArrow(lean(_summaries), "task int, which long, alone boolean, conv string, n long, matrix array<double>").collect()  # two rows a task at most
    links = spark.sparkContext.broadcast(_linked(sorted(ends, key=lambda r: (r.task, r.which))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, names = TaskContext.get().partitionId(), ["id", *[f.split()[0] for f in OUT.split(", ")]]
        parts = _parts(batches)
        k, now = 0, next(parts, None)
        while now is not None:
            (i, own), now = now, next(parts, None)
            which = 0 if k == 0 else 1 if now is None else None
            out = _render(own, *(links.value[task, which] if which is not None else (0, None, 0, False)))
            while some := list(islice(out, ROWS_AT_ONCE)):
                yield pa.RecordBatch.from_arrays([pa.array([i] * len(some), id_type), *(pa.array(c, t) for c, t in zip(zip(*some, strict=True), _ARROW, strict=True))], names)
            k += 1

    from pyspark.sql.pandas.types import to_arrow_type

    id_type = to_arrow_type(kind)
    return rows.mapInArrow(lean(run), f"id {kind.simpleString()}, {OUT}")


_ARROW = (pa.int64(), pa.int32(), pa.int64(), pa.string(), pa.string(), pa.float64(), pa.string())
