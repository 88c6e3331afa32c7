"""Posting lists in blocks: word locations are put together before the shuffle, and merged piece by piece behind it.

A task of the map side gathers the locations it has routed, ROWS at a time, and sends a row for each word, shard and cell of
CELL neighbouring document ids, with 6 bytes a location (no more than BLOCK of them in a row). The reduce side has these rows
sorted by Spark, which spills, and merges one cell of one word at a time. So neither side holds a whole list, whatever the
input's size; the order of the input's rows doesn't matter, and a list's pieces have no document in common.

Cases: null documents make a cell of their own; null words are a word; rows that are there twice stay so. The locations of one
word in one document are never cut: a piece may exceed PIECE by one document.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

ROWS = 2_000_000
CELL_BITS = 16
CELL = 1 << CELL_BITS
BLOCK = 1024
PIECE = 65_536
#: Locations that the reduce side decodes at once, more only if one cell of a word has more.
DECODED = 1 << 20


def _code(column: pa.ChunkedArray) -> tuple[np.ndarray, pa.Array]:
    """Small numbers for a column's values, null among them, and the values."""
    known = pc.dictionary_encode(column, null_encoding="encode").combine_chunks()
    known = known.chunk(0) if isinstance(known, pa.ChunkedArray) else known
    return known.indices.to_numpy(zero_copy_only=False).astype(np.int64), known.dictionary


def _plain(column: pa.ChunkedArray, kind: pa.DataType) -> np.ndarray:
    return pc.fill_null(column.cast(kind), 0).to_numpy()


def _starts(*columns: np.ndarray) -> np.ndarray:
    """Where a row differs from the one before."""
    new = np.ones(len(columns[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return np.flatnonzero(new)


def _binary(values: np.ndarray, starts: np.ndarray) -> pa.Array:
    """values, cut at starts."""
    offsets = (np.append(starts, len(values)) * values.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(values))])


def _taken(held: list[pa.RecordBatch]) -> dict[str, pa.ChunkedArray]:
    """The columns of held, which is emptied, so that a column goes when its taker is done with it."""
    rows = pa.Table.from_batches(held)
    held.clear()
    return dict(zip(rows.column_names, rows.columns, strict=True))


def _small(values: np.ndarray) -> np.ndarray:
    """In 4 bytes each, if all fit."""
    return values.astype(np.int32) if not len(values) or -(1 << 31) <= values.min() and values.max() < 1 << 31 else values


def _blocks(columns: dict[str, pa.ChunkedArray]) -> pa.RecordBatch:
    """Columns (bkey, slot, shard, doc, pos), which are taken out one by one, as blocks."""
    word, words = _code(columns.pop("bkey"))
    shard, slot = _plain(columns.pop("shard"), pa.int32()), _plain(columns.pop("slot"), pa.int32())
    key = _small(word * (int(shard.max()) + 1) + shard)
    word = _small(word)
    known = pc.is_valid(columns["doc"]).to_numpy()
    doc, pos = _plain(columns.pop("doc"), pa.int64()), _plain(columns.pop("pos"), pa.int32())
    in_order = known.all() and ((doc[1:] > doc[:-1]) | (doc[1:] == doc[:-1]) & (pos[1:] >= pos[:-1])).all()
    order = _small(np.argsort(key, kind="stable") if in_order else np.lexsort((pos, doc, known, key)))
    low, cell = (doc & (CELL - 1)).astype("<u2"), _small(doc >> CELL_BITS)
    del doc
    key, low, cell, pos, known = key[order], low[order], cell[order], pos[order], known[order]
    group = _starts(key, cell, known)
    counts = -(-np.diff(np.append(group, len(key))) // BLOCK)
    del key
    nth = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    at = np.repeat(group, counts) + nth * BLOCK
    first = order[at]
    return pa.RecordBatch.from_arrays(
        [words.take(pa.array(word[first])), pa.array(slot[first]), pa.array(shard[first]), pa.array(cell[at].astype(np.int64), mask=~known[at]), _binary(low, at), _binary(pos.astype("<i4", copy=False), at)],
        ["bkey", "slot", "shard", "cell", "docs", "positions"],
    )


def gather(routed: DataFrame, doc: str = "doc_id", pos: str = "pos") -> DataFrame:
    """Rows (bkey, slot, shard, cell, docs, positions) of routed locations, each task's own: what is sent to the slots."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
                n += batch.num_rows
            if n >= ROWS:
                yield _blocks(_taken(held))
                n = 0
        if n:
            yield _blocks(_taken(held))
        pa.default_memory_pool().release_unused()

    rows = routed.select("bkey", "slot", "shard", F.col(doc).cast("long").alias("doc"), F.col(pos).cast("int").alias("pos"))
    plain = T.StructType.fromDDL("slot int, shard int, cell long, docs binary, positions binary")
    return rows.mapInArrow(run, T.StructType([T.StructField("bkey", rows.schema["bkey"].dataType), *plain.fields]))


def _parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows, about DECODED locations at a time."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sofar = np.cumsum(pc.binary_length(batch.column("docs")).to_numpy(zero_copy_only=False)) // 2
        cuts = [0, *(_starts(sofar // DECODED)[1:].tolist()), batch.num_rows]
        yield from (batch.slice(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False))


def _groups(rows: pa.Table) -> np.ndarray:
    """Where a new cell of a word's shard begins."""
    return _starts(_code(rows["bkey"])[0], _plain(rows["shard"], pa.int32()), _plain(rows["cell"], pa.int64()), pc.is_valid(rows["cell"]).to_numpy())


def _pieces(rows: pa.Table) -> pa.RecordBatch:
    """Whole cells of blocks as pieces of sorted lists."""
    begins = _groups(rows)
    which = np.repeat(np.arange(len(begins)), np.diff(np.append(begins, rows.num_rows)))
    low = np.frombuffer(b"".join(rows["docs"].to_pylist()), "<u2")
    pos = np.frombuffer(b"".join(rows["positions"].to_pylist()), "<i4")
    sizes = pc.binary_length(rows["docs"]).to_numpy() // 2
    group = np.repeat(which, sizes)
    same = group[1:] == group[:-1]
    if not (~same | (low[1:] > low[:-1]) | (low[1:] == low[:-1]) & (pos[1:] >= pos[:-1])).all():
        order = np.lexsort((pos, low, group))
        low, pos = low[order], pos[order]  # group is sorted as it is
    first = _starts(group)
    place = np.arange(len(group)) - np.repeat(first, np.diff(np.append(first, len(group))))
    docs = _starts(group, low)
    number = np.repeat(place[docs] // PIECE, np.diff(np.append(docs, len(group))))  # of its document's first location
    at = _starts(group, number)
    cell = _plain(rows["cell"], pa.int64())[begins]
    known = pc.is_valid(rows["cell"]).to_numpy()[begins]
    doc = pa.array((cell[group] << CELL_BITS) + low, mask=None if known.all() else ~known[group])
    lists = pa.ListArray.from_arrays(pa.array(np.append(at, len(group)).astype(np.int32)), pa.StructArray.from_arrays([doc, pa.array(pos)], ["doc_id", "pos"]))
    of = pa.array(begins[group[at]])
    one = lambda name: rows[name].take(of).combine_chunks()
    flat = lambda x: pa.concat_arrays(x.chunks) if isinstance(x, pa.ChunkedArray) else x
    return pa.RecordBatch.from_arrays([flat(one("slot")), flat(one("bkey")), flat(one("shard")), lists], ["slot", "bkey", "shard", "postings"])


def merge(shuffled: DataFrame) -> DataFrame:
    """Rows (slot, bkey, shard, postings) of gathered blocks in their slots: lists in pieces, each sorted, a document in one only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for part in _parts(batches):
            rows = pa.Table.from_batches([part])
            rows = rows if held is None else pa.concat_tables([held, rows])
            last = int(_groups(rows)[-1])
            if last:
                yield _pieces(rows.slice(0, last))
            held = rows.slice(last)
        if held is not None:
            yield _pieces(held)
        del held
        pa.default_memory_pool().release_unused()

    ordered = shuffled.sortWithinPartitions("slot", "bkey", "shard", "cell")
    plain = T.StructType.fromDDL("shard int, postings array<struct<doc_id: bigint, pos: int>>")
    return ordered.mapInArrow(run, T.StructType([T.StructField("slot", T.IntegerType()), T.StructField("bkey", shuffled.schema["bkey"].dataType), *plain.fields]))
