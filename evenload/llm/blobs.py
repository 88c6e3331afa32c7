"""Compressed exchanges: documents in batches, and sorted hash sets cut by hash range.

A batch is a run of documents of one input partition, kept in one compressed row. What batches have to tell each other goes as
sorted sets of hashes: gaps between sorted values, byte planes apart, compressed, which takes 2 to 5 bytes a hash where a row
takes 24 or more. Empty slices aren't sent, so there are never more slices than hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, lean, pieces, text_bytes

BATCH_BYTES = 8 << 20
NO_ID = np.iinfo(np.int64).max
_U = np.uint64


def squeeze(data: bytes, level: int = 1) -> bytes:
    return zstandard.ZstdCompressor(level=level).compress(data)


def expand(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data)


def planes(values: np.ndarray) -> bytes:
    """Integers of any width, byte planes apart, compressed."""
    width = values.dtype.itemsize
    return squeeze(np.ascontiguousarray(values.view(np.uint8).reshape(-1, width).T).tobytes())


def from_planes(data: bytes, dtype) -> np.ndarray:
    width = np.dtype(dtype).itemsize
    return np.ascontiguousarray(np.frombuffer(expand(data), np.uint8).reshape(width, -1).T).reshape(-1).view(dtype)


def sorted_set(values: np.ndarray) -> bytes:
    """Ascending unsigned 64-bit values, as gaps."""
    return planes(np.diff(values, prepend=_U(0)))


def from_sorted_set(data: bytes) -> np.ndarray:
    return np.cumsum(from_planes(data, _U), dtype=_U)


def contained(values: np.ndarray, ascending: np.ndarray) -> np.ndarray:
    if not len(ascending):
        return np.zeros(len(values), bool)
    at = np.minimum(np.searchsorted(ascending, values), len(ascending) - 1)
    return ascending[at] == values


def cut(ascending: np.ndarray, bits: int, buckets: int) -> np.ndarray:
    """The borders of buckets (equal ranges of bits-bit hashes) in an ascending array: buckets + 1 places."""
    step = -(-(1 << bits) // buckets)
    edges = np.asarray([min(k * step, (1 << 64) - 1) for k in range(1, buckets)], _U)
    return np.r_[0, np.searchsorted(ascending, edges), len(ascending)]


def batches(docs: DataFrame, id_col: str, text_col: str, batch_bytes: int = BATCH_BYTES) -> DataFrame:
    """Durable rows (batch long, docs long, words long, blob binary); a blob holds ids and texts. Null ids are NO_ID, null texts empty."""

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, ids, texts, size = TaskContext.get().partitionId() << 32, [], [], 0

        def out():
            blob = squeeze(np.asarray(ids, np.int64).tobytes() + np.asarray([len(t) for t in texts], np.int64).tobytes() + b"".join(texts), 3)
            words = sum(len(t.split()) for t in texts)
            return pa.RecordBatch.from_arrays([pa.array([number]), pa.array([len(ids)]), pa.array([words]), pa.array([blob], pa.binary())], ["batch", "docs", "words", "blob"])

        for part in pieces(parts):
            for i, t in zip(part.column(0).to_pylist(), text_bytes(part.column(1)), strict=True):
                ids.append(NO_ID if i is None else i)
                texts.append(t)
                size += len(t)
                if size >= batch_bytes:
                    yield out()
                    number, ids, texts, size = number + 1, [], [], 0
        if ids:
            yield out()

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
    return durable(rows.mapInArrow(lean(run), "batch long, docs long, words long, blob binary"))


def opened(blob: bytes, n: int) -> tuple[np.ndarray, list[bytes]]:
    """ids and texts of a batch."""
    data = expand(blob)
    ids, sizes = np.frombuffer(data, np.int64, n), np.frombuffer(data, np.int64, n, 8 * n)
    ends = 16 * n + np.cumsum(sizes)
    return ids, [data[e - s : e] for s, e in zip(sizes.tolist(), ends.tolist(), strict=True)]
