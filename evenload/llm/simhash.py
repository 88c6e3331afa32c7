"""SimHash near-duplicates by ball hashing.

Fingerprints link at ``RADIUS`` = 3 or fewer differing bits. Two balls of radius 1 (half the radius, rounded down) meet when
the fingerprints differ in 2 bits at most. The odd third bit is covered by puncturing: each of four 16-bit blocks is taken
out in turn, and every differing bit lies in one of them, so in that punctured space 2 differing bits are left at most and the
balls meet there. A fingerprint therefore emits 4 * 49 variants instead of the 2,081 of a ball of radius 2. Distinct
fingerprints only are expanded, so copies cost nothing; colliding pairs are verified, and each task passes on a spanning
forest of its verified links, never all pairs.

A bucket with over ``DENSE`` members is not compared pairwise. Its members go through whole-space balls instead (radius 1
meets radius 2; every member of a bucket is within 3 bits of any radius-1 member, so links form a star without verification).

Cases: null or empty text, or no words: fingerprint 0, linked like any other. Under three words: the whole sequence is the one
shingle. Repeated rows: same fingerprint, same component. Null ids are ignored in the smallest id of a component. An empty
table gives an empty result. Extra columns are left alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial
from itertools import islice

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, durable, lean, lookup, merge_labels, mixed, partitions_for, pieces, popcount, text_bytes

RADIUS = 3
BLOCKS = 4
DENSE = 4096
ROWS_PER_TASK = 1_500_000
_U = np.uint64


def fingerprint(text: bytes, size: int = 3, seed: int = 42) -> int:
    """The 64-bit SimHash of a text's word shingles, repeats included; A-Z are lower-cased."""
    words = text.lower().split()
    n = len(words) - size + 1
    if not words:
        return 0
    if n < 1:
        shingles, n = iter([b" ".join(words)]), 1
    else:
        shingles = map(b" ".join, zip(*(islice(words, j, None) for j in range(size)), strict=False))
    hashes = np.fromiter(map(partial(xxhash.xxh64_intdigest, seed=seed), shingles), _U, n)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(_U)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, fp): fp is the fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            fp = np.fromiter(map(fingerprint, text_bytes(batch.column(1))), _U, batch.num_rows).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp)], ["id", "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(lean(run), f"id {kind}, fp long")


def _emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    width = 64 // BLOCKS
    ones = (_U(1) << np.arange(64, dtype=_U)).astype(_U)
    for batch in batches:
        every = np.asarray(batch.column(0)).view(_U)
        for at in range(0, len(every), 2000):
            fp = every[at : at + 2000]
            for block in range(BLOCKS):
                kept = np.r_[0 : block * width, (block + 1) * width : 64]
                flips = np.concatenate([np.zeros(1, _U), ones[kept]])
                base = fp & ~np.bitwise_or.reduce(ones[block * width : (block + 1) * width])
                key = mixed(mixed((base[:, None] ^ flips[None, :]).ravel()) ^ _U(block + 1))
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(np.repeat(fp, len(flips)).view(np.int64))], ["key", "fp"])


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of one task's buckets, a spanning forest of the links (a, b), and (a, null) for members of buckets over DENSE."""
    parts = [(np.asarray(b.column(0)), np.asarray(b.column(1))) for b in batches]
    if not parts:
        return
    key, fp = (np.concatenate(x) for x in zip(*parts, strict=True))
    del parts
    order = np.argsort(key)
    key, fp = key[order], fp[order].view(_U)
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    size = np.diff(np.r_[first, len(key)])
    dense = np.unique(fp[np.repeat(size > DENSE, size)])
    keep = np.repeat((size > 1) & (size <= DENSE), size)
    fp, size = fp[keep], size[(size > 1) & (size <= DENSE)]
    node, index = np.unique(fp, return_inverse=True)
    label = np.arange(len(node))
    left = np.repeat(size, size) - (np.arange(len(fp)) - np.repeat(np.cumsum(size) - size, size)) - 1  # members after this one
    at, step = np.flatnonzero(left > 0), 1
    while len(at):
        near = at[popcount(fp[at] ^ fp[at + step]) <= RADIUS]
        label = merge_labels(label, index[near], index[near + step])
        step += 1
        at = at[left[at] >= step]
    linked = np.flatnonzero(label != np.arange(len(node)))
    a = np.concatenate([node[linked], dense]).view(np.int64)
    b = pa.array(np.concatenate([node[label[linked]], dense]).view(np.int64), mask=np.arange(len(a)) >= len(linked))
    yield pa.RecordBatch.from_arrays([pa.array(a), b], ["a", "b"])


def _dense_links(dense: DataFrame) -> DataFrame:
    """Links of fingerprints in dense buckets, by whole-space balls: radius 1 meets radius 2."""

    def balls(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ones = (_U(1) << np.arange(64, dtype=_U)).astype(_U)
        i, j = np.triu_indices(64, 1)
        flips = np.concatenate([np.zeros(1, _U), ones, ones[i] | ones[j]])
        inner = np.arange(len(flips)) <= 64
        for batch in batches:
            every = np.asarray(batch.column(0)).view(_U)
            for at in range(0, len(every), 200):
                fp = every[at : at + 200]
                key = (fp[:, None] ^ flips[None, :]).ravel().view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(np.repeat(fp, len(flips)).view(np.int64)), pa.array(np.tile(inner, len(fp)))], ["key", "fp", "near"])

    rows = dense.mapInArrow(lean(balls), "key long, fp long, near boolean")
    hub = rows.where("near").groupBy("key").agg(F.min("fp").alias("hub"))
    return rows.join(hub, "key").where("fp <> hub").select(F.col("fp").alias("a"), F.col("hub").alias("b")).distinct()


def links(distinct: DataFrame, count: int) -> DataFrame:
    """distinct: one column fp, each value once. Rows (a, b) that connect all fingerprints within RADIUS bits."""
    spark = distinct.sparkSession
    n = partitions_for(spark, count * BLOCKS * (65 - 64 // BLOCKS), ROWS_PER_TASK)
    spread = distinct.select("fp").repartition(partitions_for(spark, count, 20_000))  # eight bytes a row, before there are many
    found = durable(spread.mapInArrow(lean(_emit), "key long, fp long").repartition(n, "key").mapInArrow(lean(_verify), "a long, b long"))
    dense = found.where("b is null").select(F.col("a").alias("fp")).distinct()
    sure = found.where("b is not null")
    return sure if dense.isEmpty() else sure.union(_dense_links(dense))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, fp, component): component is the smallest id reachable over links of at most RADIUS bits, itself included."""
    prints = durable(fingerprints(docs, id_col, text_col))
    classes = durable(prints.groupBy("fp").agg(F.min("id").alias("least"), F.count("*").alias("n")))
    count, rows = classes.agg(F.count("*"), F.sum("n")).first()
    found = links(classes, count)
    roots = components(found)
    grouped = classes.join(roots.select(F.col("node").alias("fp"), "root"), "fp", "left").select("fp", "least", "n", F.coalesce("root", "fp").alias("root"))
    best = grouped.groupBy("root").agg(F.min("least").alias("component"))
    named = grouped.join(best, "root").select("fp", "component", "n")
    return lookup(prints, named, "fp", rows or 0).select("id", "fp", "component")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents without near-duplicates: of each component the one with the smallest id stays, once. Rows with a null id stay."""
    kept = near_duplicates(docs, id_col, text_col).where("id = component").select(F.col("id").alias(id_col)).distinct()
    chosen = docs.where(F.col(id_col).isNotNull()).join(kept, id_col, "left_semi").dropDuplicates([id_col])
    return chosen.select(docs.columns).unionByName(docs.where(F.col(id_col).isNull()))
