"""Benchmark decontamination by winnowing.

A window of ``window`` words is the unit of a hit. Winnowing keeps, of each 6 neighbouring 5-gram hashes, the smallest (the
rightmost at ties); 5 + 6 - 1 = 10 = ``window``, so every shared span of ten words shares a kept fingerprint at the same
place of the span. Kept document fingerprints meet kept benchmark fingerprints, each meeting is extended left and right over
equal words, and a run of at least ``window`` words is a hit. An item of fewer words is one window of its own length; its
fingerprint is its whole word sequence (a gram of that length, window 1), which keeps the same guarantee.

What a task holds of the benchmark is a broadcast block of at most ``BLOCK_WORDS`` words. With one block, the usual case,
documents are read once and never shuffled. A larger benchmark meets the documents first: kept fingerprints of both are joined
by shuffle, and only documents that share one are compared with block after block, a job each; their spans are merged by row.

Cases: null or empty text has no words and no hit; items with null text or no words never occur; a null item id is left out of
items but its hits count; repeated items count as often as their ids differ; repeated document rows each get their own row; an
empty benchmark leaves all clean. A very long text is handled in slices of words. Extra columns are kept where documents are
returned.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ALNUM_LOWER, WordHashes, durable, hashed, lean, pieces, rolled, slices, text_bytes, unused, with_fields

WINDOW = 10
GRAM = 5
BLOCK_WORDS = 2_000_000
_U = np.uint64
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def word_list(text: bytes) -> list[bytes]:
    """Lower-cased words; the white-space cut of slices() never divides one."""
    out: list[bytes] = []
    for part in slices(text):
        out += part.translate(ALNUM_LOWER).split()
    return out


def winnowed(grams: np.ndarray, width: int) -> np.ndarray:
    """Places of the kept hashes: of each run of width hashes the smallest, the rightmost at ties."""
    n = len(grams) - width + 1
    if n <= 0:
        return np.empty(0, np.int64)
    best, place = grams[:n].copy(), np.arange(n)
    for j in range(1, width):
        other = grams[j : j + n]
        take = other <= best
        best[take] = other[take]
        place[take] = np.flatnonzero(take) + j
    return np.unique(place)


def fingerprints(h: np.ndarray, sizes, window: int = WINDOW, gram: int = GRAM) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """Of a text's word hashes, for each size: (size, fingerprints, their places). Size 0: winnowed grams; k: every gram of k words."""
    for k in sizes:
        g = rolled(h, k or gram)
        at = np.arange(len(g)) if k else winnowed(g, window - gram + 1)
        if len(at):
            yield k, g[at], at


class Index:
    """Fingerprints of a block of items, for lookup by documents."""

    def __init__(self, items: list[tuple[object, bytes]], window: int = WINDOW, gram: int = GRAM):
        self.window, self.gram, seen = window, gram, WordHashes()
        self.ids = [i for i, _ in items]
        self.words = [word_list(t) for _, t in items]
        keys: dict[int, list[tuple[np.ndarray, np.ndarray, np.ndarray]]] = {}
        for n, w in enumerate(self.words):
            for k, g, at in self.kept(hashed(w, seen), {len(w)} if len(w) < window else {0}):
                keys.setdefault(k, []).append((g, np.full(len(at), n), at))
        self.tables = {}
        for k, parts in keys.items():
            g, n, at = (np.concatenate(x) for x in zip(*parts, strict=True))
            order = np.argsort(g, kind="stable")
            self.tables[k] = (g[order], n[order], at[order])

    def kept(self, h: np.ndarray, sizes) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(size, fingerprints, places): 0 for the winnowed grams of windows, k for all grams of short items of k words."""
        return fingerprints(h, sizes, self.window, self.gram)

    def find(self, words: list[bytes], h: np.ndarray) -> tuple[np.ndarray, set[int]]:
        """Of a document: which words are hit, and the numbers of the items that occur."""
        hit, found = np.zeros(len(words) + 1, np.int32), set()
        for k, g, at in self.kept(h, self.tables):
            keys, item, place = self.tables[k]
            low = np.searchsorted(keys, g)
            ok = keys[np.minimum(low, len(keys) - 1)] == g
            done: dict[tuple[int, int], int] = {}
            for p, own, q in zip(at[ok].tolist(), g[ok], low[ok].tolist(), strict=True):
                while q < len(keys) and keys[q] == own:
                    n, s = int(item[q]), int(place[q])
                    q += 1
                    if done.get((n, p - s), -1) > p:  # inside a run that is known
                        continue
                    start, end = self._extend(words, self.words[n], p, s)
                    if end - start >= (k or self.window):
                        hit[start] += 1
                        hit[end] -= 1
                        found.add(n)
                        done[n, p - s] = end
        return np.cumsum(hit[:-1]) > 0, found

    @staticmethod
    def _extend(words: list[bytes], other: list[bytes], p: int, s: int) -> tuple[int, int]:
        start, q = p, s
        while start and q and words[start - 1] == other[q - 1]:
            start, q = start - 1, q - 1
        end, q = p, s
        while end < len(words) and q < len(other) and words[end] == other[q]:
            end, q = end + 1, q + 1
        return start, end


def _blocks(benchmark: DataFrame, item_col: str, text_col: str) -> Iterator[list[tuple[object, bytes]]]:
    """The items in blocks of at most BLOCK_WORDS words (one item at least), fetched one partition at a time."""
    block, size = [], 0
    for row in benchmark.select(item_col, text_col).toLocalIterator(prefetchPartitions=False):
        text = (row[1] or "").encode()
        words = len(word_list(text))
        if block and size + words > BLOCK_WORDS:
            yield block
            block, size = [], 0
        if words:
            block.append((row[0], text))
            size += words
    yield block


def _spans(mask: np.ndarray) -> list[int]:
    edges = np.flatnonzero(np.diff(np.r_[False, mask, False].astype(np.int8)))
    return edges.tolist()


def _finder(shared):
    """A function of a task: texts -> (n_words, spans, ids) of each."""
    block, size = shared.value
    index, seen = Index(block, size, min(GRAM, size)), WordHashes()

    def find(text: bytes) -> tuple[int, list[int], list[str]]:
        words = word_list(text)
        mask, found = index.find(words, hashed(words, seen))
        return len(words), _spans(mask), sorted({str(index.ids[n]) for n in found if index.ids[n] is not None})

    return find


ADDED = "n_words long, hit_spans array<long>, hit_items array<string>"
NAMES = tuple(f.split()[0] for f in ADDED.split(", "))


def find_hits(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """docs with n_words long, hit_spans array<long> (starts and ends of hit runs, in words) and hit_items array<string> (sorted ids).

    These three replace columns of the same names.
    """
    spark, base = docs.sparkSession, docs.drop(*NAMES)
    blocks = _blocks(benchmark, item_col, item_text_col)
    first, second = next(blocks), next(blocks, None)
    if second is None:
        return _with_hits(base, spark.sparkContext.broadcast((first, window)), text_col)
    # the rows get numbers that last, and those that share a fingerprint with the benchmark go on
    row, gram = unused(base, "row"), min(GRAM, window)
    numbered = durable(base.withColumn(row, F.monotonically_increasing_id()))
    sizes = [r[0] for r in _prints(benchmark.select(F.lit(0).cast("long").alias("row"), F.col(item_text_col).cast("string").alias("text")), window, gram, None).select("size").distinct().collect()]  # at most window
    items = _prints(benchmark.select(F.lit(0).cast("long").alias("row"), F.col(item_text_col).cast("string").alias("text")), window, gram, None).select("size", "print").distinct()
    texts = _prints(numbered.select(F.col(row).alias("row"), F.col(text_col).cast("string").alias("text")), window, gram, sizes)
    shared_rows = texts.join(items, ["size", "print"], "left_semi").select(F.col("row").alias(row)).distinct()
    chosen = durable(numbered.select(row, text_col).join(shared_rows, row, "left_semi"))
    found = None
    for block in _blocks(benchmark, item_col, item_text_col):
        one = _with_hits(chosen, spark.sparkContext.broadcast((block, window)), text_col).where(F.size("hit_spans") > 0).select(row, "hit_spans", "hit_items")
        one = durable(one)
        found = one if found is None else found.unionByName(one)
    # at most a row a block of each document: spans as pairs, put in order and joined where they meet
    pairs = F.transform(F.sequence(F.lit(0), (F.size("hit_spans") / 2 - 1).cast("int")), lambda i: F.struct(F.get("hit_spans", 2 * i).alias("s"), F.get("hit_spans", 2 * i + 1).alias("e")))
    merged = found.withColumn("pairs", pairs).groupBy(row).agg(F.sort_array(F.flatten(F.collect_list("pairs"))).alias("pairs"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("hit_items")))).alias("hit_items"))
    none = F.array().cast("array<long>")

    def joined(out, p):
        last = F.element_at(out, -1)
        apart = (F.size(out) == 0) | (p["s"] > F.try_element_at(out, F.lit(-1)))
        return F.when(apart, F.concat(out, F.array(p["s"], p["e"]))).otherwise(F.concat(F.slice(out, 1, F.size(out) - 1), F.array(F.greatest(last, p["e"]))))

    spans = merged.select(row, F.aggregate("pairs", none, joined).alias("hit_spans"), "hit_items")
    counted = numbered.mapInArrow(lean(_word_counts(numbered.columns.index(text_col))), with_fields(numbered.schema, "n_words long"))
    both = counted.join(spans, row, "left")
    return both.select(*base.columns, "n_words", F.coalesce("hit_spans", none).alias("hit_spans"), F.coalesce("hit_items", F.array().cast("array<string>")).alias("hit_items"))


def _with_hits(base: DataFrame, shared, text_col: str) -> DataFrame:
    names, where = base.columns, base.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = _finder(shared)
        for batch in pieces(batches):
            n_words, spans, ids = zip(*map(find, text_bytes(batch.column(where))), strict=True)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(n_words, pa.int64()), pa.array(spans, pa.list_(pa.int64())), pa.array(ids, pa.list_(pa.string()))], [*names, *NAMES])

    return base.mapInArrow(lean(run), with_fields(base.schema, ADDED))


def _prints(texts: DataFrame, window: int, gram: int, sizes: list[int] | None) -> DataFrame:
    """Rows (row, size, print) of texts (row, text), each once a text; without sizes, those of an item."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = WordHashes()
        for batch in pieces(batches):
            for row, text in zip(batch.column(0).to_pylist(), text_bytes(batch.column(1)), strict=True):
                h = hashed(word_list(text), seen)
                own = sizes if sizes is not None else [len(h)] if 0 < len(h) < window else [0]
                for k, g, _ in fingerprints(h, own, window, gram):
                    g = np.unique(g).view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(g), row)), pa.array(np.full(len(g), k, np.int32)), pa.array(g)], ["row", "size", "print"])

    return texts.mapInArrow(lean(run), "row long, size int, print long")


def _word_counts(where: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            n = [len(word_list(t)) for t in text_bytes(batch.column(where))]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(n, pa.int64())], [*batch.schema.names, "n_words"])

    return run


def cut_hits(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """docs with the hit runs cut out of their texts (from the first hit word to the end of the last of each run); null texts stay null.

    Columns named n_words, hit_spans and hit_items, if docs has them, are dropped.
    """
    base = docs.drop(*NAMES)
    names, where = base.columns, base.columns.index(text_col)
    blocks = _blocks(benchmark, item_col, item_text_col)
    first, second = next(blocks), next(blocks, None)
    shared = docs.sparkSession.sparkContext.broadcast((first, window)) if second is None else None
    rows = base if shared else find_hits(docs, benchmark, text_col, item_col, item_text_col, window).select(*names, "hit_spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = _finder(shared) if shared else None
        for batch in pieces(batches):
            texts = batch.column(where).cast(pa.binary()).to_pylist()
            spans = [find(t or b"")[1] for t in texts] if find else batch.column(len(names)).to_pylist()
            new = pa.array([_without(t, s) for t, s in zip(texts, spans, strict=True)], pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([new if k == where else c for k, c in enumerate(batch.columns[: len(names)])], names)

    return rows.mapInArrow(lean(run), base.schema)


def _without(text: bytes | None, spans: list[int]) -> bytes | None:
    if not spans:
        return text
    words, out, at, number, k = _WORD.finditer(text.lower()), [], 0, 0, 0
    for m in words:
        if number == spans[k]:
            out.append(text[at : m.start()])
        number += 1
        if number == spans[k + 1]:
            at, k = m.end(), k + 2
            if k == len(spans):
                break
    out.append(text[at:])
    return b"".join(out)


def report(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows (id, n_words, n_hit, n_items, items_sha256, contaminated)."""
    found = find_hits(docs.select(id_col, text_col), benchmark, text_col)
    spans = F.col("hit_spans")
    n_hit = F.coalesce(F.aggregate(F.transform(spans, lambda x, i: F.when(i % 2 == 1, x).otherwise(-x)), F.lit(0).cast("long"), lambda a, x: a + x), F.lit(0).cast("long"))
    return found.select(
        F.col(id_col),
        "n_words",
        n_hit.alias("n_hit"),
        F.size("hit_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("hit_items", ","), 256).alias("items_sha256"),
        (F.size(spans) > 0).alias("contaminated"),
    )
