"""Best-fit decreasing packing of token sequences.

Best fit sees a piece only by its length, and lengths are integers up to ``size``. So the plan is made from the histogram of
lengths (at most ``size`` rows, whatever the corpus): lengths go in decreasing order, and a segment tree over the remaining
capacities finds the tightest open capacity in logarithmic time. Pieces of one length and bins of one history are handled as
runs, which gives exactly the sequences that best-fit decreasing makes one piece at a time, in a plan of a few thousand rows
(its size is checked). Each piece then gets its number among the pieces of its length, counted in two steps over hash buckets
so that no length, however common, meets in one task, and looks up its place in the broadcast plan.

Cases: null or empty text: only the end id, a piece of length 1. Longer documents are cut at multiples of ``size``. Repeated
rows and null ids: each row is packed. An empty table gives no rows. Extra columns are carried along by pack().
"""

from __future__ import annotations

import contextlib
import json
from bisect import bisect_right
from collections.abc import Iterator
from functools import cache
from itertools import islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import durable, lean, partitions_for, slices, text_bytes, unused, with_fields
from .common import pieces as narrow

SIZE = 4096
END_ID = 1
#: Words in a worker's table; a table that is too small has words encoded again and again.
WORDS_KEPT = 400_000
PLAN_LIMIT = 1_000_000


class WordTokens:
    """Token ids of texts, equal to those of the whole text's encoding for tokenizers that drop white space.

    White space separates words before anything else looks at them, so a text is encoded word by word, through a bounded
    table of words already seen. New words of plain Latin letters, digits and marks are encoded many at a time and told apart
    by their end-of-word tokens; others one by one. The constructor checks with a probe that the tokenizer behaves so;
    otherwise texts are encoded whole.
    """

    PROBE = "It's 2 of\tthe\n\n Naïve é ΣΑΣ don't. <|endoftext|> a<|endoftext|>b x y ́z 12345 ok (we're) l'été -- é,è;x9y"
    PLAIN = regex.compile("[\x20-\x7e\xa1-\xac\xae-\u012f\u0132-\u024f]+")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.normalizer = self.model.normalizer
        self.seen: dict[bytes, bytes] = {}
        self.pattern = None
        whole = self._whole([self.PROBE])[0]
        self.by_word = whole == b"".join(self._whole(self.PROBE.split()))
        vocabulary = self.model.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[n for t, n in vocabulary.items() if t.endswith("</w>")]] = True
        del vocabulary
        with contextlib.suppress(KeyError, TypeError, IndexError):
            self.pattern = regex.compile(json.loads(self.model.to_str())["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        if self.by_word and self.pattern:
            words = self.PROBE.encode().split()
            self._learn(words)
            if whole != b"".join(self.seen[w] for w in words):  # as above, but for the fast way
                self.pattern = None
            self.seen.clear()

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.asarray(e.ids, "<u4").tobytes() for e in self.model.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, words: list[bytes]) -> None:
        """Encode words that aren't in the table."""
        joined = b" ".join(words).decode()
        plain = words
        if not self.PLAIN.fullmatch(joined) or "<|" in joined:
            plain = [w for w in words if self.PLAIN.fullmatch(t := w.decode()) and "<|" not in t]
            joined = b" ".join(plain).decode()
        if plain and self.pattern:
            lower = joined.lower()
            self.model.normalizer = None  # these are plain words, already in lower case
            ids = np.asarray(self.model.encode_batch_fast([lower], add_special_tokens=False)[0].ids, "<u4")
            self.model.normalizer = self.normalizer
            pieces = np.cumsum([1 if t.isalpha() else len(self.pattern.findall(t)) for t in lower.split(" ")])
            ends = np.flatnonzero(self.ends[ids]) + 1
            if len(ends) == pieces[-1]:
                cuts, data = (4 * np.where(pieces > 0, ends[np.maximum(pieces, 1) - 1], 0)).tolist(), ids.tobytes()
                self.seen.update(zip(plain, [data[a:b] for a, b in zip([0, *cuts], cuts, strict=False)], strict=True))
        rest = [w for w in words if w not in self.seen]
        if rest:
            self.seen.update(zip(rest, self._whole([w.decode() for w in rest]), strict=True))

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if not self.by_word:
            return self._whole([t.decode() for t in texts])
        parts = [(n, p.split()) for n, t in enumerate(texts) for p in slices(t)]
        new = set().union(*(p for _, p in parts)).difference(self.seen)
        if len(self.seen) + len(new) > WORDS_KEPT:  # words met early are the frequent ones
            self.seen = dict(islice(self.seen.items(), WORDS_KEPT // 2))
            new = set().union(*(p for _, p in parts)).difference(self.seen)
        if new:
            self._learn(list(new))
        out = [b""] * len(texts)
        for n, words in parts:
            out[n] += b"".join(map(self.seen.__getitem__, words))
        return out


def _groups(texts: list[bytes], size: int = 1 << 20) -> Iterator[tuple[int, list[bytes]]]:
    """Neighbouring texts of about size bytes together, each with the number of its first."""
    first, held = 0, 0
    for n, text in enumerate(texts):
        held += len(text)
        if held >= size:
            yield first, texts[first : n + 1]
            first, held = n + 1, 0
    if first < len(texts):
        yield first, texts[first:]


@cache
def _tokens(path: str) -> WordTokens:
    """One per Python worker; its table of words lasts from task to task."""
    return WordTokens(path)


def token_pieces(docs: DataFrame, tokenizer_path: str, text_col: str = "text", size: int = SIZE, end_id: int = END_ID) -> DataFrame:
    """One row per piece: docs' columns but the text, then piece int, start long, length long, ids binary (little-endian uint32)."""
    base = docs.select(*[c for c in docs.columns if c not in (text_col, "piece", "start", "length", "ids")], F.col(text_col).cast("string").alias(text_col))
    names = base.columns[:-1]
    schema = with_fields(base.drop(text_col).schema, "piece int, start long, length long, ids binary")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens, end = _tokens(tokenizer_path), np.asarray([end_id], "<u4").tobytes()
        for batch in narrow(batches):
            rows, piece, start, ids = [], [], [], []
            held = 0

            def out(batch=batch):
                take = pa.array(rows, pa.int64())
                columns = [c.take(take) for c in batch.columns[:-1]]
                length = np.asarray([len(x) // 4 for x in ids], np.int64)
                return pa.RecordBatch.from_arrays([*columns, pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length), pa.array(ids, pa.binary())], [*names, "piece", "start", "length", "ids"])

            texts = text_bytes(batch.column(len(names)))
            for first, group in _groups(texts):
                for row, found in enumerate(tokens.encode(group), first):
                    found += end
                    for n, at in enumerate(range(0, len(found), 4 * size)):
                        rows.append(row)
                        piece.append(n)
                        start.append(at // 4)
                        ids.append(found[at : at + 4 * size])
                    held += len(found)
                if held > 1 << 23:
                    yield out()
                    rows, piece, start, ids, held = [], [], [], [], 0
            yield out()

    return base.mapInArrow(lean(run), schema)


class TightestOpen:
    """A segment tree over remaining capacities 0..size that holds which capacities have open bins."""

    def __init__(self, size: int):
        self.leaves = 1 << (size + 1).bit_length()
        self.any = bytearray(2 * self.leaves)

    def set(self, capacity: int, is_open: bool) -> None:
        at = self.leaves + capacity
        self.any[at] = is_open
        while at > 1:
            at >>= 1
            now = self.any[2 * at] | self.any[2 * at + 1]
            if self.any[at] == now:
                break
            self.any[at] = now

    def find(self, need: int) -> int | None:
        """The smallest open capacity of at least need."""
        at = self.leaves + need
        if self.any[at]:
            return need
        while at > 1:
            if not at & 1 and self.any[at + 1]:
                at += 1
                while at < self.leaves:
                    at = 2 * at if self.any[2 * at] else 2 * at + 1
                return at - self.leaves
            at >>= 1
        return None


def plan(histogram: dict[int, int], size: int = SIZE) -> tuple[dict[int, list[tuple[int, int, int, int]]], int]:
    """Best-fit decreasing of histogram[length] pieces of each length into bins of the given size.

    Returns for each length its runs (first number, first bin, pieces per bin, offset in the bin), and the number of bins.
    Pieces of a run fill one bin after the other.
    """
    tree, open_bins, bins = TightestOpen(size), {}, 0
    out: dict[int, list[tuple[int, int, int, int]]] = {}

    def put(capacity: int, first: int, count: int) -> None:
        if capacity and count:
            if not open_bins.get(capacity):
                tree.set(capacity, True)
            open_bins.setdefault(capacity, []).append((first, count))

    for length in sorted((n for n, c in histogram.items() if c), reverse=True):
        left, number, runs = histogram[length], 0, []
        while left:
            capacity = tree.find(length)
            if capacity is None:
                each = size // length
                capacity, first, count = size, bins, -(-left // each)
                bins += count
            else:
                first, count = open_bins[capacity].pop()
                if not open_bins[capacity]:
                    tree.set(capacity, False)
                each = capacity // length
            full = min(count, left // each)
            rest = min(left - full * each, each - 1) if full < count else 0
            runs.append((number, first, each, size - capacity))
            used = full + bool(rest)
            put(capacity - each * length, first, full)
            if rest:
                put(capacity - rest * length, first + full, 1)
            put(capacity, first + used, count - used)
            number += full * each + rest
            left -= full * each + rest
        out[length] = runs
    return out, bins


def pack(pieces: DataFrame, size: int = SIZE, length_col: str = "length", keys: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """pieces with sequence_id long and offset long. Every length must lie in 1..size.

    keys: columns that tell pieces apart well enough to spread them; rows that agree in all of them may trade places.
    """
    spark = pieces.sparkSession
    base = durable(pieces.drop("sequence_id", "offset"))
    bucket, number, before_it = (unused(base, n) for n in ("bucket", "number", "before"))
    rows = {r[0]: r[1] for r in base.groupBy(length_col).count().collect()}  # at most size rows
    if rows and not all(n and 1 <= n <= size for n in rows):
        raise ValueError(f"lengths must be in 1..{size}")
    runs, _ = plan(rows, size)
    if sum(map(len, runs.values())) > PLAN_LIMIT:
        raise RuntimeError("the packing plan is larger than it can be")
    shared = spark.sparkContext.broadcast({n: tuple(map(list, zip(*r, strict=True))) for n, r in runs.items()})
    total = sum(rows.values())
    buckets = partitions_for(spark, total, 50_000)
    marked = base.withColumn(bucket, F.pmod(F.xxhash64(*keys), F.lit(buckets)).cast("int"))
    before = (
        marked.groupBy(length_col, bucket).agg(F.count("*").alias(number))
        .withColumn(before_it, F.coalesce(F.sum(number).over(Window.partitionBy(length_col).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        .drop(number)
    )
    numbered = (
        marked.withColumn(number, F.row_number().over(Window.partitionBy(length_col, bucket).orderBy(*keys)))
        .join(before, [length_col, bucket])
        .withColumn(number, F.col(before_it) + F.col(number) - 1)
        .select(*base.columns, number)
    )
    names = base.columns
    where = names.index(length_col)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        plans = shared.value
        for batch in batches:
            sequence, offset = [], []
            for length, n in zip(batch.column(where).to_pylist(), batch.column(len(names)).to_pylist(), strict=True):
                starts, first, each, at = plans[length]
                k = bisect_right(starts, n) - 1
                m = n - starts[k]
                sequence.append(first[k] + m // each[k])
                offset.append(at[k] + m % each[k] * length)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(sequence, pa.int64()), pa.array(offset, pa.int64())], [*names, "sequence_id", "offset"])

    return numbered.mapInArrow(lean(place), with_fields(base.schema, "sequence_id long, offset long"))


def sequences(packed: DataFrame, ids_col: str = "ids") -> DataFrame:
    """Rows (sequence_id, length, input_ids array<int>, starts array<int>): the packed sequences themselves, size ids each at most."""

    def join(frames: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in frames:
            out = [np.frombuffer(b"".join(p["ids"] for p in row), "<u4").astype(np.int32) for row in batch.column(1).to_pylist()]
            starts = [[p["offset"] for p in row] for row in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in out], pa.int32()), pa.array(out, pa.list_(pa.int32())), pa.array(starts, pa.list_(pa.int32()))], ["sequence_id", "length", "input_ids", "starts"])

    rows = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", F.col(ids_col).alias("ids")))).alias("pieces"))
    return rows.mapInArrow(lean(join), "sequence_id long, length int, input_ids array<int>, starts array<int>")
