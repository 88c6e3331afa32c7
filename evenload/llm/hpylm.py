"""Language-model scores from a hierarchical Pitman-Yor model.

Words, and an end of text, are drawn from context restaurants, one for each word that may stand before. They are known by 40
bits of that word's hash, so about v^2 / 2^41 pairs of v words share one. All context restaurants share one parent, the unigram
restaurant. Its base is uniform over the training words and one type for all others, the space that the base score is over too;
or, with base='spelling', a distribution over all strings: a byte trigram model of the training words. A token's probability in
context u is

    (c_uw - d t_uw + (theta + d T_u) P(w)) / (theta + c_u)

with c the customers (training tokens), t the tables that serve w, T all tables of u; the parent has the same form, and its
customers are the tables of its children. Seating is sampled by Gibbs: the number of tables of each dish is drawn from its full
conditional given all others. That conditional is a product of a generalised Stirling number, the chances of new tables and
the parent's probabilities; it is drawn exactly for up to ``EXACT`` customers and by a normal approximation at its mode
beyond. After ``BURN_IN`` sweeps, predictive probabilities are averaged over ``SAMPLES`` sweeps before logarithms are taken.

A sweep draws all context tables from one state (that of the sweep before, everywhere), then the parent's tables given these.
All sums that cross tasks (tables of each context, of the parent, of hot words) are gathered after every sweep, so each sample
is one consistent state and its probabilities sum to one in every context, however the work is cut.

How it is spread. Counting: training pairs (word, context), counted by batch of documents before they are shuffled, meet by word;
words with over 1/500 of all tokens are spread by context as well. Sweeps map over one compressed row a bucket, which holds the
pairs seen at least twice (a pair seen once always has one table), and tell changed totals only. Scoring: occurrences are
shuffled by word with the sampled tables; pairs of two hot words (250,000 at most), whose tables are broadcast, are dealt out by
batch, so no pair, however common, meets in one task. Scores go back as sums by batch of documents, not by token. What the driver
and each worker hold grows with the training vocabulary (some 24 bytes a word). A cold word's occurrences, 1/500 of all at
most, are scored in one task. The discounts are set from the counts and stay.

Cases: null or empty text: the end alone is scored. Null ids and repeated rows are scored as rows of their own. Without any
training rows all words are of the one other type, so base scores and scores are 0. An empty table gives an empty result. Very
long texts are scored whole. Ids may be of any type that casts to and from string; extra columns are not used.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field, replace
from functools import cache, cached_property

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .blobs import expand, from_planes, planes, squeeze
from .common import durable, lean, lean_group, mixed, partitions_for, pieces, release, text_bytes

CONTEXT_BITS = 40
BATCH_BYTES = 12 << 20
TOKENS_PER_BUCKET = 2_500_000
HOT_SHARE = 0.002
EXACT = 150
BURN_IN = 5
SAMPLES = 3
RANGE_BITS = 6
SEED = 20240
END = b""
_U = np.uint64


def tokens(text: bytes) -> list[bytes]:
    return [*text.lower().split(), END]


def _hot_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of each run of texts the words with over half of HOT_SHARE, and the number of tokens (word null)."""
    seen, n, total = Counter(), 0, 0
    out: Counter = Counter()

    def keep():
        out.update({w: c for w, c in seen.items() if c >= n * HOT_SHARE / 2})

    for batch in pieces(batches):
        for text in text_bytes(batch.column(0)):
            words = tokens(text)
            seen.update(words)
            n += len(words)
            if n > 1_000_000:
                keep()
                seen, n, total = Counter(), 0, total + n
    keep()
    yield pa.RecordBatch.from_arrays([pa.array([None, *out], pa.binary()), pa.array([total + n, *out.values()], pa.int64())], ["word", "n"])


class _Numbers(dict):
    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self)
        return n


#: Pairs of a batch on their way to a bucket: the words, how many pairs each has, their contexts, and numbers: of training tokens
#: when counting; when scoring, documents, doubled, plus 1 in training, as many for each pair as times has.
PAIRS = "bucket int, batch long, words binary, counts binary, contexts binary, numbers binary, times binary"


class _Batch:
    """The tokens of some documents as pairs."""

    def __init__(self, texts: list[bytes], hot: frozenset[bytes]):
        vocabulary = _Numbers()
        vocabulary[END] = 0
        parts = [np.fromiter(map(vocabulary.__getitem__, words := tokens(t)), np.int32, len(words)) for t in texts]
        self.words = list(vocabulary)
        self.length = np.asarray([len(p) for p in parts], np.uint32)
        self.word = np.concatenate(parts)
        self.before = np.r_[0, self.word[:-1]].astype(np.int32)  # a text begins after an end
        self.h = np.fromiter((xxhash.xxh64_intdigest(w) for w in self.words), _U, len(self.words))
        self.own = mixed(self.h) >> _U(64 - CONTEXT_BITS)
        self.hot = np.fromiter((w in hot for w in self.words), bool, len(self.words))

    def rows(self, batch: int, word: np.ndarray, before: np.ndarray, numbers: np.ndarray, buckets: int, by_batch: bool) -> list[tuple]:
        """Rows of PAIRS, pairs by word and context. by_batch: pairs of two hot words are dealt by batch too."""
        context = self.own[before]
        bucket = self.h[word]
        at = np.flatnonzero(self.hot[word])
        bucket[at] = mixed(bucket[at] ^ mixed(context[at]))
        if by_batch:
            at = at[self.hot[before[at]]]
            bucket[at] = mixed(bucket[at] + mixed(np.full(1, batch + 1, _U)))
        bucket %= _U(buckets)
        if buckets * len(self.words) ** 2 < 1 << 64:
            rank, n = np.argsort(np.argsort(self.own)).astype(_U), _U(len(self.words))
            order = np.argsort((bucket * n + word.astype(_U)) * n + rank[before], kind="stable")
        else:
            order = np.lexsort((context, word, bucket))
        bucket, word, context, numbers = bucket[order], word[order], context[order], numbers[order]
        edges = np.searchsorted(bucket, np.arange(buckets + 1, dtype=_U))
        fresh = np.r_[True, (word[1:] != word[:-1]) | (context[1:] != context[:-1]) | (bucket[1:] != bucket[:-1])]
        out = []
        for b in np.flatnonzero(np.diff(edges)).tolist():
            part = slice(edges[b], edges[b + 1])
            first = np.flatnonzero(fresh[part])
            own, count = np.unique(word[part][first], return_counts=True)
            times = planes(np.diff(np.r_[first, edges[b + 1] - edges[b]]).astype(np.uint32)) if by_batch else None
            out.append((b, batch, squeeze(b"\n".join([self.words[w] for w in own.tolist()])), planes(count.astype(np.uint32)), planes(context[part][first]), planes(numbers[part]), times))
        return out


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple]]]:
    """The rows of a partition in groups of about BATCH_BYTES of text (the second column), each with its number."""
    number, rows, size = TaskContext.get().partitionId() << 32, [], 0
    for batch in pieces(batches):
        columns = [text_bytes(c) if k == 1 else c.to_pylist() for k, c in enumerate(batch.columns)]
        for row in zip(*columns, strict=True):
            rows.append(row)
            size += len(row[1])
            if size >= BATCH_BYTES:
                yield number, rows
                number, rows, size = number + 1, [], 0
    if rows:
        yield number, rows


def _arrow(rows: list[tuple], ddl: str) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "string": pa.string(), "array<binary>": pa.list_(pa.binary())}
    fields = [f.split() for f in ddl.split(", ")]
    columns = zip(*rows, strict=True) if rows else [[]] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(columns, fields, strict=True)], [n for n, _ in fields])


def _training_pairs(buckets: int, hot: frozenset[bytes]):
    """A map of (train, text), training rows, to rows of PAIRS with each pair once a batch, and its count."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, rows in _grouped(batches):
            b = _Batch([t for _, t in rows], hot)
            pair, count = np.unique(b.word.astype(np.int64) * len(b.words) + b.before, return_counts=True)
            yield _arrow(b.rows(number, pair // len(b.words), pair % len(b.words), count.astype(np.uint32), buckets, False), PAIRS)

    return run


def _occurrences(buckets: int, hot: frozenset[bytes]):
    """A map of (train, text, row id bytes) to rows of SCORED; a bucket under 0 holds what the batch knows of its documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, rows in _grouped(batches):
            train, texts, ids = zip(*rows, strict=True)
            b = _Batch(texts, hot)
            marked = 2 * np.arange(len(rows), dtype=np.uint32) + np.asarray(train, np.uint32)
            out = b.rows(number, b.word, b.before, np.repeat(marked, b.length), buckets, True)
            known = np.asarray([-1 if i is None else len(i) for i in ids], np.int64)
            out.append((-1 - number % buckets, number, squeeze(b"".join(i or b"" for i in ids)), planes(b.length), planes(known), planes(marked), None))
            yield _arrow([(*r, None, None, None, None) for r in out], SCORED)

    return run


@dataclass
class Totals:
    """What all buckets have to know of a state; numbers for each context, the rest is of bounded size."""

    hot: dict[bytes, int] = field(default_factory=dict)  # word -> training tokens
    hot_customers: dict[bytes, int] = field(default_factory=dict)  # in the parent: tables of all contexts
    hot_tables: dict[bytes, int] = field(default_factory=dict)  # in the parent
    n: int = 0
    v: int = 0
    contexts: np.ndarray = field(default_factory=lambda: np.empty(0, _U))  # those with training tokens, ascending
    customers: np.ndarray = field(default_factory=lambda: np.empty(0, np.uint32))  # of each of them
    tables: np.ndarray = field(default_factory=lambda: np.empty(0, np.uint32))
    once: int = 0
    twice: int = 0
    root_once: int = 0
    root_twice: int = 0
    root_tables: int = 0
    all_tables: int = 0
    base: str = "uniform"
    spelling: Spelling | None = None

    def find(self, contexts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places of contexts, and whether they have training tokens."""
        if not len(self.contexts):
            return np.zeros(len(contexts), np.int64), np.zeros(len(contexts), bool)
        at = np.minimum(np.searchsorted(self.contexts, contexts), len(self.contexts) - 1)
        return at, self.contexts[at] == contexts

    def log_base(self, words: list[bytes]) -> np.ndarray:
        if self.base == "spelling":
            return self.spelling.log(words)
        return np.full(len(words), -math.log(self.v + 1))

    def parent(self, customers: np.ndarray, tables: np.ndarray, log_base: np.ndarray) -> np.ndarray:
        """The unigram restaurant's probability of words with so many customers and tables."""
        d = self.root_discount
        return (customers - d * tables + (STRENGTH + d * self.root_tables) * np.exp(log_base)) / (STRENGTH + self.all_tables)

    @property
    def discount(self) -> float:
        return _discount(self.once, self.twice)

    @property
    def root_discount(self) -> float:
        return _discount(self.root_once, self.root_twice)


STRENGTH = 1.0
#: Sums travel as whole numbers of 1 / UNITS: about 1e-10 is lost for each bucket that a document has words in.
UNITS = 1 << 32


def _discount(once: int, twice: int) -> float:
    return min(0.95, max(0.05, (once + 1) / (once + 2 * twice + 3)))


class Spelling:
    """log P(string) under an interpolated byte trigram model; 0x20 begins and ends strings."""

    WEIGHT = 4.0

    def __init__(self, keys: np.ndarray, counts: np.ndarray):
        self.keys, self.counts = keys, counts.astype(np.float64)
        pair, last = keys >> 8, keys & 0xFFFF
        self.n12 = np.bincount(pair, counts, 1 << 16)
        n23 = np.bincount(last, counts, 1 << 16)
        n2 = n23.reshape(256, 256).sum(axis=1)
        n3 = n23.reshape(256, 256).sum(axis=0)
        p3 = (n3 + 1) / (n3.sum() + 256)
        self.p23 = ((n23.reshape(256, 256) + self.WEIGHT * p3) / (n2[:, None] + self.WEIGHT)).ravel()

    @staticmethod
    def codes(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The trigrams of all words with their ends, and where each word's begin."""
        raw = np.frombuffer(b"  " + b"  ".join(words) + b" ", np.uint8).astype(np.int64)
        size = np.fromiter(map(len, words), np.int64, len(words)) + 1
        begins = np.cumsum(size) - size
        at = np.arange(size.sum()) + 2 + np.repeat(np.arange(len(words)), size)
        return (raw[at - 2] << 16) | (raw[at - 1] << 8) | raw[at], begins

    @staticmethod
    def count(words: list[bytes], at_once: int = 20_000) -> tuple[np.ndarray, np.ndarray]:
        """The trigrams of all words, ascending, and how often each occurs."""
        keys, counts = np.empty(0, np.int64), np.empty(0, np.int64)
        for k in range(0, len(words), at_once):
            own, n = np.unique(Spelling.codes(words[k : k + at_once])[0], return_counts=True)
            keys, index = np.unique(np.concatenate([keys, own]), return_inverse=True)
            counts = np.bincount(index, np.concatenate([counts, n]), len(keys)).astype(np.int64)
        return keys, counts

    def log(self, words: list[bytes], at_once: int = 20_000) -> np.ndarray:
        parts = [self._log(words[k : k + at_once]) for k in range(0, len(words), at_once)]
        return np.concatenate(parts) if parts else np.empty(0)

    def _log(self, words: list[bytes]) -> np.ndarray:
        codes, begins = self.codes(words)
        low = np.zeros(len(codes))
        if len(self.keys):
            place = np.minimum(np.searchsorted(self.keys, codes), len(self.keys) - 1)
            low = np.where(self.keys[place] == codes, self.counts[place], 0.0)
        p = (low + self.WEIGHT * self.p23[codes & 0xFFFF]) / (self.n12[codes >> 8] + self.WEIGHT)
        return np.add.reduceat(np.log(p), begins)


@cache
def _stirling(discount: float) -> np.ndarray:
    """log of the generalised Stirling numbers S(c, t), c and t up to EXACT; S(c+1, t) = S(c, t-1) + (c - discount t) S(c, t)."""
    out = np.full((EXACT + 1, EXACT + 1), -np.inf)
    out[0, 0] = 0.0
    t = np.arange(EXACT + 1)
    for c in range(EXACT):
        with np.errstate(divide="ignore", invalid="ignore"):
            stay = out[c] + np.log(np.maximum(c - discount * t, 0))
        out[c + 1] = np.logaddexp(np.r_[-np.inf, out[c, :-1]], np.where(np.isnan(stay), -np.inf, stay))
    return out


def sample_tables(c: np.ndarray, others: np.ndarray, log_parent: np.ndarray, discount: float, strength: float, rng: np.random.Generator) -> np.ndarray:
    """Tables of dishes with c >= 1 customers each, drawn from their conditionals.

    others: tables of the same restaurant that serve other dishes; log_parent: log of the parent's probability of the dish.
    """
    t = np.ones(len(c), np.int64)
    two, more = np.flatnonzero(c == 2), np.flatnonzero(c > 2)
    if len(two):  # most dishes: the odds of a second table, in closed form
        odds = (strength + discount * (others[two] + 1)) * np.exp(log_parent[two]) / (1 - discount)
        t[two] += rng.random(len(two)) * (1 + odds) < odds
    if not len(more):
        return t
    order = more[np.argsort(c[more], kind="stable")]
    sizes, firsts = np.unique(c[order], return_index=True)
    log_s = _stirling(round(discount, 6))
    for size, first, last in zip(sizes.tolist(), firsts.tolist(), [*firsts.tolist()[1:], len(order)], strict=True):
        if size > EXACT:
            at = order[first:]
            t[at] = _sample_many(c[at].astype(float), strength + discount * others[at], log_parent[at], discount, rng)
            break
        tables = np.arange(1, size + 1)
        step = max(1, 1_000_000 // size)
        for k in range(first, last, step):
            at = order[k : min(k + step, last)]
            new = np.log(strength + discount * (others[at][:, None] + np.arange(size)))
            w = log_s[size, 1 : size + 1] + np.cumsum(new, axis=1) + tables * log_parent[at][:, None]
            w = np.cumsum(np.exp(w - w.max(axis=1, keepdims=True)), axis=1)
            t[at] = 1 + (w < rng.random(len(at))[:, None] * w[:, -1:]).sum(axis=1)
    return t


def _sample_many(c: np.ndarray, room: np.ndarray, log_parent: np.ndarray, d: float, rng: np.random.Generator) -> np.ndarray:
    """For many customers: the conditional's mode, by the saddle point of the Stirling numbers' generating function, and a normal around it."""

    def tables(x):
        return c * (1 - (1 - x) ** d) / (d * x * (1 - x) ** (d - 1))

    def slope(x):
        t = tables(x)
        return np.log((1 - (1 - x) ** d) / d) - np.log(np.maximum(t - 0.5, 1e-9)) + np.log(room + d * t) + log_parent

    low, high = np.full(len(c), 1e-9), np.full(len(c), 1 - 1e-12)
    for _ in range(45):
        x = (low + high) / 2
        up = slope(x) > 0  # more tables would be likelier, and more tables means a smaller x
        low, high = np.where(up, low, x), np.where(up, x, high)
    x = (low + high) / 2
    e = 1e-4 * np.minimum(x, 1 - x)
    t = tables(x)
    curve = (slope(x - e) - slope(x + e)) / (tables(x - e) - tables(x + e))
    spread = np.sqrt(1 / np.maximum(-curve, 1e-12))
    spread = np.where(np.isfinite(spread), np.minimum(spread, np.sqrt(c)), 0.0)
    t = np.where(np.isfinite(t), t, 1.0)
    return np.clip(np.rint(t + 0.5 + spread * rng.standard_normal(len(c))), 1, c).astype(np.int64)


def _pairs(rows: list[dict]) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """The words of a bucket, and the word, context and number of each of its pairs, batch by batch, with the batches' borders."""
    numbers, word, context, number, edges = _Numbers(), [], [], [], [0]
    for r in rows:
        own = np.fromiter(map(numbers.__getitem__, expand(r["words"]).split(b"\n")), np.int64)
        word.append(np.repeat(own, from_planes(r["counts"], np.uint32)))
        context.append(from_planes(r["contexts"], _U))
        if r["times"] is not None:
            times = from_planes(r["times"], np.uint32)
            word[-1], context[-1] = np.repeat(word[-1], times), np.repeat(context[-1], times)
        number.append(from_planes(r["numbers"], np.uint32))
        edges.append(edges[-1] + len(number[-1]))
        r.update(words=None, contexts=None, numbers=None)  # taken over
    return list(numbers), np.concatenate(word), np.concatenate(context), np.concatenate(number), edges


#: kept_t, kept_s: the tables of the samples taken so far, of contexts and of the parent.
STATE = "kind string, key long, word binary, value long, data binary, many binary, contexts binary, c binary, t binary, s binary, kept_t array<binary>, kept_s array<binary>"
TOLD = 5


def _told(kind, key=0, word=None, value=0, data=None) -> tuple:
    return kind, key, word, int(value), data, None, None, None, None, None, None, None


@dataclass
class State:
    """The training words of a bucket; their pairs seen at least twice, by word, with their tables; the parent's tables of words.

    A word's other pairs are only counted (but pairs of two hot words are always listed). A hot word has pairs in many buckets; its tables in the parent are the driver's.
    """

    number: int
    words: list[bytes]
    ones: np.ndarray
    many: np.ndarray
    contexts: np.ndarray
    c: np.ndarray
    t: np.ndarray
    s: np.ndarray
    kept_t: list[bytes] = field(default_factory=list)
    kept_s: list[bytes] = field(default_factory=list)
    blob: bytes | None = None  # the words as they came

    @cached_property
    def hot(self) -> np.ndarray:
        """Which words are hot: those without tables of their own in the parent."""
        return np.flatnonzero(self.s == 0)

    @cached_property
    def word(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.words)), self.many)

    def customers(self, t: np.ndarray) -> np.ndarray:
        """Of each word in the parent, as far as this bucket has them."""
        return self.ones + np.bincount(self.word, t, len(self.words)).astype(np.int64)

    def row(self) -> tuple:
        arrays = [planes(x.astype(np.uint32)) for x in (self.many, self.c, self.t, self.s)]
        return "state", self.number, self.blob or squeeze(b"\n".join(self.words)), len(self.words), planes(self.ones.astype(np.uint32)), arrays[0], planes(self.contexts), *arrays[1:], self.kept_t, self.kept_s

    @staticmethod
    def of(r: dict) -> State:
        many, c, t, s, ones = (from_planes(r[k], np.uint32).astype(np.int64) for k in ("many", "c", "t", "s", "data"))
        words = expand(r["word"]).split(b"\n") if r["value"] else []
        return State(r["key"], words, ones, many, from_planes(r["contexts"], _U), c, t, s, r["kept_t"], r["kept_s"], r["word"])


def _buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[dict]]]:
    rows: dict[int, list[dict]] = {}
    for batch in batches:
        for r in batch.to_pylist():
            rows.setdefault(r["bucket"], []).append(r)
    for number in sorted(rows):
        yield number, sorted(rows.pop(number), key=lambda r: r["batch"])


def _by_range(contexts: np.ndarray, *numbers: np.ndarray) -> list[tuple]:
    """Rows of ascending contexts, as gaps, with their numbers, by the upper bits of the context."""
    edges = np.searchsorted(contexts, np.arange((1 << RANGE_BITS) + 1, dtype=_U) << _U(CONTEXT_BITS - RANGE_BITS))
    parts = [(k, slice(edges[k], edges[k + 1])) for k in np.flatnonzero(np.diff(edges)).tolist()]
    return [_told("context", k, value=len(numbers), data=planes(np.concatenate([np.diff(contexts[p], prepend=_U(0)), *(x[p].astype(np.int64).view(_U) for x in numbers)]))) for k, p in parts]


def _summed(parts: list[bytes], width: int) -> np.ndarray:
    """Contexts, ascending, with the sums of their numbers: rows of longs."""
    told = [from_planes(x, np.int64).reshape(1 + width, -1) for x in parts]
    every = np.concatenate([np.concatenate([np.cumsum(x[:1], axis=1), x[1:]]) for x in told], axis=1)
    own, index = np.unique(every[0], return_inverse=True)
    return np.stack([own, *(np.rint(np.bincount(index, x, len(own))).astype(np.int64) for x in every[1:])])


def _context_of(words) -> np.ndarray:
    return mixed(np.fromiter((xxhash.xxh64_intdigest(w) for w in words), _U, len(words))) >> _U(64 - CONTEXT_BITS)


def _count(hot: frozenset[bytes], base: str):
    """The first state and its totals: every pair has one table, and every word one in the parent."""
    hot_contexts = _context_of(hot)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, rows in _buckets(batches):
            words, word, context, count, _ = _pairs(rows)
            contexts, index = np.unique(context, return_inverse=True)
            del context
            key, index = np.unique((word << 32) | index, return_inverse=True)
            c = np.bincount(index, count, len(key)).astype(np.int64)
            del word, index, count
            word, at = key >> 32, key & 0xFFFFFFFF
            seated, tables = np.bincount(at, c, len(contexts)), np.bincount(at, minlength=len(contexts))
            yield _arrow(_by_range(contexts, seated, tables), STATE)
            cold = np.fromiter((w not in hot for w in words), bool, len(words))
            pairs, c_word = np.bincount(word, minlength=len(words)), np.bincount(word, c, len(words)).astype(np.int64)
            some = (c > 1) | (~cold[word] & np.isin(contexts, hot_contexts)[at])
            state = State(number, words, np.bincount(word[~some], minlength=len(words)), np.bincount(word[some], minlength=len(words)), contexts[at[some]], c[some], np.ones(some.sum(), np.int64), cold.astype(np.int64))
            spelled = [w for w, k in zip(words, cold.tolist(), strict=True) if k]
            told = [("n", c.sum()), ("v", len(spelled)), ("once", (c == 1).sum()), ("twice", (c == 2).sum()), ("root_once", (pairs[cold] == 1).sum()), ("root_twice", (pairs[cold] == 2).sum()), ("root_tables", len(spelled)), ("all_tables", len(c))]
            out = [state.row(), *(_told(k, value=v) for k, v in told)]
            out += [_told("hot", 0, words[n], c_word[n]) for n in np.flatnonzero(~cold)] + [_told("hot_customers", 0, words[n], pairs[n]) for n in np.flatnonzero(~cold)]
            if base == "spelling":
                keys, counts = Spelling.count(spelled)
                out.append(_told("spelling", data=squeeze(keys.astype(np.int64).tobytes() + counts.astype(np.int64).tobytes())))
            yield _arrow(out, STATE)

    return run


def _sweep(shared, sweep: int, keep: bool):
    """Draw all tables of a bucket's contexts from the state before, then the parent's of its words; tell what has changed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: Totals = shared.value
        for batch in batches:
            for r in batch.to_pylist():
                b = State.of(r)
                rng = np.random.default_rng([SEED, sweep, b.number])
                log_base, word = totals.log_base(b.words), b.word
                at, _ = totals.find(b.contexts)
                others = totals.tables[at].astype(np.int64) - b.t
                t = sample_tables(b.c, others, np.log(_parent(b, totals, b.t, b.s, log_base))[word], totals.discount, STRENGTH, rng)
                m, cold = b.customers(t), b.s > 0
                s = np.zeros(len(m), np.int64)
                s[cold] = sample_tables(m[cold], totals.root_tables - b.s[cold], log_base[cold], totals.root_discount, STRENGTH, rng)
                moved = np.flatnonzero(t != b.t)
                contexts, index = np.unique(b.contexts[moved], return_inverse=True)
                told = _by_range(contexts, np.rint(np.bincount(index, (t - b.t)[moved], len(contexts))))
                told += [_told("hot_customers", 0, b.words[n], m[n]) for n in b.hot.tolist()]
                told += [_told("root_tables", value=s.sum()), _told("all_tables", value=m.sum())]
                kept = ([planes(t.astype(np.uint32))], [planes(s.astype(np.uint32))]) if keep else ([], [])
                yield _arrow([replace(b, t=t, s=s, kept_t=b.kept_t + kept[0], kept_s=b.kept_s + kept[1]).row(), *told], STATE)

    return run


def _parent(b: State, totals: Totals, t: np.ndarray, s: np.ndarray, log_base: np.ndarray) -> np.ndarray:
    """P of the bucket's words in the state that totals are of."""
    m, s = b.customers(t), s.copy()
    for n in b.hot.tolist():
        m[n], s[n] = totals.hot_customers[b.words[n]], totals.hot_tables[b.words[n]]
    return totals.parent(m, s, log_base)


def _hot_pairs(hot: frozenset[bytes]):
    """The tables, in each sample, of pairs of hot words: at most the square of their number."""
    hot_contexts = _context_of(hot)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                b = State.of(r)
                kept = [from_planes(x, np.uint32) for x in b.kept_t]
                ends = np.cumsum(b.many)
                for n in b.hot.tolist():
                    part = slice(ends[n] - b.many[n], ends[n])
                    at = np.flatnonzero(np.isin(b.contexts[part], hot_contexts)) + part.start
                    if len(at):
                        numbers = np.concatenate([b.contexts[at].view(np.int64), b.c[at], *(x[at].astype(np.int64) for x in kept)])
                        yield pa.RecordBatch.from_arrays([pa.array([b.words[n]], pa.binary()), pa.array([planes(numbers)], pa.binary())], ["word", "data"])

    return run


SCORED = f"{PAIRS}, ones binary, many binary, kept_t array<binary>, kept_s array<binary>"


def _score(shared_totals, shared_hot, hot: frozenset[bytes]):
    """Rows of SCORED, of a bucket at a time, to sums by batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        samples: list[Totals] = shared_totals.value
        hot_t: dict[bytes, np.ndarray] = shared_hot.value
        for number, rows in _buckets(batches):
            if number < 0:
                for r in rows:
                    yield _arrow([(r["batch"], None, r["numbers"], r["words"], r["contexts"], r["counts"])], BACK)
                continue
            state = next((r for r in rows if r["many"] is not None), None)
            own = [r for r in rows if r["many"] is None]
            if own:
                yield from _bucket_scores(own, state, samples, hot_t, hot)

    return run


def _bucket_scores(rows: list[dict], state: dict | None, samples: list[Totals], hot_t: dict[bytes, np.ndarray], hot: frozenset[bytes]) -> Iterator[pa.RecordBatch]:
    totals = samples[0]
    batch = [r["batch"] for r in rows]
    words, word, context, marked, edges = _pairs(rows)
    contexts, index = np.unique(context, return_inverse=True)
    del context
    key, dish = np.unique((word << 32) | index, return_inverse=True)
    dish = dish.astype(np.int32)
    del index
    c = np.bincount(dish, marked & 1, len(key)).astype(np.int64)
    word, context = key >> 32, key & 0xFFFFFFFF
    c_word = np.bincount(word, c, len(words)).astype(np.int64)
    t = [np.minimum(c, 1) for _ in samples]
    customers, tables = [np.zeros(len(words), np.int64) for _ in samples], [np.zeros(len(words), np.int64) for _ in samples]

    def put(words_at: np.ndarray, at: np.ndarray, kept: list[np.ndarray]) -> np.ndarray:
        """Tables of pairs, given by word and context, to their dishes, and where these are."""
        place = np.minimum(np.searchsorted(contexts, at), len(contexts) - 1)
        wanted = (words_at << 32) | place
        found = np.minimum(np.searchsorted(key, wanted), len(key) - 1)
        ok = (contexts[place] == at) & (key[found] == wanted)
        for mine, x in zip(t, kept, strict=True):
            mine[found[ok]] = x[ok]
        return found[ok], ok

    numbers = {w: n for n, w in enumerate(words)}
    if state is not None:
        b = State.of({"key": 0, "word": state["words"], "value": 1, "data": state["ones"], "many": state["many"], "contexts": state["contexts"], "c": state["counts"], "t": state["counts"], "s": state["ones"], "kept_t": state["kept_t"], "kept_s": state["kept_s"]})
        mine = np.fromiter((numbers.get(w, -1) for w in b.words), np.int64, len(b.words))
        here = mine >= 0
        kept = [from_planes(x, np.uint32).astype(np.int64) for x in b.kept_t]
        use = here[b.word]
        put(mine[b.word][use], b.contexts[use], [x[use] for x in kept])
        for k, (x, s) in enumerate(zip(kept, b.kept_s, strict=True)):
            customers[k][mine[here]] = b.customers(x)[here]
            tables[k][mine[here]] = from_planes(s, np.uint32)[here]
    for n, w in enumerate(words):
        if w in hot:
            c_word[n] = totals.hot.get(w, 0)
            for k, x in enumerate(samples):
                customers[k][n], tables[k][n] = x.hot_customers.get(w, 0), x.hot_tables.get(w, 0)
            if w in hot_t:  # pairs that are dealt out by batch: their customers aren't all here
                at, real, *kept = hot_t[w]
                found, ok = put(np.full(len(at), n), at.view(_U), kept)
                c[found] = real[ok]
    log_base = totals.log_base(words)
    place, known = totals.find(contexts)
    seated = np.where(known, totals.customers[place], 0)[context] if len(totals.contexts) else np.zeros(len(key))
    p = np.zeros(len(key))
    for x, tables_of, m, s in zip(samples, t, customers, tables, strict=True):
        mean = x.parent(m, s, log_base)[word]
        laid = np.where(known, x.tables[place], 0)[context] if len(x.tables) else np.zeros(len(key))
        p += predictive(c, tables_of, seated, laid, mean, x.discount)
    score = np.log10(p / len(samples))
    base = np.log10((c_word + 0.5) / (totals.n + 0.5 * (totals.v + 1)))[word]
    seen = (c_word > 0)[word]
    docs = marked >> 1
    for k, (at, end) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
        own, (some, index) = dish[at:end], np.unique(docs[at:end], return_inverse=True)
        sums = [np.rint(np.bincount(index, x[own]) * unit).astype(np.int64) for x, unit in ((score, UNITS), (base, UNITS), (seen, 1))]
        yield _arrow([(batch[k], planes(np.diff(some, prepend=np.uint32(0))), planes(np.concatenate(sums)), None, None, None)], BACK)


def predictive(c, t, customers, tables, parent, discount: float):
    """Of words with c customers at t tables in a context with so many customers and tables."""
    return (c - discount * t + (STRENGTH + discount * tables) * parent) / (STRENGTH + customers)


BACK = "batch long, docs binary, sums binary, ids binary, sizes binary, lengths binary"


def _merge(table: pa.Table) -> pa.Table:
    """All sums of one batch of documents; the batch's own row has its marks in place of sums, and no documents."""
    meta, total = None, None
    rows = sorted(table.to_pylist(), key=lambda r: r["ids"] is None)
    for r in rows:
        if r["ids"] is not None:
            meta, length = r, from_planes(r["lengths"], np.uint32).astype(np.int64)
            total = np.zeros((3, len(length)))
        else:
            total[:, np.cumsum(from_planes(r["docs"], np.uint32))] += from_planes(r["sums"], np.int64).reshape(3, -1)
    total[:2] /= UNITS
    sizes, data = from_planes(meta["sizes"], np.int64), expand(meta["ids"])
    ends = np.cumsum(np.maximum(sizes, 0))
    ids = [None if n < 0 else data[e - n : e] for n, e in zip(sizes.tolist(), ends.tolist(), strict=True)]
    held = from_planes(meta["sums"], np.uint32) & 1 == 0
    return pa.table({"id": pa.array(ids, pa.binary()).cast(pa.string()), "held_out": pa.array(held), "n_tokens": pa.array(length), "n_known": pa.array(total[2].astype(np.int64)), "base_score": pa.array(total[1]), "score": pa.array(total[0])})


def _gather(told: DataFrame, before: Totals | None, base: str, sweep: int) -> Totals:
    """The totals of a state; ranges of contexts are summed by tasks, the rest is small. before: the totals that changes are of."""
    width = 1 if before else 2

    def add(key, table):
        own = _summed(table.column("data").to_pylist(), width)
        own[0] = np.diff(own[0], prepend=0)
        return pa.table({"key": [key[0].as_py()], "data": pa.array([planes(own.ravel())], pa.binary())})

    wide = told.where("kind = 'context'").select("key", "data").groupBy("key").applyInArrow(lean_group(add), "key long, data binary")
    found = [from_planes(bytes(r.data), np.int64).reshape(1 + width, -1) for r in sorted(wide.collect(), key=lambda r: r.key)]  # the vocabulary
    contexts = np.concatenate([np.empty(0, _U), *(np.cumsum(x[0]).astype(_U) for x in found)])
    numbers = [np.concatenate([np.empty(0, np.int64), *(x[k] for x in found)]) for k in range(1, width + 1)]
    small_enough = lambda x: x.astype(np.uint32) if x.max(initial=0) < 1 << 32 else x
    small = told.where("kind not in ('context', 'spelling', 'state')").groupBy("kind", "word").agg(F.sum("value").alias("value")).collect()
    words = {k: {bytes(r.word): r.value for r in small if r.kind == k} for k in ("hot", "hot_customers")}
    out = Totals(base=base) if before is None else replace(before)
    for r in small:
        if r.word is None:
            setattr(out, r.kind, r.value)
    out.hot_customers = words["hot_customers"]
    names = sorted(out.hot_customers)
    m = np.asarray([out.hot_customers[w] for w in names], np.int64)
    if before is None:
        out.contexts, (out.customers, out.tables) = contexts, map(small_enough, numbers)
        out.hot = words["hot"]
        out.hot_tables = dict.fromkeys(names, 1)
        out.v += len(names)
        out.root_once, out.root_twice = (out.root_once + int((m == 1).sum()), out.root_twice + int((m == 2).sum()))
        if base == "spelling":
            sums: Counter = Counter()
            for r in told.where("kind = 'spelling'").select("data").toLocalIterator():
                keys, counts = np.frombuffer(expand(bytes(r[0])), np.int64).reshape(2, -1)
                for k, n in zip(keys.tolist(), counts.tolist(), strict=True):
                    sums[k] += n
            for k in Spelling.codes(names)[0].tolist() if names else ():
                sums[k] += 1
            keys = np.asarray(sorted(sums), np.int64)
            out.spelling = Spelling(keys, np.asarray([sums[k] for k in keys.tolist()], np.int64))
    else:
        tables = before.tables.astype(np.int64)
        tables[before.find(contexts)[0]] += numbers[0]
        out.tables = small_enough(tables)
        if names:
            s = np.asarray([before.hot_tables[w] for w in names], np.int64)
            rng = np.random.default_rng([SEED, sweep, 1 << 40])
            out.hot_tables = dict(zip(names, sample_tables(m, before.root_tables - s, before.log_base(names), before.root_discount, STRENGTH, rng).tolist(), strict=True))
    out.root_tables += sum(out.hot_tables.values())
    return out


@dataclass
class Fitted:
    """Sampled states: one row a bucket, with the tables of each sample, and the totals of each sample."""

    states: DataFrame
    samples: list[Totals]
    hot: frozenset[bytes]
    buckets: int
    trace: list[tuple[int, int, int]]  # sweep, tables of all contexts, tables of the parent


def fit(docs: DataFrame, train: Column, text_col: str = "text", base: str = "uniform") -> Fitted:
    """Learn from the rows of docs for which train holds."""
    spark = docs.sparkSession
    text = docs.select(F.col(text_col).cast("string").alias("text"))
    sums = durable(text.mapInArrow(lean(_hot_words), "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")))
    total = sums.where("word is null").agg(F.sum("n")).first()[0] or 0
    hot = frozenset(bytes(r.word) for r in sums.where(F.col("word").isNotNull() & (F.col("n") >= total * HOT_SHARE)).collect())  # at most 1 / HOT_SHARE
    buckets = partitions_for(spark, total, TOKENS_PER_BUCKET)
    source = docs.where(F.coalesce(train, F.lit(False))).select(F.lit(True).alias("train"), F.col(text_col).cast("string").alias("text"))
    pairs = source.mapInArrow(lean(_training_pairs(buckets, hot)), PAIRS).repartitionById(buckets, F.col("bucket"))
    now = durable(pairs.mapInArrow(lean(_count(hot, base)), STATE))
    totals = _gather(now, None, base, 0)
    samples, trace = [], [(0, totals.all_tables, totals.root_tables)]
    for sweep in range(1, BURN_IN + SAMPLES + 1):
        shared = spark.sparkContext.broadcast(totals)
        before, now = now, durable(now.where("kind = 'state'").mapInArrow(lean(_sweep(shared, sweep, sweep > BURN_IN)), STATE))
        totals = _gather(now, totals, base, sweep)
        release(before)
        shared.unpersist()
        trace.append((sweep, totals.all_tables, totals.root_tables))
        if sweep > BURN_IN:
            samples.append(totals)
    return Fitted(now.where("kind = 'state'"), samples, hot, buckets, trace)


def score(docs: DataFrame, train: Column, id_col: str = "doc_id", text_col: str = "text", base: str = "uniform") -> DataFrame:
    """Rows (id, held_out, n_tokens, n_known, train_tokens, base_score, score) for every row of docs.

    train: which rows are learnt from. Scores are log10 probabilities of whole texts with their ends.
    """
    spark = docs.sparkSession
    model = fit(docs, train, text_col, base)
    found: dict[bytes, list[np.ndarray]] = {}
    for r in model.states.mapInArrow(lean(_hot_pairs(model.hot)), "word binary, data binary").collect():  # pairs of hot words
        found.setdefault(bytes(r.word), []).append(from_planes(bytes(r.data), np.int64).reshape(2 + SAMPLES, -1))
    shared_hot = spark.sparkContext.broadcast({w: np.concatenate(x, axis=1) for w, x in found.items()})
    first = model.samples[0]
    shared = spark.sparkContext.broadcast([first, *(replace(x, contexts=first.contexts[:0], customers=first.customers[:0]) for x in model.samples[1:])])
    source = docs.select(F.coalesce(train, F.lit(False)).alias("train"), F.col(text_col).cast("string").alias("text"), F.encode(F.col(id_col).cast("string"), "UTF-8").alias("id"))
    none = F.lit(None).cast("binary")
    states = model.states.select(F.col("key").cast("int").alias("bucket"), F.lit(-1).cast("long").alias("batch"), F.col("word").alias("words"), F.col("c").alias("counts"), "contexts", none.alias("numbers"), none.alias("times"), F.col("data").alias("ones"), "many", "kept_t", "kept_s")
    rows = source.mapInArrow(lean(_occurrences(model.buckets, model.hot)), SCORED).union(states)
    place = F.when(F.col("bucket") >= 0, F.col("bucket")).otherwise(-1 - F.col("bucket"))
    back = rows.repartitionById(model.buckets, place).mapInArrow(lean(_score(shared, shared_hot, model.hot)), BACK)
    merged = back.groupBy("batch").applyInArrow(lean_group(_merge), "id string, held_out boolean, n_tokens long, n_known long, base_score double, score double")
    kind = docs.schema[id_col].dataType
    return merged.select(F.col("id").cast(kind).alias("id"), "held_out", "n_tokens", "n_known", F.lit(first.n).cast("long").alias("train_tokens"), "base_score", "score")


def perplexity(scored: DataFrame, score_col: str = "score") -> DataFrame:
    """Rows (held_out, n_tokens, perplexity): per token, over all rows scored."""
    rate = -F.sum(score_col) / F.sum("n_tokens") * math.log(10)
    return scored.groupBy("held_out").agg(F.sum("n_tokens").alias("n_tokens"), F.exp(rate).alias("perplexity"))
