"""Toxicity by a learned lexicon, Levenshtein automata and context windows.

fit() counts, over labelled documents, in how many toxic and other documents each word and each word beginning occurs, and
takes as terms those whose association with the label is strong (a likelihood-ratio test) and precise. Beginnings that are
precise while the beginning one letter shorter isn't become stems, which catch inflected forms. score() looks up every word of
a text: exact terms and stems first; else the word's Levenshtein automaton is intersected with the trie of learnt words, which
finds misspelled ones (MAX_EDITS edits, or two neighbouring letters exchanged; all learnt words of MIN_FUZZY letters or more,
those that a stem stands for too). Words that occur in harmless labelled documents are never taken for misspellings. Each hit is judged in its context window: inside quotation marks, or near a word of reporting,
it counts as quotation, else as abuse; the features keep the two apart and a logistic regression weighs them.

Bounds: at most SAMPLE_ROWS labelled rows take part in fit() (a documented parameter; they are chosen by a hash of the id). So what
is broadcast is bounded by those rows, whatever the corpus: all their words and beginnings that pass the test (each stands in
three toxic rows at least) and those of their words that are an edit from one of these. None of them is left out.

A line is one quotation context, however long: texts are read once, a slice at a time, with the quotation marks and words of
reporting before and after a hit counted along the way, so time is linear in the text.

Cases: null or empty texts get the score of a text without hits; null labels and labels without a document are left out;
repeated label rows count once (the larger label); repeated documents each get a row; without labelled rows, or with one label
only, there are no terms and every score is the base rate. Extra columns are kept by score().
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ALNUM_LOWER, durable, lean, pieces, slices, text_bytes, with_fields

SAMPLE_ROWS = 200_000
MAX_EDITS = 1
MIN_FUZZY = 5
WINDOW = 12
STEM = range(3, 9)
MIN_TEST = 22.0
MIN_PRECISION = 0.8
KEPT_WORDS = 200_000
THRESHOLD = 0.3
FEATURES = 7
#: Words of reporting, in the languages of the texts, that mark a hit nearby as quotation.
REPORTING = frozenset("said says wrote quoted quote called reported according dit cité selon sagte schrieb zitierte laut dijo escribió citó según".split())
#: Digits and the letters they stand for in disguised spellings.
DISGUISE = bytes.maketrans(b"013457", b"oieast")
#: Marks of print by the byte they begin with, each with the straight quotation mark or the space that takes its place.
_MARKS = {lead: [(m, b'"' if m.decode() in "“”„«»" else b" ") for m in (c.encode() for c in "“”„«»‘’‚‹›–—…\u00a0") if m[:1] == lead] for lead in (b"\xe2", b"\xc2")}
_REPORTING = frozenset(w.encode() for w in REPORTING)


class Trie:
    """Terms by letter; search() runs a word's Levenshtein automaton over it."""

    END = ""

    def __init__(self, terms):
        self.root: dict = {}
        for term in terms:
            node = self.root
            for c in term:
                node = node.setdefault(c, {})
            node[self.END] = term

    def search(self, word: str, edits: int) -> list[tuple[str, int]]:
        """Terms within so many edits, with their distance.

        A state of the automaton is a set of (letters of the word read, edits spent); a trie edge moves all of them at once.
        """
        n, found = len(word), []

        def close(states: dict[int, int]) -> dict[int, int]:
            """Skipping letters of the word costs an edit each."""
            for at in range(min(states, default=n), n):
                spent = states.get(at)
                if spent is not None and spent < edits and spent + 1 < states.get(at + 1, edits + 1):
                    states[at + 1] = spent + 1
            return states

        todo = [(self.root, close({0: 0}))]
        while todo:
            node, states = todo.pop()
            for c, child in node.items():
                if c == self.END:
                    if n in states:
                        found.append((child, states[n]))
                    continue
                after: dict[int, int] = {}
                for at, spent in states.items():
                    if at < n and word[at] == c and spent < after.get(at + 1, edits + 1):
                        after[at + 1] = spent
                    if spent < edits:
                        if spent + 1 < after.get(at, edits + 1):
                            after[at] = spent + 1
                        if at < n and spent + 1 < after.get(at + 1, edits + 1):
                            after[at + 1] = spent + 1
                if after:
                    todo.append((child, close(after)))
        return found


@dataclass
class Model:
    terms: dict[str, float] = field(default_factory=dict)
    stems: dict[str, float] = field(default_factory=dict)
    folded: dict[str, float] = field(default_factory=dict)  # learnt words that a stem stands for
    harmless: frozenset[str] = frozenset()
    weights: list[float] = field(default_factory=lambda: [0.0] * FEATURES + [-2.0])


class Matcher(dict):
    """word bytes -> None, or (kind, weight): kind 0 exact, 1 misspelled, 2 stem. Keeps a bounded number of words."""

    def __init__(self, model: Model):
        super().__init__()
        self.model = model
        self.searched = {t: w for t, w in (model.terms | model.folded).items() if len(t) >= MIN_FUZZY}
        fuzzy = list(self.searched)
        self.swapped = {t[:k] + t[k + 1] + t[k] + t[k + 2 :]: t for t in sorted(fuzzy, reverse=True) for k in range(len(t) - 1)}
        self.heads, self.tails = self._halves(fuzzy, lambda t, k: t[:k]), self._halves(fuzzy, lambda t, k: t[k:])
        self.tries: dict[tuple[bool, str, int], Trie | None] = {}
        self.head_sizes, self.tail_sizes = sorted({*map(len, self.heads)}), sorted({*map(len, self.tails)})
        self.begin, self.end = self.head_sizes[0] if fuzzy else 0, self.tail_sizes[0] if fuzzy else 0
        self.begins, self.ends = {x[: self.begin] for x in self.heads}, {x[-self.end :] for x in self.tails}
        self.stem_sizes = sorted({len(x) for x in model.stems})

    @staticmethod
    def _halves(terms: list[str], half) -> dict[str, list[str]]:
        """The terms by the half of them that is intact."""
        groups: dict[str, list[str]] = {}
        for t in terms:
            groups.setdefault(half(t, (len(t) + 1) // 2), []).append(t)
        return groups

    def _trie(self, terms: dict[str, list[str]], half: str, n: int) -> Trie | None:
        """Of the terms with this half that a word of n letters may be; made when a word first asks for it."""
        key = (terms is self.heads, half, n)
        if key not in self.tries:
            some = [t for t in terms[half] if abs(len(t) - n) <= MAX_EDITS]
            self.tries[key] = Trie(some) if some else None
        return self.tries[key]

    def near(self, word: str) -> tuple[str, int] | None:
        """With one edit, one half of the term is intact: the word's automaton runs over the tries of terms with such a half."""
        n, found = len(word), []
        if word[: self.begin] in self.begins:  # so has each half that begins the word
            for k in self.head_sizes:
                if word[:k] in self.heads and (trie := self._trie(self.heads, word[:k], n)):
                    found += trie.search(word, MAX_EDITS)
        if word[-self.end :] in self.ends:
            for k in self.tail_sizes:
                if word[-k:] in self.tails and (trie := self._trie(self.tails, word[-k:], n)):
                    found += trie.search(word, MAX_EDITS)
        return min(found, key=lambda x: (x[1], x[0]), default=None)

    def misspelled(self, word: str) -> str | None:
        """The learnt word that this one is an edit, or an exchange of neighbouring letters, away from."""
        return found[0] if (found := self.near(word)) else self.swapped.get(word)

    def kind(self, word: str) -> tuple[int, float] | None:
        if (w := self.model.terms.get(word)) is not None:
            return 0, w
        for k in self.stem_sizes:
            if (w := self.model.stems.get(word[:k])) is not None:
                return 2, w
        if word in self.model.harmless:
            return None
        found = self.misspelled(word)
        return found and (1, self.searched[found])

    def __missing__(self, word: bytes):
        if len(self) >= KEPT_WORDS:  # words met early are the frequent ones
            kept = list(islice(self.items(), KEPT_WORDS // 2))
            self.clear()
            self.update(kept)
        text = word.decode()
        got = self.kind(text)
        if got is None and not word.isalpha() and (plain := word.translate(DISGUISE)) != word:
            got = self.kind(plain.decode())
            got = got and (1, got[1])
        self[word] = got
        return got


def plain(text: bytes) -> bytes:
    """Lower case, accented letters too; quotation marks of all kinds as the straight one, other marks of print as spaces."""
    if text.isascii():
        return text.lower()
    text = text.decode().lower().encode()
    for lead, marks in _MARKS.items():
        if lead in text:
            for mark, plain_mark in marks:
                text = text.replace(mark, plain_mark)
    return text


def words_of(text: bytes) -> Iterator[list[bytes]]:
    """Words in lower case, a slice of the text at a time."""
    for part in slices(text):
        yield plain(part).translate(ALNUM_LOWER).split()


def features(text: bytes, match: Matcher) -> list[float]:
    """Plain and quoted hits by kind, the largest plain weight, and the most hits in one window."""
    hits, at = [], 0
    for words in words_of(text):
        hits += [(at + i, *k) for i, k in enumerate(map(match.__getitem__, words)) if k]
        at += len(words)
    out = [0.0] * FEATURES
    if not hits:
        return out
    places = [h[0] for h in hits]
    top, crowd, low = 0.0, 0, 0
    for n, ((place, kind, weight), q) in enumerate(zip(hits, quoted(text, places), strict=True)):
        out[kind if not q else 3 + min(kind, 1)] += 1
        if not q:
            top = max(top, weight)
        while place - places[low] > WINDOW:
            low += 1
        crowd = max(crowd, n - low + 1)
    return [*(math.log1p(x) for x in out[:5]), top, math.log(crowd)]


def quoted(text: bytes, places: list[int]) -> list[bool]:
    """Whether each hit word (places: their numbers, ascending) stands between quotation marks of its line or near a word of reporting in it."""
    at: list[tuple[int, int]] = []  # of each hit, its line and the marks before it
    marks_of: dict[int, int] = {}  # all marks of a line that has hits
    cues: list[int] = []
    cue_lines: list[int] = []
    line = marks = number = 0
    for part in slices(text):
        for k, row in enumerate(plain(part).split(b"\n")):
            if k:
                line, marks = line + 1, 0
            for j, segment in enumerate(row.split(b'"')):
                marks += j > 0
                words = segment.translate(ALNUM_LOWER).split()
                reports = _REPORTING.intersection(words)
                if reports:
                    found = [number + i for i, w in enumerate(words) if w in reports]
                    cues += found
                    cue_lines += [line] * len(found)
                number += len(words)
                while len(at) < len(places) and places[len(at)] < number:
                    at.append((line, marks))
            if at and at[-1][0] == line:
                marks_of[line] = marks
    out = []
    for place, (own, before) in zip(places, at, strict=True):
        k = bisect_left(cues, place)
        near = any(0 <= c < len(cues) and cue_lines[c] == own and abs(cues[c] - place) <= WINDOW for c in (k - 1, k))
        out.append(near or before % 2 == 1 and marks_of[own] > before)
    return out


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of (text, toxic, probe): rows (key, pos, neg, pos_fit, neg_fit); keys are words, and beginnings with a trailing space.

    pos_fit and neg_fit leave the probe documents out.
    """

    def out():
        keys = list(set().union(*seen))
        return pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), *(pa.array([c[k] for k in keys], pa.int64()) for c in (seen[0] + seen[2], seen[1] + seen[3], seen[0], seen[1]))], ["key", "pos", "neg", "pos_fit", "neg_fit"])

    seen = [Counter() for _ in range(4)]
    for batch in pieces(batches):
        for text, toxic, probe in zip(text_bytes(batch.column(0)), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            found = set()
            for words in words_of(text):
                found.update(words)
            starts = set()
            for w in found:
                u = w.decode()
                starts.update(u[:k].encode() + b" " for k in STEM if k <= len(u))
            seen[(not toxic) + 2 * bool(probe)].update(found | starts)
        if sum(map(len, seen)) > 150_000:
            yield out()
            seen = [Counter() for _ in range(4)]
    yield out()


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample_rows: int = SAMPLE_ROWS) -> Model:
    """Learn from the documents that labels names. Only a bounded, hash-chosen sample of at most about sample_rows takes part."""
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(id_col).agg(F.max(F.col(label_col).cast("int")).alias("__y"))
    n = known.count()
    if n > sample_rows:
        known = known.where(F.pmod(F.xxhash64(id_col), F.lit(1_000_000)) < F.lit(int(1e6 * sample_rows / n)))
    known = known.withColumn("__probe", F.pmod(F.xxhash64(id_col, F.lit(1)), F.lit(3)) == 0)
    train = docs.select(id_col, F.col(text_col).cast("string").alias("__text")).join(F.broadcast(known), id_col).select("__text", "__y", "__probe")
    sums = train.groupBy("__y", "__probe").count().collect()
    total = lambda y, fit: sum(r[2] for r in sums if bool(r[0]) == y and not (fit and r[1]))
    rate = (total(True, False) + 0.5) / (total(True, False) + total(False, False) + 1)
    model = Model(weights=[0.0] * FEATURES + [math.log(rate / (1 - rate))])
    if not total(True, True) or not total(False, True):
        return model
    counts = durable(train.mapInArrow(lean(_counts), "key binary, pos long, neg long, pos_fit long, neg_fit long").groupBy("key").agg(*(F.sum(c).alias(c) for c in ("pos", "neg", "pos_fit", "neg_fit"))))
    # the weights come from documents that the trial lexicon hasn't seen; the lexicon itself then uses all
    trial = _lexicon(counts, "pos_fit", "neg_fit", total(True, True), total(False, True))
    shared = docs.sparkSession.sparkContext.broadcast(trial)

    def rows_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        match = Matcher(shared.value)
        for batch in pieces(batches):
            found = [features(t, match) for t in text_bytes(batch.column(0))]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.float64())), batch.column(1)], ["x", "y"])

    # equal feature rows are counted; at most sample_rows rows arrive
    probe = train.where("__probe").select("__text", "__y")
    seen = probe.mapInArrow(lean(rows_of), "x array<double>, y int").groupBy("x", "y").count().collect()
    model = _lexicon(counts, "pos", "neg", total(True, False), total(False, False))
    if {r.y > 0 for r in seen} == {True, False}:
        model.weights = _regression(np.asarray([r.x for r in seen]), np.asarray([float(r.y > 0) for r in seen]), np.asarray([float(r["count"]) for r in seen]))
    else:
        model.weights[-1] = math.log(rate / (1 - rate))
    return model


def _lexicon(counts: DataFrame, pos: str, neg: str, all_pos: int, all_neg: int) -> Model:
    """Terms, stems and harmless neighbours, from the given columns of counts."""
    a, b = F.col(pos), F.col(neg)
    c, d = all_pos - a, all_neg - b
    total = float(all_pos + all_neg)
    part = lambda x, e: F.when(x > 0, x * F.log(x * total / e)).otherwise(0.0)
    g2 = 2 * (part(a, (a + b) * (a + c)) + part(b, (a + b) * (b + d)) + part(c, (c + d) * (a + c)) + part(d, (c + d) * (b + d)))
    strong = counts.where((a > 2) & (a / (a + b) >= MIN_PRECISION)).where(g2 >= MIN_TEST)
    rows = strong.select("key", pos, neg).collect()  # of at most SAMPLE_ROWS documents, each key in three toxic ones at least
    weight = {bytes(r.key).decode(): math.log((r[pos] + 0.5) / (all_pos + 1)) - math.log((r[neg] + 0.5) / (all_neg + 1)) for r in rows}
    stems = {k[:-1]: w for k, w in weight.items() if k.endswith(" ")}
    words = {k: w for k, w in weight.items() if not k.endswith(" ")}
    # a beginning counts as a stem if several words share it and no shorter one does the same
    family = Counter(next((w[:k] for k in STEM if w[:k] in stems), None) for w in words)
    model = Model()
    model.stems = {s: w for s, w in stems.items() if family[s] >= 3 and not any(s[:k] in stems for k in STEM if k < len(s))}
    model.terms = {w: x for w, x in words.items() if not any(w[:k] in model.stems for k in STEM)}
    model.folded = {w: x for w, x in words.items() if w not in model.terms}
    model.harmless = frozenset(_harmless(counts.where(b > 0), model, counts.sparkSession))
    return model


def _harmless(counts: DataFrame, model: Model, spark: SparkSession) -> list[str]:
    """Words near a term that occur in harmless labelled documents."""
    shared = spark.sparkContext.broadcast(model)

    def near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        match = Matcher(shared.value)
        for batch in batches:
            words = [w for w in (k.decode() for k in batch.column(0).to_pylist()) if not w.endswith(" ")]
            yield pa.RecordBatch.from_arrays([pa.array([w for w in words if w not in match.model.terms and match.misspelled(w)], pa.string())], ["word"])

    return [r.word for r in counts.select("key").mapInArrow(lean(near), "word string").collect()]  # all words of the sample an edit from the lexicon's


def _regression(x: np.ndarray, y: np.ndarray, n: np.ndarray, ridge: float = 0.05) -> list[float]:
    """Weighted logistic regression by Newton's method; the last weight is the constant. Deterministic: rows are sorted first."""
    order = np.lexsort((*x.T, y))
    x, y, n = np.c_[x, np.ones(len(x))][order], y[order], n[order]
    w = np.zeros(x.shape[1])
    penalty = np.r_[np.full(x.shape[1] - 1, ridge), 1e-6]
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (n * (p - y)) + penalty * w
        curve = (x * (n * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ x + np.diag(penalty)
        step = np.linalg.solve(curve, gradient)
        w -= step * min(1.0, 4.0 / max(np.abs(step).max(), 1e-9))
        if np.abs(step).max() < 1e-8:
            break
    return w.tolist()


def score(docs: DataFrame, model: Model, text_col: str = "text", out_col: str = "toxicity") -> DataFrame:
    """docs with out_col double, 0 to 1."""
    base = docs.drop(out_col)
    names = base.columns
    where = names.index(text_col)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        match = Matcher(shared.value)
        *w, constant = shared.value.weights
        for batch in pieces(batches):
            z = [sum(a * b for a, b in zip(w, features(t, match), strict=True)) + constant for t in text_bytes(batch.column(where))]
            got = [1 / (1 + math.exp(-max(-30.0, min(30.0, v)))) for v in z]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(got, pa.float64())], [*names, out_col])

    return base.mapInArrow(lean(run), with_fields(base.schema, f"{out_col} double"))
