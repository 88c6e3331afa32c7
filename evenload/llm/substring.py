"""Substring deduplication with fixed-block anchors.

A word goes if it lies in a window of ``WINDOW`` = 13 words whose word sequence also starts in a document with a smaller id.

1. Index: of every document the non-overlapping blocks of 7 words (anchors). Probe: every rolling window of 7 words. Any 13
   words hold a whole anchor of the document they stand in (2 * 7 - 1 = 13), so a sequence that two documents share holds an
   anchor of the one, which a rolling window of the other probes. Anchors and probes meet by hash, as compressed sets of short
   hashes; a false meeting only costs work.
2. Extension: where a probed anchor is shared, the windows of 13 words around it are looked up by 96 bits of hashes, with the
   smallest id of each batch; the smallest id of all comes back. Overlapping windows join to maximal exact repeats, and all of
   a repeat's words but those in the smallest document go.

Sequences of 13 words count as equal if 96 bits of them are: about n^2 / 2^97 false pairs among n windows, 0.002 in 100 TB.

Texts travel twice, compressed, in batches of bounded size; hash sets are cut into ranges of bounded size. Copies cost no pairs.

Cases: null or empty text, or under 13 words: nothing goes. Null ids rank behind all ids. Documents of equal id (repeated rows)
don't take words from each other. Empty table: empty result. Ids must be integers.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import blobs
from .blobs import contained, from_planes, from_sorted_set, opened, planes, sorted_set
from .common import WordHashes, hashed, lean, lean_group, partitions_for, rolled

WINDOW = 13
ENTRIES_PER_BUCKET = 2_500_000
#: Of the second hash of windows, whose upper 32 bits travel beside the first.
FACTOR = 0xD6E8FEB86659FD93
_U = np.uint64


def _words(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The word hashes of all texts on end, and where each text ends."""
    seen = WordHashes()
    parts = [hashed(t.split(), seen) for t in texts]
    return (np.concatenate(parts) if parts else np.empty(0, _U)), np.cumsum([len(p) for p in parts])


def _windows(words: np.ndarray, ends: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, document number, hash) of every run of k words inside one document."""
    h = rolled(words, k)
    doc = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0))[: len(h)]
    start = np.arange(len(h))
    inside = start + k <= ends[doc] if len(h) else np.empty(0, bool)
    return start[inside], doc[inside], h[inside]


def _checks(words: np.ndarray, start: np.ndarray, k: int) -> np.ndarray:
    """32 more bits of the runs of k words that begin at start."""
    return (rolled(words, k, FACTOR)[start] >> _U(32)).astype(np.uint32)


def _firsts(*columns: np.ndarray) -> np.ndarray:
    """Where, in ascending rows, a row differs from the one before."""
    fresh = np.zeros(max(len(columns[0]) - 1, 0), bool)
    for x in columns:
        fresh |= x[1:] != x[:-1]
    return np.flatnonzero(np.r_[True, fresh]) if len(columns[0]) else np.empty(0, np.int64)


def _slices(batch: int, ascending: np.ndarray, extra: np.ndarray, bits: int, buckets: int, checks: np.ndarray | None = None) -> pa.Table:
    """One row for each bucket that has hashes."""
    edges = blobs.cut(ascending, bits, buckets)
    full = np.flatnonzero(np.diff(edges))
    part = [slice(edges[k], edges[k + 1]) for k in full]
    return pa.table(
        {
            "bucket": pa.array(full, pa.int32()),
            "batch": pa.array(np.full(len(full), batch), pa.int64()),
            "hashes": pa.array([sorted_set(ascending[p]) for p in part], pa.binary()),
            "extra": pa.array([planes(extra[p]) for p in part], pa.binary()),
            "checks": pa.array([planes(checks[p]) if checks is not None else None for p in part], pa.binary()),
        }
    )


SLICE = "bucket int, batch long, hashes binary, extra binary, checks binary"
FOUND = "batch long, found binary, checks binary"


def _meet(tables, decide):
    """Join the slices of one bucket: decide(batch, hash, extra, first of each equal hash) says which entries to send back."""
    batch = tables.column("batch").to_pylist()
    hashes = [from_sorted_set(x) for x in tables.column("hashes").to_pylist()]
    wide = decide is _seen_before
    extra = np.concatenate([from_planes(x, np.int64 if wide else np.uint8) for x in tables.column("extra").to_pylist()])
    owner = np.repeat(np.arange(len(batch), dtype=np.int32), [len(h) for h in hashes])
    values = np.concatenate(hashes)
    del hashes
    if wide:
        checks = np.concatenate([from_planes(x, np.uint32) for x in tables.column("checks").to_pylist()])
        order = np.lexsort((checks, values))
        checks = checks[order]
    else:
        order = np.argsort(values, kind="stable")
    values, owner, extra = values[order], owner[order], extra[order]
    back = decide(extra, _firsts(values, checks) if wide else _firsts(values), len(values))
    values, owner = values[back], owner[back]
    order = np.argsort(owner, kind="stable")
    values, owner = values[order], owner[order]
    edges = np.searchsorted(owner, np.arange(len(batch) + 1))
    some = [k for k in range(len(batch)) if edges[k] < edges[k + 1]]
    told = checks[back][order] if wide else None
    part = [slice(edges[k], edges[k + 1]) for k in some]
    return pa.table({"batch": pa.array([batch[k] for k in some], pa.int64()), "found": pa.array([sorted_set(values[p]) for p in part], pa.binary()), "checks": pa.array([planes(told[p]) if wide else None for p in part], pa.binary())})


def _both(values: np.ndarray, checks: np.ndarray, ascending: np.ndarray, theirs: np.ndarray) -> np.ndarray:
    """Which (value, check) occur among rows (ascending, theirs)."""
    out = np.zeros(len(values), bool)
    if len(ascending):
        first = _firsts(ascending)
        at = np.searchsorted(ascending, values)
        for j in range(np.diff(np.r_[first, len(ascending)]).max()):  # one, but for values that agree by chance
            k = np.minimum(at + j, len(ascending) - 1)
            out |= (ascending[k] == values) & (theirs[k] == checks)
    return out


def _shared_anchor(extra: np.ndarray, first: np.ndarray, n: int) -> np.ndarray:
    """extra: 1 anchor, 2 in several documents of its batch. Shared: an anchor somewhere, and two documents at least."""
    size = np.diff(np.r_[first, n])
    anchor = np.bitwise_or.reduceat(extra, first)
    good = (anchor & 1 > 0) & ((anchor & 2 > 0) | (size > 1))
    return np.repeat(good, size)


def _seen_before(extra: np.ndarray, first: np.ndarray, n: int) -> np.ndarray:
    """extra: the smallest id of the batch. Sent back where another batch has a smaller one."""
    least = np.minimum.reduceat(extra, first)
    return extra > np.repeat(least, np.diff(np.r_[first, n]))


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """Rows (id, n_words long, n_removed long, kept string): kept is the words that stay, joined by one space."""
    spark = docs.sparkSession
    block = (window + 1) // 2
    texts = blobs.batches(docs, id_col, text_col)
    total = texts.agg(F.sum("words")).first()[0] or 0
    bits = min(64, max(40, total.bit_length() + 13))
    buckets = max(1, -(-total // ENTRIES_PER_BUCKET))
    tasks = partitions_for(spark, buckets, 1)

    def probes(parts):
        for part in parts:
            for batch, n, blob in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(3).to_pylist(), strict=True):
                words, ends = _words(opened(blob, n)[1])
                start, doc, h = _windows(words, ends, block)
                begins = np.r_[0, ends[:-1]]
                anchor = (start - begins[doc]) % block == 0
                h = h >> _U(64 - bits)
                order = np.argsort(h, kind="stable")
                h, doc, anchor = h[order], doc[order], anchor[order]
                if not len(h):
                    continue
                first = np.flatnonzero(np.r_[True, h[1:] != h[:-1]])
                several = np.minimum.reduceat(doc, first) != np.maximum.reduceat(doc, first)
                flags = np.logical_or.reduceat(anchor, first) + 2 * several
                yield from _slices(batch, h[first], flags.astype(np.uint8), bits, buckets).to_batches()

    def candidates(left: pa.Table, right: pa.Table) -> pa.Table:
        """Windows around shared anchors, with the batch's smallest id of each."""
        n = left.column("docs")[0].as_py()
        ids, found = opened(left.column("blob")[0].as_py(), n)
        words, ends = _words(found)
        shared = np.unique(np.concatenate([from_sorted_set(x) for x in right.column("found").to_pylist()]))
        start, _, h = _windows(words, ends, block)
        hit = np.zeros(len(words) + 1, np.int64)
        hit[start[contained(h >> _U(64 - bits), shared)] + 1] = 1
        before = np.cumsum(hit)
        start, doc, h = _windows(words, ends, window)
        near = before[start + window - block + 1] > before[start]
        h, own, check = h[near], ids[doc[near]], _checks(words, start[near], window)
        order = np.lexsort((own, check, h))
        h, own, check = h[order], own[order], check[order]
        first = _firsts(h, check)
        return _slices(left.column("batch")[0].as_py(), h[first], own[first], 64, buckets, check[first])

    def strip(left: pa.Table, right: pa.Table) -> pa.Table:
        n = left.column("docs")[0].as_py()
        ids, found = opened(left.column("blob")[0].as_py(), n)
        words, ends = _words(found)
        earlier = np.concatenate([np.empty(0, _U), *(from_sorted_set(x) for x in right.column("found").to_pylist())])
        theirs = np.concatenate([np.empty(0, np.uint32), *(from_planes(x, np.uint32) for x in right.column("checks").to_pylist())])
        order = np.argsort(earlier, kind="stable")
        earlier, theirs = earlier[order], theirs[order]
        start, doc, h = _windows(words, ends, window)
        check, own = _checks(words, start, window), ids[doc]
        order = np.lexsort((own, check, h))
        first = _firsts(h[order], check[order])
        least = np.empty(len(h), np.int64)
        least[order] = np.repeat(own[order][first], np.diff(np.r_[first, len(h)]))
        again = (own > least) | _both(h, check, earlier, theirs)
        cover = np.zeros(len(words) + 1, np.int32)
        np.add.at(cover, start[again], 1)
        np.add.at(cover, start[again] + window, -1)
        gone = np.cumsum(cover[:-1]) > 0
        n_words = np.diff(ends, prepend=0)
        n_gone = np.diff(np.r_[0, np.cumsum(gone)][np.r_[0, ends]]) if n else n_words
        kept = []
        for k, text in enumerate(found):
            own = text.split()
            if n_gone[k]:
                at = ends[k] - len(own)
                own = [w for w, g in zip(own, gone[at : ends[k]].tolist(), strict=True) if not g]
            kept.append(b" ".join(own))
        return pa.table(
            {
                "id": pa.array(ids, pa.int64(), mask=ids == blobs.NO_ID),
                "n_words": pa.array(n_words, pa.int64()),
                "n_removed": pa.array(n_gone, pa.int64()),
                "kept": pa.array(kept, pa.binary()).cast(pa.string()),
            }
        )

    sides = texts.select("batch", "docs", "blob")
    hits = texts.mapInArrow(lean(probes), SLICE).repartition(tasks, "bucket").groupBy("bucket").applyInArrow(lean_group(lambda t: _meet(t, _shared_anchor)), FOUND)
    around = hits.groupBy("batch").cogroup(sides.groupBy("batch")).applyInArrow(lean_group(lambda r, left: candidates(left, r) if left.num_rows and r.num_rows else _no_slices()), SLICE)
    earlier = around.repartition(tasks, "bucket").groupBy("bucket").applyInArrow(lean_group(lambda t: _meet(t, _seen_before)), FOUND)
    return sides.groupBy("batch").cogroup(earlier.groupBy("batch")).applyInArrow(lean_group(strip), "id long, n_words long, n_removed long, kept string")


def _no_slices() -> pa.Table:
    return _slices(0, np.empty(0, _U), np.empty(0, np.uint8), 64, 1)
