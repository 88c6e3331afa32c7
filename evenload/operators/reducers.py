"""Reducers over slots, late combination of pieces, and the checks that go with splitting."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: How a reducer's result for a key may be put together from pieces of the key.
CLASSES = ("none", "union", "concat")
#: Aggregates with their second stage; each is (first stage, second stage) of a column.
ALGEBRAIC = {"count": (lambda c: F.count(c), F.sum), "sum": (F.sum, F.sum), "min": (F.min, F.min), "max": (F.max, F.max)}


def check_class(distributive: str, split: str) -> None:
    """Refuse splits that the reducer's class doesn't allow."""
    if distributive not in CLASSES:
        raise ValueError(f"{distributive} is none of {CLASSES}")
    if split != "never" and distributive == "none" or split in ("hash", "weighted_hash") and distributive == "concat":
        raise ValueError(f"a reducer of class {distributive} can't take {split} splits")


def two_stage(routed: DataFrame, slots: int, **wanted: tuple[str, str]) -> DataFrame:
    """Rows (bkey, results): each aggregate by (slot, key, shard) after the direct shuffle, then over shards.

    wanted: name -> (aggregate, column), of count, sum, min, max, avg. The second stage sees one row for each shard of a key.
    """
    from .route import shuffle_by_slot

    first, second = [], []
    for name, (agg, col) in wanted.items():
        if agg == "avg":
            first += [F.sum(col).alias(f"{name}__s"), F.count(col).alias(f"{name}__n")]
            second.append((F.sum(f"{name}__s") / F.sum(f"{name}__n")).alias(name))
        else:
            one, two = ALGEBRAIC[agg]
            first.append(one(col).alias(name))
            second.append(two(name).alias(name))
    return shuffle_by_slot(routed, slots).groupBy("slot", "bkey", "shard").agg(*first).groupBy("bkey").agg(*second)


def postings(routed: DataFrame, slots: int, doc: str = "doc_id", pos: str = "pos") -> DataFrame:
    """Rows (slot, bkey, shard, postings): the sorted locations of a word, as far as this shard has them."""
    from .route import shuffle_by_slot

    entry = F.struct(F.col(doc).alias("doc_id"), F.col(pos).alias("pos"))
    return shuffle_by_slot(routed, slots).groupBy("slot", "bkey", "shard").agg(F.sort_array(F.collect_list(entry)).alias("postings"))


def posting_gaps(routed: DataFrame, slots: int, doc: str = "doc_id") -> DataFrame:
    """Rows (slot, bkey, shard, doc_id, n, gap): document lists with each document as the distance from the one before.

    With range splits on the document the lists of a key's shards can be joined end to end: a shard's first gap counts from 0.
    """
    from .route import shuffle_by_slot

    per = shuffle_by_slot(routed, slots).groupBy("slot", "bkey", "shard", F.col(doc).alias("doc_id")).agg(F.count("*").alias("n"))
    inside = Window.partitionBy("slot", "bkey", "shard").orderBy("doc_id")
    return per.withColumn("gap", F.col("doc_id") - F.coalesce(F.lag("doc_id").over(inside), F.lit(0)))


def union_view(reduced: DataFrame) -> DataFrame:
    """All pieces under their keys: what a consumer that combines late reads."""
    return reduced.drop("slot", "shard")


def same_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (only_a, only_b): rows, with their number, that the other lacks."""
    left = a.exceptAll(b).agg(F.count("*").alias("only_a"))
    return left.crossJoin(b.exceptAll(a).agg(F.count("*").alias("only_b")))


def combine_order(pieces: Column) -> Column:
    """Sorted pieces of one key, one after the other (class concat)."""
    return F.flatten(F.sort_array(pieces))
