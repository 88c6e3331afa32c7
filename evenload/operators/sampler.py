"""Sampling of the job's own map output, block by block."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.chunks import Chunks

MASK, MIX = 0xFFFFFFFF, 0x45D9F3B
STATS = ("n", "bytes", "bytes_sq")


@dataclass(frozen=True)
class KeyedInput:
    """A job's input and map.

    source: the input rows; mapper: rows -> rows with bkey, nbytes and what the reducer needs (one input row may make none or
    many); block: a Column of source that numbers its small blocks; sub: an orderable column of the mapped rows by which a
    heavy key may be cut into ranges; distributive: 'union' (any split), 'concat' (ranges only) or 'none'. reader: where samples
    are read from the input's files, chunk by chunk; without one the blocks of source are filtered, which reads all of it.
    """

    source: DataFrame
    mapper: Callable[[DataFrame], DataFrame]
    block: Column
    sub: str | None = None
    distributive: str = "union"
    total_rows: int | None = None
    reader: Callable[[int], Chunks] | None = None  # seed -> chunks in random order

    def mapped(self) -> DataFrame:
        return self.mapper(self.source)

    def rows(self) -> int:
        return self.total_rows if self.total_rows is not None else self.source.count()


#: A table of fewer row groups is sampled by filtering its blocks: a row group would be too large a part of it.
LEAST_GROUPS = 64


class Sampling:
    """A sample that grows: each call of more() gives the mapped rows of parts not seen before."""

    def __init__(self, inp: KeyedInput, seed: int = 0):
        self.inp, self.seed, self.share = inp, seed, 0.0
        self.chunks = inp.reader(seed) if inp.reader else None
        if self.chunks and self.chunks.groups() < LEAST_GROUPS:
            self.chunks = None
        self.total = inp.total_rows if inp.total_rows is not None else self.chunks.rows() if self.chunks else inp.source.count()

    def more(self, goal: float) -> DataFrame | None:
        """Grow to this share of the input, or a little more; none if there was nothing left."""
        if self.chunks is None:
            part = sample(self.inp, self.share, goal, self.seed)
            self.share = goal
            return part.mapped()
        rows = self.chunks.read(max(1, math.ceil(goal * self.total) - self.chunks.rows_read))
        # a bounded choice of files may end before the input does
        self.share = 1.0 if self.chunks.exhausted and self.chunks.n_files <= len(self.chunks.files) else min(1.0, self.chunks.rows_read / max(1, self.total))
        return rows if rows is None else self.inp.mapper(rows)

    @property
    def spent(self) -> bool:
        return self.share >= 1.0 or (self.chunks is not None and self.chunks.exhausted)


def block_of(id_col: Column, rows_per_block: int) -> Column:
    """Rows with neighbouring ids make a block; a cheap stand-in for a run of bytes of a file."""
    return F.floor(id_col / rows_per_block).cast("long")


def block_order(blocks: DataFrame, seed: int = 0) -> DataFrame:
    """Blocks with their random rank number, the same on every machine and in SQL: blocks follow the MD5 of seed and number."""
    return blocks.select("block", F.md5(F.concat(F.lit(f"{seed}|"), F.col("block").cast("string")).cast("binary")).alias("rank"))


def block_position(block: Column, seed: int = 0) -> Column:
    """The same idea as a number in 0..2^32-1; a range of it is a random sample of blocks, found without listing or sorting them.

    Integer arithmetic only (two rounds of shift, xor and multiply), so a row that isn't chosen costs next to nothing.
    """
    x = (block.cast("long") + F.lit(seed * 1_000_003 + 1)).bitwiseAND(F.lit(MASK))
    for _ in range(2):
        x = (x.bitwiseXOR(F.shiftright(x, 16)) * F.lit(MIX)).bitwiseAND(F.lit(MASK))
    return x.bitwiseXOR(F.shiftright(x, 16))


def block_position_sql(block: str, seed: int = 0) -> str:
    """The same in DuckDB."""
    x = f"((({block})::BIGINT + {seed * 1_000_003 + 1}) & {MASK})"
    for _ in range(2):
        x = f"((xor({x}, {x} >> 16) * {MIX}) & {MASK})"
    return f"xor({x}, {x} >> 16)"


def first_rows(df: DataFrame, block: Column, order: str, n: int) -> DataFrame:
    """At most n rows of each block: part of a block at a visit."""
    from pyspark.sql import Window

    ranked = df.withColumn("__b", block).withColumn("__r", F.row_number().over(Window.partitionBy("__b").orderBy(order)))
    return ranked.where(F.col("__r") <= n).drop("__b", "__r")


def key_stats(mapped: DataFrame) -> DataFrame:
    """Per key: records, bytes and squared bytes. One aggregation, combined map-side; results of parts add up."""
    b = F.col("nbytes").cast("long")
    return mapped.groupBy("bkey").agg(F.count("*").alias("n"), F.sum(b).alias("bytes"), F.sum((b * b).cast("double")).alias("bytes_sq"))


def merge_stats(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("bkey").agg(*(F.sum(c).alias(c) for c in STATS))


def sample(inp: KeyedInput, low: float, high: float, seed: int = 0) -> KeyedInput:
    """The part of the input whose blocks stand between two shares of the random order. The filter sits on the source, below the map."""
    at = block_position(inp.block, seed)
    return replace(inp, source=inp.source.where((at >= int(low * 2**32)) & (at < int(high * 2**32))))


def design_effect(mapped: DataFrame, total_keys: int | None = None) -> DataFrame:
    """Per key of rows (block, bkey): how much larger the between-block variance of its count is than for independent records."""
    per = mapped.groupBy("block", "bkey").agg(F.count("*").alias("k"))
    sizes = mapped.groupBy("block").agg(F.count("*").alias("m"))
    totals = sizes.agg(F.count("*").alias("blocks"), F.sum("m").alias("n"))
    keys = per.groupBy("bkey").agg(F.sum("k").alias("nk"))
    # sum over all blocks of (k - p m)^2, with blocks that lack the key
    all_sq = sizes.agg(F.sum(F.col("m") * F.col("m")).alias("mm"))
    with_m = per.join(sizes, "block").groupBy("bkey").agg(F.sum(F.col("k") * F.col("k")).alias("kk"), F.sum(F.col("k") * F.col("m")).alias("km"))
    row = keys.join(with_m, "bkey").crossJoin(F.broadcast(totals)).crossJoin(F.broadcast(all_sq))
    p = F.col("nk") / F.col("n")
    between = F.col("kk") - 2 * p * F.col("km") + p * p * F.col("mm")
    return row.select("bkey", "nk", (between / (F.col("n") * p * (1 - p))).alias("deff"))


def effective_sample(n: float, deff: float) -> float:
    """How many independent records the n records of correlated blocks are worth."""
    return n / max(deff, 1.0)


def fanout(source: DataFrame, size: Column) -> DataFrame:
    """Outputs per input row: mean, largest, and the share of output made by the rows above ten times the mean. Warns of rare rows that map to very much."""
    one = source.select(size.cast("long").alias("f"))
    mean = one.agg(F.avg("f").alias("mean"))
    big = F.when(F.col("f") > 10 * F.col("mean"), F.col("f")).otherwise(0)
    return one.crossJoin(F.broadcast(mean)).agg(
        F.count("*").alias("inputs"), F.sum("f").alias("outputs"), F.max("f").alias("largest"), (F.sum(big) / F.sum("f")).alias("tail_share")
    )
