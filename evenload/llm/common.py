"""Pieces that several operators share: durable cuts, word scanning, hashing, batching, components."""

from __future__ import annotations

import ctypes
import re
import tempfile
from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: ASCII white space, 0x09-0x0D and 0x20: what bytes.split() splits at.
WHITE = b"\t\n\x0b\x0c\r "
#: Deletes nothing; A-Z become a-z, every ASCII byte that is neither letter nor digit a space.
ALNUM_LOWER = bytes(
    c if c >= 0x80 or 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A else c + 32 if 0x41 <= c <= 0x5A else 0x20
    for c in range(256)
)
_U = np.uint64
#: Text is turned into words in slices of about this many bytes, so that a very long text needs no list of all its words.
SLICE = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder the session names in spark.checkpoint.dir.

    A folder of our own is set only where neither the context nor the session has one and all workers share the driver's disk;
    on a cluster that is an error.
    """
    spark = df.sparkSession
    context = spark.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not re.fullmatch(r"local(\[.*\])?", context.master):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="evenload-"))
    return df.checkpoint(eager=True)


def release(df: DataFrame) -> None:
    """Delete the checkpoint that df was made of, once later ones have taken its place; df must not be used again."""
    spark = df.sparkSession
    file = df._jdf.queryExecution().analyzed().rdd().getCheckpointFile()
    if file.isDefined():
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(file.get())
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def with_fields(schema: StructType, ddl: str) -> StructType:
    """A new schema with more fields behind."""
    return StructType([*schema.fields, *StructType.fromDDL(ddl).fields])


def unused(df: DataFrame, name: str) -> str:
    """A column name that df doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def partitions_for(spark: SparkSession, rows: int, per_task: int) -> int:
    """As many partitions as keep a task under per_task rows, and at least the session's number."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-int(rows) // per_task), 1)


def text_bytes(column: pa.Array) -> list[bytes]:
    """The UTF-8 bytes of a text column; null becomes empty."""
    if not pa.types.is_large_binary(column.type):
        column = column.cast(pa.string()).cast(pa.binary()) if not pa.types.is_binary(column.type) else column
    return [x or b"" for x in column.to_pylist()]


def trim() -> None:
    """Give memory that nothing uses back to the system: workers live on from task to task, and from stage to stage."""
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


try:
    _TRIM = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError):  # not the C library that has it
    _TRIM = None


def lean(run: Callable) -> Callable:
    """A function for mapInArrow after whose task its worker holds no more than before."""

    @wraps(run)
    def mapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            trim()

    return mapped


def lean_group(run: Callable) -> Callable:
    """The same for functions of a group, or of two parts of one: after each group."""

    def one(first):
        try:
            return run(first)
        finally:
            trim()

    def two(first, second):
        try:
            return run(first, second)
        finally:
            trim()

    return two if run.__code__.co_argcount == 2 else one


def pieces(batches: Iterator[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """Batches of fewer rows, without a copy: what a worker turns into Python objects at once stays small."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        del batch
        trim()


def slices(text: bytes):
    """Cut at white space or another separator after about SLICE bytes; a longer single word stays whole."""
    at, n = 0, len(text)
    while n - at > SLICE:
        m = _GAP.search(text, at + SLICE)
        if not m:
            break
        yield text[at : m.end()]
        at = m.end()
    yield text[at:] if at else text


_GAP = re.compile(rb"[\t-\r ]")


class WordHashes(dict):
    """word -> XXH64; keeps a bounded number of words."""

    LIMIT = 200_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.LIMIT:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def hashed(words: list[bytes], seen: WordHashes) -> np.ndarray:
    return np.fromiter(map(seen.__getitem__, words), _U, len(words))


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> _U(33))) * _U(0xFF51AFD7ED558CCD)
        x = (x ^ (x >> _U(33))) * _U(0xC4CEB9FE1A85EC53)
        return x ^ (x >> _U(33))


def rolled(h: np.ndarray, k: int, factor: int = 0x9E3779B97F4A7C15) -> np.ndarray:
    """The hash of each run of k neighbouring values; another odd factor, another hash."""
    n = len(h) - k + 1
    if n <= 0:
        return np.empty(0, _U)
    with np.errstate(over="ignore"):
        out = np.zeros(n, _U)
        for j in range(k):
            out = out * _U(factor) + h[j : j + n]
    return mixed(out)


def popcount(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x)


def merge_labels(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """label: a forest of indices whose roots are minima; a, b: links between indices. Returns the joined forest, flat."""
    while len(a):
        ra, rb = label[a], label[b]
        low, high = np.minimum(ra, rb), np.maximum(ra, rb)
        keep = low != high
        if not keep.any():
            break
        a, b, low, high = a[keep], b[keep], low[keep], high[keep]
        np.minimum.at(label, high, low)
        while True:
            jumped = label[label]
            if np.array_equal(jumped, label):
                break
            label = jumped
    return label


#: A key of over this part of all rows is hot: there are fewer than its inverse of them.
HOT_PART = 0.001


def lookup(rows: DataFrame, known: DataFrame, key: str, total: int, at_least: int = 100_000) -> DataFrame:
    """rows joined with known, which has one row a key, and n: how many of the total rows have that key.

    Hot keys, under 1 / HOT_PART of them, are looked up by broadcast, so that no key's rows meet in one task. With fewer than
    at_least rows one task could take them all.
    """
    bare = known.drop("n")
    if total < at_least:
        return rows.join(bare, key)
    hot, cold = known.where(F.col("n") > total * HOT_PART).drop("n"), known.where(F.col("n") <= total * HOT_PART).drop("n")
    rest = rows.join(F.broadcast(hot.select(key)), key, "left_anti").join(cold, key)
    return rows.join(F.broadcast(hot), key).unionByName(rest)


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Connected components of undirected links, as rows (node, root); root is the smallest node reachable.

    Alternates two star contractions, each a join and a map-side combined minimum, and checkpoints after each round; the
    links stay distributed; the links of a hub of many are dealt out. Nodes without links do not occur. Null ends are ignored.
    """
    x, y = F.col(a), F.col(b)
    now = durable(
        edges.where(x.isNotNull() & y.isNotNull() & (x != y)).select(F.greatest(x, y).alias("u"), F.least(x, y).alias("v")).distinct()
    )
    sign, size = None, now.count()
    for _ in range(max_rounds):
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n")).select("u", F.least("u", "m").alias("m"), "n")
        large = lookup(both, low, "u", 2 * size).where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        near = large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
        small = (
            lookup(large, near, "u", size)
            .select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e"))
            .select("e.*")
            .where("u <> v")
            .distinct()
        )
        now = durable(small)
        got = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(got) == sign:
            break
        sign, size = tuple(got), got[0]
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(
        now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    )


def tokenizer_path(name: str = "word_bpe_49k.json") -> str:
    from evenload import _tokenizer_assets

    return str(_tokenizer_assets.path(name))
