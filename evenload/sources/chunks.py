"""Random small chunks of Parquet files in any store that Spark's file systems reach, without reading the rest.

TABLESAMPLE and sample() read every block to keep a few rows of each. Here files are listed one after the other and a bounded
number of them is kept, with a chance that follows their size; of these the footers are read, then single row groups, and of
these only the columns wanted. The reading is done by threads of the client: a sample is a few dozen chunks, for which
starting tasks isn't worth while. The rows become a DataFrame, so the job's map runs on them as on the whole input.
"""

from __future__ import annotations

import heapq
import io
import random
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import pyarrow as pa
import pyarrow.parquet as pq
from pyspark.sql import DataFrame, SparkSession

#: Files kept of a listing, and footers read before the number of rows is estimated.
FILE_CAP, FOOTERS = 4096, 32


class StoreFile(io.RawIOBase):
    """A file of a Hadoop file system, read through the driver's JVM; counts what it reads."""

    def __init__(self, spark: SparkSession, path: str, size: int | None = None):
        super().__init__()
        jvm = spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        store = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        self._bytes, self._in, self._at, self.bytes_read = jvm.org.apache.commons.io.IOUtils, store.open(where), 0, 0
        self._size = size if size is not None else store.getFileStatus(where).getLen()

    def readable(self) -> bool:
        return True

    def seekable(self) -> bool:
        return True

    def tell(self) -> int:
        return self._at

    def seek(self, offset: int, whence: int = 0) -> int:
        self._at = offset + (0, self._at, self._size)[whence]
        return self._at

    def read(self, n: int = -1) -> bytes:
        n = min(n if n is not None and n >= 0 else self._size, self._size - self._at)
        if n <= 0:
            return b""
        self._in.seek(self._at)
        data = bytes(self._bytes.toByteArray(self._in, n))
        self._at += len(data)
        self.bytes_read += len(data)
        return data

    def readinto(self, buffer) -> int:
        data = self.read(len(buffer))
        buffer[: len(data)] = data
        return len(data)

    def close(self) -> None:
        if not self.closed:
            self._in.close()
        super().close()


def list_files(spark: SparkSession, path: str) -> Iterator[tuple[str, int]]:
    """(path, bytes) of the Parquet files under path, folders below it too, one at a time."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(path)
    found = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listFiles(root, True)
    while found.hasNext():
        f = found.next()
        where = f.getPath()
        if where.getName().endswith(".parquet") and not where.getName().startswith(("_", ".")):
            yield where.toString(), f.getLen()


def choose_files(files: Iterator[tuple[str, int]], cap: int = FILE_CAP, seed: int = 0) -> tuple[list[tuple[str, int]], int, int]:
    """At most cap of the files, in random order with a chance that follows their size; the number and bytes of all.

    Weighted sampling without replacement by exponential keys; what is held is cap files, however many there are.
    """
    rng, kept, number, size = random.Random(seed), [], 0, 0
    for path, n in files:
        number, size = number + 1, size + n
        item = (-rng.expovariate(1.0) / max(n, 1), path, n)
        if len(kept) < cap:
            heapq.heappush(kept, item)
        else:
            heapq.heappushpop(kept, item)
    return [(p, n) for _, p, n in sorted(kept, reverse=True)], number, size


@dataclass
class Chunks:
    """The row groups of a table's files in random order, each read once, when it is asked for.

    Files take turns, so that chunks come from all over the input. rows_per_visit: read only so many rows from the beginning of
    a row group. What read() has fetched is counted in rows_read, groups_read and bytes_read (of files read through the JVM,
    what was fetched; of local ones the chosen columns' compressed size).
    """

    spark: SparkSession
    path: str
    columns: list[str] | None = None
    seed: int = 0
    cap: int = FILE_CAP
    rows_per_visit: int | None = None
    threads: int = 8
    rows_read: int = 0
    groups_read: int = 0
    bytes_read: int = 0
    exhausted: bool = False
    _footers: dict = field(default_factory=dict)

    def __post_init__(self):
        self.files, self.n_files, self.n_bytes = choose_files(list_files(self.spark, self.path), self.cap, self.seed)
        self._next, self._rest = self._order(), 0
        self.schema = self.spark.read.parquet(self.path).schema

    def _open(self, path: str):
        return open(path.removeprefix("file:"), "rb") if path.startswith("file:") else StoreFile(self.spark, path)

    def _footer(self, k: int):
        if k not in self._footers:
            with self._open(self.files[k][0]) as f:
                self._footers[k] = pq.ParquetFile(f).metadata
                self.bytes_read += getattr(f, "bytes_read", 0)
        return self._footers[k]

    def rows(self) -> int:
        """The table's rows: exact if all files are among those whose footers are read, else by bytes."""
        some = range(min(FOOTERS, len(self.files)))
        known = sum(self._footer(k).num_rows for k in some)
        if len(some) == self.n_files:
            return known
        return round(known * self.n_bytes / max(1, sum(self.files[k][1] for k in some)))

    def groups(self) -> int:
        """About how many row groups the table has; exact under the same condition as rows()."""
        some = min(FOOTERS, len(self.files))
        known = sum(self._footer(k).num_row_groups for k in range(some))
        return known if some == self.n_files else round(known * self.n_files / some)

    def _order(self) -> Iterator[tuple[int, int]]:
        """(file, row group): a random group of each file, then another of each, and so on."""
        rng, orders, turn = random.Random(f"{self.seed}|groups"), {}, 0
        todo = list(range(len(self.files)))
        while todo:
            left = []
            for k in todo:
                if k not in orders:
                    orders[k] = list(range(self._footer(k).num_row_groups))
                    rng.shuffle(orders[k])
                if turn < len(orders[k]):
                    yield k, orders[k][turn]
                if turn + 1 < len(orders[k]):
                    left.append(k)
            todo, turn = left, turn + 1

    def _read(self, chunk: tuple[int, int]) -> tuple[pa.Table, int]:
        k, group = chunk
        with self._open(self.files[k][0]) as f:
            source = pq.ParquetFile(f, metadata=self._footer(k), buffer_size=1 << 16 if self.rows_per_visit else 0)
            if self.rows_per_visit:
                batch = next(source.iter_batches(self.rows_per_visit, [group], self.columns), None)
                got = pa.Table.from_batches([batch] if batch is not None else [], source.schema_arrow if batch is None else None)
            else:
                got = source.read_row_group(group, self.columns)
            meta = self._footer(k).row_group(group)
            names = set(self.columns or [])
            size = sum(c.total_compressed_size for c in map(meta.column, range(meta.num_columns)) if not names or c.path_in_schema.split(".")[0] in names)
            return got, getattr(f, "bytes_read", size)

    def read(self, rows: int) -> DataFrame | None:
        """The next chunks, of so many rows together or a few more; none if all are read."""
        parts, got = [], 0
        with ThreadPoolExecutor(self.threads) as pool:
            while got < rows and not self.exhausted:
                chunks, planned = [], got
                while planned < rows and len(chunks) < 4 * self.threads:
                    chunk = next(self._next, None)
                    if chunk is None:
                        self.exhausted = True
                        break
                    n = self._footer(chunk[0]).row_group(chunk[1]).num_rows
                    planned += min(n, self.rows_per_visit or n)
                    chunks.append(chunk)
                for table, size in pool.map(self._read, chunks):
                    parts.append(table)
                    got += table.num_rows
                    self.bytes_read += size
        self.rows_read += got
        self.groups_read += len(parts)
        if not parts:
            return None
        names = set(self.columns or self.schema.fieldNames())
        wanted = type(self.schema)([f for f in self.schema.fields if f.name in names])
        frame = self.spark.createDataFrame(pa.concat_tables(parts).select(wanted.fieldNames()))
        from pyspark.sql import functions as F

        return frame.select(*[F.col(f"`{f.name}`").cast(f.dataType).alias(f.name) for f in wanted.fields])


def read_chunks(spark: SparkSession, path: str, cap: int, seed: int = 0, columns: list[str] | None = None) -> DataFrame:
    """The rows of at most cap row groups of the Parquet files under path."""
    chunks = Chunks(spark, path, columns, seed, cap)
    groups = [c for _, c in zip(range(cap), chunks._order(), strict=False)]
    chunks._next = iter(groups)
    return chunks.read(1 << 62)
