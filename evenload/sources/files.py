"""Other sources and sinks: text, CSV, JSON, JDBC; Parquet by key, bucketed tables, one connection a slot."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType


def read_text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def read_csv(spark: SparkSession, path: str, schema: StructType, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).option("multiLine", True).option("escape", '"').csv(path)


def read_json(spark: SparkSession, path: str, schema: StructType) -> DataFrame:
    return spark.read.schema(schema).json(path)


def write_csv(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("header", True).option("escape", '"').csv(path)


def write_json(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").json(path)


def write_by_key(df: DataFrame, path: str, *keys: str) -> None:
    """One folder a key. After the direct shuffle a slot writes only the keys it has, so files stay few."""
    df.write.mode("overwrite").partitionBy(*keys).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, *keys: str) -> None:
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).format("parquet").saveAsTable(name)


def write_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def write_by_connection(df: DataFrame, connect: Callable[[], object], write: Callable[[object, Iterable], None]) -> None:
    """Each slot opens one connection and writes its rows to it, in the order they have there."""

    def run(rows: Iterable) -> None:
        to = connect()
        try:
            write(to, rows)
        finally:
            close = getattr(to, "close", None)
            if close:
                close()

    df.foreachPartition(run)


def read_jdbc(spark: SparkSession, url: str, table: str, **options: str) -> DataFrame:
    """Needs a driver on the class path."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, **options).load()


def write_jdbc(df: DataFrame, url: str, table: str, **options: str) -> None:
    df.write.format("jdbc").options(url=url, dbtable=table, **options).mode("append").save()
