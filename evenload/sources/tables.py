"""The Parquet tables, their views, and the bytes of a record."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: The names of the tables.
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_WIDTH = {T.LongType: 8, T.IntegerType: 4, T.DoubleType: 8, T.FloatType: 4, T.TimestampType: 8, T.TimestampNTZType: 8, T.DateType: 4, T.BooleanType: 1, T.ShortType: 2, T.ByteType: 1}


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Temporary views of tables, for spark.sql."""
    for name in names or TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)


def record_bytes(df: DataFrame, *columns: str) -> Column:
    """The bytes of a record: fixed widths, UTF-8 lengths, and 4 bytes for each element of an array of floats; nulls are 0."""
    total: Column = F.lit(0).cast("long")
    for f in df.schema.fields:
        if columns and f.name not in columns:
            continue
        if isinstance(f.dataType, T.StringType | T.BinaryType):
            total = total + F.coalesce(F.octet_length(f.name), F.lit(0))
        elif isinstance(f.dataType, T.ArrayType):
            total = total + F.coalesce(F.size(f.name) * _WIDTH.get(type(f.dataType.elementType), 8), F.lit(0))
        else:
            total = total + F.lit(_WIDTH.get(type(f.dataType), 8))
    return total.cast("long")
