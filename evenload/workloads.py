"""The experiments' inputs on the given tables: loader, inverted index, sort."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import keying
from .functions.keying import ROW_NUMBER, md5_number, md5_sql, poisson_steps, step_of, step_sql, zipf_steps
from .operators.sampler import KeyedInput, block_of
from .sources.chunks import Chunks
from .sources.tables import record_bytes, table

LINE = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
#: Bytes of the row that the loader moves: eight columns of 8, one of 4, and two short strings.
LINE_BYTES_SQL = "(8*8 + 4 + strlen(l_returnflag) + strlen(l_linestatus))::BIGINT"


def reader_of(spark: SparkSession, sf_dir: str, name: str, *columns: str):
    """Chunks of a table, of these columns or all, in the order that a seed gives."""
    return lambda seed: Chunks(spark, f"{sf_dir}/{name}.parquet", list(columns) or None, seed)


def steps(kind: str) -> list[int]:
    """'zipf128', 'zipf10', 'zipf1000', with an exponent as 'zipf128@0.5', or 'poisson'."""
    if kind == "poisson":
        return poisson_steps(0.5, 10)
    k, _, s = kind.removeprefix("zipf").partition("@")
    return zipf_steps(int(k), float(s or 1))


def loader_map(kind: str):
    """Rows of lineitem with their skewed target partition as key."""

    def run(lines: DataFrame) -> DataFrame:
        return lines.select(step_of(F.expr(ROW_NUMBER), steps(kind)).alias("bkey"), "*", record_bytes(lines).alias("nbytes"))

    return run


def loader(spark: SparkSession, sf_dir: str, kind: str = "zipf128") -> KeyedInput:
    return KeyedInput(table(spark, sf_dir, "lineitem"), loader_map(kind), block_of(F.col("l_orderkey"), 16), sub="l_orderkey", reader=reader_of(spark, sf_dir, "lineitem"))


def loader_sql(kind: str) -> str:
    """A sub-query with bkey, the identifying columns, nbytes, and h, the MD5 number of the record."""
    return f"(SELECT {step_sql(ROW_NUMBER, steps(kind))} AS bkey, *, {LINE_BYTES_SQL} AS nbytes, {md5_sql(RECORD_SQL)} AS h FROM lineitem)"


RECORD_SQL = "l_orderkey || '|' || l_partkey || '|' || l_suppkey || '|' || l_linenumber"


def record_number() -> F.Column:
    """The MD5 number of a lineitem row's identifying columns."""
    return md5_number(F.concat_ws("|", *(F.col(c).cast("string") for c in LINE)))


def word_map(docs: DataFrame) -> DataFrame:
    found = docs.select("doc_id", F.posexplode(keying.words(F.col("text"))).alias("pos", "bkey"))
    return found.select("bkey", "doc_id", F.col("pos").cast("int").alias("pos"), (F.octet_length("bkey") + 12).cast("long").alias("nbytes"))


WORDS_SQL = "(SELECT w AS bkey, doc_id, (pos - 1)::INT AS pos, (strlen(w) + 12)::BIGINT AS nbytes FROM (SELECT doc_id, unnest(ws) AS w, unnest(range(1, len(ws) + 1)) AS pos FROM (SELECT doc_id, regexp_extract_all(lower(text), '[a-z0-9]+') AS ws FROM documents)))"


def words(spark: SparkSession, sf_dir: str) -> KeyedInput:
    return KeyedInput(table(spark, sf_dir, "documents", "doc_id", "text"), word_map, block_of(F.col("doc_id"), 8), sub="doc_id", distributive="concat", reader=reader_of(spark, sf_dir, "documents", "doc_id", "text"))


def zipf_word_map(kind: str):
    """As word_map, with each word's place taken by a Zipf-distributed word number."""

    def run(docs: DataFrame) -> DataFrame:
        number = F.pmod(md5_number(F.concat_ws("|", "bkey", F.col("doc_id").cast("string"), F.col("pos").cast("string"))), F.lit(keying.MODULUS))
        return word_map(docs).withColumn("bkey", step_of(number, steps(kind))).withColumn("nbytes", F.lit(16).cast("long"))

    return run


def zipf_words_sql(kind: str, thousand: str | None = None) -> str:
    """thousand: look the word number up by an as-of join with the steps, which is quick for many of them."""
    number = f"({md5_sql("bkey || '|' || doc_id || '|' || pos")} % {keying.MODULUS})"
    if thousand:
        cuts = ", ".join(f"({k}, {x})" for k, x in enumerate(steps(kind), 2))
        return f"(SELECT coalesce(c.k, 1)::INT AS bkey, w.doc_id, w.pos, 16::BIGINT AS nbytes FROM (SELECT *, {number} AS number FROM {WORDS_SQL}) w ASOF LEFT JOIN (SELECT * FROM (VALUES {cuts}) AS {thousand}(k, x)) c ON w.number >= c.x)"
    return f"(SELECT {step_sql(number, steps(kind))} AS bkey, doc_id, pos, 16::BIGINT AS nbytes FROM {WORDS_SQL})"


def zipf_words(spark: SparkSession, sf_dir: str, kind: str = "zipf1000") -> KeyedInput:
    return KeyedInput(table(spark, sf_dir, "documents", "doc_id", "text"), zipf_word_map(kind), block_of(F.col("doc_id"), 8), sub="doc_id", reader=reader_of(spark, sf_dir, "documents", "doc_id", "text"))


def languages(spark: SparkSession, sf_dir: str) -> KeyedInput:
    def run(docs: DataFrame) -> DataFrame:
        return docs.select(F.col("lang").alias("bkey"), "doc_id", F.octet_length("text").cast("long").alias("nbytes"))

    return KeyedInput(table(spark, sf_dir, "documents", "doc_id", "lang", "text"), run, block_of(F.col("doc_id"), 8), sub="doc_id", reader=reader_of(spark, sf_dir, "documents", "doc_id", "lang", "text"))


def events(spark: SparkSession, sf_dir: str, key: str = "user_id", rows_per_block: int = 64) -> KeyedInput:
    def run(rows: DataFrame) -> DataFrame:
        k = F.date_trunc("day", "ts") if key == "day" else F.col(key)
        return rows.select(k.alias("bkey"), "event_id", "ts", "value", block_of(F.col("event_id"), rows_per_block).alias("block"), (F.octet_length("props") + 40).cast("long").alias("nbytes"))

    return KeyedInput(table(spark, sf_dir, "events"), run, block_of(F.col("event_id"), rows_per_block), sub="event_id", reader=reader_of(spark, sf_dir, "events"))


def discounts(spark: SparkSession, sf_dir: str) -> KeyedInput:
    """A sort key of eleven values."""

    def run(lines: DataFrame) -> DataFrame:
        return lines.select(F.round(F.col("l_discount") * 100).cast("int").alias("bkey"), *LINE, record_bytes(lines).alias("nbytes"))

    return KeyedInput(table(spark, sf_dir, "lineitem"), run, block_of(F.col("l_orderkey"), 16), sub="l_orderkey", distributive="concat", reader=reader_of(spark, sf_dir, "lineitem"))


def suppliers(spark: SparkSession, sf_dir: str) -> KeyedInput:
    def run(lines: DataFrame) -> DataFrame:
        return lines.select(F.col("l_suppkey").alias("bkey"), *LINE, record_bytes(lines).alias("nbytes"))

    return KeyedInput(table(spark, sf_dir, "lineitem"), run, block_of(F.col("l_orderkey"), 16), sub="l_orderkey", reader=reader_of(spark, sf_dir, "lineitem"))
