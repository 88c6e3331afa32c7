"""The documents' way from raw table to packed training sequences, as stages of the operators in evenload.llm.

Each stage is (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and
read again as the next one's docs. All but the last return the columns of documents.

Cases, in every stage: a null or empty text is a document without words; it scores as one without hits, has no lines, has
fingerprint zero (so one of all empty documents stays), has no passage to cut, and is packed as its end alone. Null texts stay
null. Documents with a null id stay, after all others in order. Repeated rows: one stays after near_dedup, as they are
near-duplicates of each other; the other stages keep each. An empty table gives an empty one. Extra columns, whatever their
names, are carried along up to the last stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenload.llm import decontam, linededup, packing, simhash, toxicity
from evenload.llm.common import durable, table, tokenizer_path


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score at or above the threshold go. Learns from all labelled documents."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    scored = toxicity.score(_packed(docs), model)
    return _unpacked(scored.where(F.col("toxicity") < toxicity.THRESHOLD), docs)


def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Boilerplate lines go from all documents but the first that has them; documents stay, with n_chars of what is left."""
    return _unpacked(linededup.remove_boilerplate(_packed(docs)), docs, measured=True)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicates the document with the smallest id stays."""
    return simhash.keep_one(docs).select(docs.columns)


def cut_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of benchmark items are cut out of the texts; documents stay, with n_chars of what is left."""
    return _unpacked(decontam.cut_hits(_packed(docs), table(spark, sf_dir, "benchmark")), docs, measured=True)


def pack_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows (doc_id, piece, start, length, ids_crc32, sequence_id, offset)."""
    pieces = packing.token_pieces(docs.select("doc_id", "text"), tokenizer_path())
    return packing.pack(pieces.select("doc_id", "piece", "start", "length", F.crc32("ids").alias("ids_crc32")), keys=("doc_id", "piece", "ids_crc32"))


USED = ("doc_id", "text", "source")


def _packed(docs: DataFrame) -> DataFrame:
    """What the operators read, and all else in one column, so that no name of theirs meets one of the table's."""
    return docs.select(*USED, F.struct(*[F.col(f"`{c}`") for c in docs.columns if c not in USED]).alias("rest"))


def _unpacked(new: DataFrame, docs: DataFrame, measured: bool = False) -> DataFrame:
    """The columns of docs again, with n_chars counted anew if texts may have changed."""
    own = lambda c: F.col(c) if c in USED else F.length("text").cast("long") if measured and c == "n_chars" else F.col(f"rest.`{c}`")
    return new.select(*[own(c).alias(c) for c in docs.columns])


STAGES = [
    ("toxicity", reject_toxic),
    ("line_dedup", drop_boilerplate),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", cut_benchmark),
    ("packing", pack_tokens),
]

#: SQL has no form for the learned classifier, the fingerprints and the packing.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = durable(docs)
    return docs
