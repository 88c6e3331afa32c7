"""The registered queries of this subpackage and their SQL, where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat, decontam, hpylm, linededup, omh, packing, sharding, simhash, substring, toxicity
from .common import table, tokenizer_path

Query = Callable[[SparkSession, str], DataFrame]


def _remainder(id_col: str, by: int):
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(by))


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    pieces = packing.token_pieces(docs, tokenizer_path()).withColumn("ids_crc32", F.crc32("ids")).drop("ids")
    packed = packing.pack(pieces, keys=("doc_id", "piece", "ids_crc32"))
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


#: Production parameters of op2: as many shards, in a table of the operator's size.
SHARDS = [f"shard-{n:04d}" for n in range(256)]


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign(table(spark, sf_dir, "documents").select("doc_id"), SHARDS, ["doc_id"])


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = linededup.remove_boilerplate(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = hpylm.score(table(spark, sf_dir, "documents"), _remainder("doc_id", 5) != 1)
    return found.withColumnRenamed("id", "doc_id")


LINE_DEDUP_SQL = f"""
WITH lines AS (
  SELECT doc_id, source, pos, string_split(text, chr(10))[pos] AS raw
  FROM (SELECT doc_id, source, text, unnest(range(1, len(string_split(text, chr(10))) + 1)) AS pos FROM documents)
), bare AS (
  SELECT doc_id, source, pos, raw, trim(raw, ' ' || chr(9) || chr(13)) AS line FROM lines
), wide AS (
  SELECT line, min(doc_id) AS first_id FROM bare WHERE line <> ''
  GROUP BY line HAVING count(DISTINCT source) >= {linededup.MIN_SITES}
), marked AS (
  SELECT b.doc_id, b.pos, b.raw, w.line IS NOT NULL AND b.doc_id <> w.first_id AS gone
  FROM bare b LEFT JOIN wide w USING (line)
)
SELECT doc_id, count(*) AS n_lines, sum(gone::INT)::BIGINT AS n_removed,
       sha256(coalesce(string_agg(raw, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = substring.remove_repeats(table(spark, sf_dir, "documents"))
    return found.select(F.col("id").alias("doc_id"), "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op8_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_chats(table(spark, sf_dir, "conversations")).withColumnRenamed("id", "conv_id")


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    known = omh.with_next(omh.fingerprints(docs), "doc_id", ["text", "fingerprint"], tie=["text"])
    both = known.withColumn("edited", omh.edited(F.col("text"), F.col("next_text"))).withColumn("edited_fingerprint", omh.signature(F.col("edited")))
    return both.select(
        "doc_id",
        F.length("text").cast("long").alias("n_chars"),
        F.sha2("edited", 256).alias("edited_sha256"),
        omh.as_text(F.col("fingerprint")).alias("fingerprint"),
        omh.as_text(F.col("edited_fingerprint")).alias("edited_fingerprint"),
        omh.likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"),
        omh.likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"),
    )


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels")
    held_out = _remainder("doc_id", 4) == 2
    model = toxicity.fit(docs, labels.where(~held_out))
    scored = toxicity.score(docs, model, out_col="score")
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Query]:
    return {
        "op1_packing": op1_packing,
        "op2_sharding": op2_sharding,
        "op3_decontamination": op3_decontamination,
        "op4_lm_scoring": op4_lm_scoring,
        "op5_line_dedup": op5_line_dedup,
        "op6_simhash": op6_simhash,
        "op7_substring_dedup": op7_substring_dedup,
        "op8_chat_format": op8_chat_format,
        "op9_fingerprints": op9_fingerprints,
        "op10_toxicity": op10_toxicity,
        "pipeline": pipeline,
    }


_CAPITALS = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_LETTERS = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"
DECONTAMINATION_SQL = f"""
WITH d AS (
  SELECT doc_id, regexp_extract_all({_CAPITALS}, {_LETTERS}) AS ws FROM documents
), items AS (
  SELECT item_id, regexp_extract_all({_CAPITALS}, {_LETTERS}) AS ws FROM benchmark
), windows AS (
  SELECT DISTINCT item_id, k, array_to_string(ws[p:p + k - 1], ' ') AS win
  FROM (SELECT *, least(len(ws), {decontam.WINDOW}) AS k FROM items WHERE len(ws) > 0), LATERAL (SELECT unnest(range(1, len(ws) - k + 2)) AS p)
), met AS (
  SELECT doc_id, item_id, p, k
  FROM (SELECT doc_id, k, p, array_to_string(ws[p:p + k - 1], ' ') AS win FROM d, (SELECT DISTINCT k FROM windows) AS sizes, LATERAL (SELECT unnest(range(1, len(ws) - k + 2)) AS p))
  JOIN windows USING (k, win)
), hit AS (
  SELECT doc_id, count(DISTINCT w) AS n FROM (SELECT doc_id, unnest(range(p, p + k)) AS w FROM met) GROUP BY doc_id
), found AS (
  SELECT doc_id, count(*) AS n, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS i FROM met WHERE item_id IS NOT NULL) GROUP BY doc_id
)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(hit.n, 0)::BIGINT AS n_hit, coalesce(found.n, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(hit.n, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN found USING (doc_id)
"""

REPEATS_SQL = f"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents
), windows AS (
  SELECT doc_id, p, array_to_string(ws[p:p + {substring.WINDOW - 1}], ' ') AS win FROM d, LATERAL (SELECT unnest(range(1, len(ws) - {substring.WINDOW - 2})) AS p)
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(p, p + {substring.WINDOW})) AS w
  FROM windows JOIN (SELECT win, min(doc_id) AS least FROM windows GROUP BY win) USING (win) WHERE doc_id > least
), marked AS (
  SELECT x.doc_id, x.w, x.word, gone.w IS NOT NULL AS out
  FROM (SELECT doc_id, unnest(range(1, len(ws) + 1)) AS w, unnest(ws) AS word FROM d) AS x LEFT JOIN gone USING (doc_id, w)
), sums AS (
  SELECT doc_id, sum(out::INT) AS n, string_agg(word, ' ' ORDER BY w) FILTER (NOT out) AS kept FROM marked GROUP BY doc_id
)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN sums USING (doc_id)
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_decontamination": DECONTAMINATION_SQL, "op5_line_dedup": LINE_DEDUP_SQL, "op7_substring_dedup": REPEATS_SQL}
