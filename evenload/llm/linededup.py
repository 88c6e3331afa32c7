"""Cross-site boilerplate lines, by distinct-site spread. DataFrame functions only.

Lines are the parts of a text between line feeds, without white space at their ends; blank lines never count. For each line
hash a HyperLogLog sketch of the sites that carry it is built map-side and merged by the aggregation. Lines whose estimate is
clearly above or below ``min_sites`` are decided by it; lines in the band around the threshold get an exact distinct count.
A boilerplate line stays in the document with the smallest id that has it and goes from all others, so no content is lost
from the corpus as a whole.

The texts are shuffled once, by document, to meet the hashes of the lines they lose; all else that is shuffled is hashes.

Cases: null text stays null, empty stays empty, a text all of whose lines go becomes empty. A null site counts as no site. Null
ids: such rows are one document of id null that comes after all others. Repeated rows keep or lose the same lines. Ties: sites
counted exactly in the band, at least ``min_sites`` is boilerplate. Empty tables give empty results. Extra columns are kept.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import durable, unused

MIN_SITES = 8
#: Relative standard deviation asked of the sketches, and the band around the threshold that is counted exactly.
SPREAD_ERROR = 0.1
BAND = 0.6
#: Lines found are broadcast to the rows of lines up to this many (16 bytes each), beyond it the two are joined by shuffle.
BROADCAST_LINES = 500_000


def line_list(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _bare(line: Column) -> Column:
    return F.btrim(line, F.lit(" \t\r"))


def line_hashes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", site_col: str = "source") -> DataFrame:
    """Rows (id, site, hash), one for each line that isn't blank."""
    lines = docs.select(F.col(id_col).alias("id"), F.col(site_col).alias("site"), F.explode(line_list(F.col(text_col))).alias("line"))
    return lines.select("id", "site", _bare(F.col("line")).alias("line")).where("line <> ''").select("id", "site", F.xxhash64("line").alias("hash"))


def _small(found: DataFrame) -> DataFrame:
    return F.broadcast(found) if found.count() <= BROADCAST_LINES else found


def boilerplate(lines: DataFrame, min_sites: int = MIN_SITES) -> DataFrame:
    """Rows (hash, first_id): lines of at least min_sites sites and the smallest id that has each."""
    spread = lines.groupBy("hash").agg(F.approx_count_distinct("site", SPREAD_ERROR).alias("sites"), F.min("id").alias("first_id"), F.count("*").alias("n"))
    # a line with fewer lines than min_sites cannot reach it, whatever its sketch says
    likely = durable(spread.where((F.col("n") >= min_sites) & (F.col("sites") >= min_sites * (1 - BAND))).select("hash", "sites", "first_id"))
    sure = likely.where(F.col("sites") > min_sites * (1 + BAND)).select("hash", "first_id")
    band = likely.where(F.col("sites") <= min_sites * (1 + BAND)).select("hash", "first_id")
    exact = lines.join(_small(band), "hash").where("site is not null").select("hash", "first_id", "site").distinct()
    exact = exact.groupBy("hash").agg(F.count("*").alias("sites"), F.first("first_id").alias("first_id")).where(F.col("sites") >= min_sites)
    return sure.union(exact.select("hash", "first_id"))


def remove_boilerplate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", site_col: str = "source", min_sites: int = MIN_SITES) -> DataFrame:
    """docs without boilerplate lines, with n_lines and n_removed long; these two replace columns of the same names."""
    base = docs.drop("n_lines", "n_removed")
    drop, gone_id, fresh = (unused(base, n) for n in ("drop", "gone_id", "fresh"))
    lines = line_hashes(docs, id_col, text_col, site_col)
    found = durable(boilerplate(lines, min_sites))
    gone = (
        lines.join(_small(found), "hash")
        .where(~F.col("id").eqNullSafe(F.col("first_id")))
        .groupBy("id").agg(F.collect_set("hash").alias(drop))
        .withColumnRenamed("id", gone_id)
    )
    text = F.col(text_col)
    both = base.join(gone, F.col(id_col).eqNullSafe(F.col(gone_id)), "left").drop(gone_id)
    kept = F.filter(line_list(text), lambda x: ~F.array_contains(F.col(drop), F.xxhash64(_bare(x))))
    new = F.when(F.col(drop).isNull(), text).otherwise(F.array_join(kept, "\n"))
    out = both.withColumn(fresh, new)
    lines_of = lambda c: F.coalesce(F.size(line_list(c)).cast("long"), F.lit(0).cast("long"))
    n_before = F.when(text.isNull(), F.lit(0).cast("long")).otherwise(lines_of(text))
    removed = F.when(F.col(drop).isNull(), F.lit(0).cast("long")).otherwise(n_before - F.size(kept).cast("long"))
    return out.select(*[F.col(fresh).alias(c) if c == text_col else F.col(c) for c in base.columns], n_before.alias("n_lines"), removed.alias("n_removed"))
