"""Document fingerprints by Order MinHash. DataFrame functions only.

The k-mers of a text are its runs of ``K`` neighbouring words, each numbered by its occurrence, so that repeats differ. They
are dealt to ``BINS`` bins by their hash; of each bin the two k-mers of smallest hash are selected, put in the order in which
they stand in the text, and hashed as a tuple. The fingerprint is the list of tuple hashes, 0 for a bin without k-mers. Two
texts agree in a bin only if they share both k-mers and their order, which makes agreement sensitive to edit distance and not
only to content. (One hash per k-mer dealt to bins takes the place of one permutation per component.)

Within a text, k-mers are handled as sorted arrays of longs (hash above, place below), so numbering and selection are linear
passes after two primitive sorts; rows never leave their partition for it.

Cases: null or empty text, or no words: all components 0. One word: the word is the one k-mer. Equal texts have equal
fingerprints. Places take 31 bits, as many as an array can have, and hashes the other 33, so order holds in texts of any length.
Repeated rows each get a row; extra columns are kept by fingerprints(), and columns named like its result are replaced. An empty
table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import durable, unused

K = 2
BINS = 64
PLACE_BITS = 31
#: Neighbours in the order of ids meet by runs of about this many rows, or so many more that there are RUNS of them at most.
RUN = 1024
RUNS = 500_000
#: Ranges of ids of about equal numbers of rows, within which runs are of equal width.
RANGES = 64


def _let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words(text: Column) -> Column:
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(" \t\n\x0b\x0c\r"))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, "[\t-\r ]+", -1))


def _placed(hashes: Column) -> Column:
    """Longs that hold a hash above and the place below, ascending."""
    mask = (1 << PLACE_BITS) - 1
    return F.sort_array(F.transform(hashes, lambda h, i: h.bitwiseAND(F.lit(~mask)).bitwiseOR(i.cast("long").bitwiseAND(F.lit(mask)))))


def _runs(longs: Column, shift: int) -> Column:
    """Where, counted from 0, a value's upper bits differ from those of the value before; the length ends the list.

    longs must be a variable of a lambda, so that reading an element costs no more than that.
    """
    upper = lambda i: F.shiftrightunsigned(F.get(longs, i), shift)
    return F.filter(F.sequence(F.lit(0), F.size(longs)), lambda i: (i == 0) | (i == F.size(longs)) | (upper(i) != upper(i - 1)))


def signature(text: Column) -> Column:
    """array<int> of BINS tuple hashes."""
    mask = (1 << PLACE_BITS) - 1

    def kmers(w: Column) -> Column:
        pairs = F.zip_with(F.slice(w, 1, F.greatest(F.size(w) - (K - 1), F.lit(0))), F.slice(w, K, F.greatest(F.size(w) - (K - 1), F.lit(0))), lambda a, b: F.xxhash64(a, b))
        return F.when(F.size(w) >= K, pairs).otherwise(F.transform(w, lambda a: F.xxhash64(a)))

    def numbered(s: Column) -> Column:
        """Each k-mer's hash with its occurrence number, and its place."""
        def of(starts: Column) -> Column:
            ends = F.slice(starts, 2, F.greatest(F.size(starts) - 1, F.lit(0)))
            begins = F.slice(starts, 1, F.greatest(F.size(starts) - 1, F.lit(0)))
            one = lambda x, n: F.xxhash64(F.shiftrightunsigned(x, PLACE_BITS), n).bitwiseAND(F.lit(~mask)).bitwiseOR(x.bitwiseAND(F.lit(mask)))
            many = lambda a, e: F.transform(F.slice(s, a + 1, e - a), one)
            return F.flatten(F.zip_with(begins, ends, lambda a, e: F.when(e - a == 1, F.array(one(F.get(s, a), F.lit(0)))).otherwise(many(a, e))))

        return _let(_runs(s, PLACE_BITS), of)

    def chosen(s: Column) -> Column:
        """The tuple hash of each bin that has k-mers, with the bin above."""
        bin_shift = 64 - (BINS - 1).bit_length()

        def of(starts: Column) -> Column:
            ends = F.slice(starts, 2, F.greatest(F.size(starts) - 1, F.lit(0)))
            begins = F.slice(starts, 1, F.greatest(F.size(starts) - 1, F.lit(0)))

            def tuple_of(a: Column, e: Column) -> Column:
                first = F.element_at(s, a + 1)
                second = F.when(e - a > 1, F.element_at(s, a + 2))
                place = lambda x: x.bitwiseAND(F.lit(mask))
                kmer = lambda x: F.shiftrightunsigned(x, PLACE_BITS)
                in_order = second.isNull() | (place(first) < place(second))
                both = F.when(in_order, F.xxhash64(kmer(first), kmer(second))).otherwise(F.xxhash64(kmer(second), kmer(first)))
                number = F.shiftrightunsigned(first, bin_shift).cast("int")
                return F.struct(number.alias("bin"), F.shiftrightunsigned(both, 33).cast("int").bitwiseOR(F.lit(1)).alias("hash"))

            return F.map_from_entries(F.zip_with(begins, ends, tuple_of))

        return _let(_runs(s, bin_shift), of)

    filled = _let(words(text), lambda w: _let(_placed(kmers(w)), lambda s: _let(F.sort_array(numbered(s)), chosen)))
    return _let(filled, lambda m: F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda b: F.coalesce(F.try_element_at(m, b), F.lit(0))))


def likeness(a: Column, b: Column) -> Column:
    """The share of bins that agree, of those that either has; 1 if both have none."""
    pairs = F.zip_with(a, b, lambda x, y: F.when((x == 0) & (y == 0), F.lit(-1)).otherwise((x == y).cast("int")))
    both = F.size(F.filter(pairs, lambda p: p >= 0))
    same = F.size(F.filter(pairs, lambda p: p == 1))
    return F.when(both == 0, F.lit(1.0)).otherwise(same / both).cast("double")


def as_text(signature_col: Column) -> Column:
    """8 hexadecimal digits for each component."""
    return F.lower(F.array_join(F.transform(signature_col, lambda x: F.lpad(F.hex(x), 8, "0")), ""))


def fingerprints(docs: DataFrame, text_col: str = "text", out_col: str = "fingerprint") -> DataFrame:
    """docs with out_col array<int>, the fingerprint of each text."""
    return docs.withColumn(out_col, signature(F.col(text_col)))


def with_next(docs: DataFrame, id_col: str, carry: list[str], tie: list[str] | None = None) -> DataFrame:
    """docs with next_<c> for each column c of carry: those of the row that follows in descending order of id, the first after the last.

    Rows fall into runs; each run is ordered in its own task, and gets a copy of the row that follows its last. Runs are cut in
    two steps, quantiles of the ids and then equal widths, so far-off ids don't crowd the others into one run; an id of many rows
    is cut by their hash. The first row of each run is looked up by broadcast: there are about RUNS of them at most. Rows of
    equal id follow each other in the order of the hash of the tie columns (those of carry if not given); null ids come after
    all others. Columns named next_<c> are replaced.
    """
    docs = docs.drop(*(f"next_{c}" for c in carry))
    part, k, h, run, to, copy, into = (unused(docs, f"_{n}") for n in ("part", "k", "h", "run", "to", "copy", "into"))
    number = F.col(id_col).cast("long")
    low, quantiles = docs.agg(F.min(number), F.percentile_approx(number, [n / RANGES for n in range(1, RANGES)], 10_000)).first()
    bounds = sorted({low, *quantiles}) if low is not None else []
    at = F.when(number.isNull(), 0).otherwise(F.size(F.filter(F.array(*map(F.lit, bounds)), lambda b: b <= number)) if bounds else F.lit(0)).cast("int")
    keyed = docs.withColumn(part, at).withColumn(k, F.coalesce(number, F.lit(0).cast("long")))
    sizes = {r[0]: (r[1], r[2], r[3]) for r in keyed.groupBy(part).agg(F.min(k), F.max(k), F.count("*")).collect()}  # at most RANGES + 1 rows
    if not sizes:
        return docs.select("*", *[F.lit(None).cast(docs.schema[c].dataType).alias(f"next_{c}") for c in carry])
    rows_a_run = max(RUN, -(-sum(x[2] for x in sizes.values()) // RUNS))
    start, lows, steps, counts, many, sofar = [], [], [], [], [], 0
    for n in range(max(sizes) + 1):
        first, last, rows = sizes.get(n, (0, 0, 0))
        width, wanted = last - first + 1, -(-rows // rows_a_run)
        step, m = (-(-width // wanted), 1) if 0 < wanted <= width else (1, max(1, -(-wanted // width)))
        count = -(-width // step) * m if rows else 0
        for values, x in ((start, sofar), (lows, first), (steps, float(step)), (counts, count // m), (many, m)):
            values.append(x)
        sofar += count
    of = lambda values: F.get(F.array(*[F.lit(x).cast("double" if isinstance(x, float) else "long") for x in values]), F.col(part))
    place = F.least(F.floor((F.col(k).cast("double") - of(lows).cast("double")) / of(steps)), of(counts) - 1)
    share = F.shiftright((F.shiftright(F.col(h), 33) + (1 << 30)) * of(many), 31)  # ascending with the hash
    base = keyed.withColumn(h, F.xxhash64(*(tie or carry))).withColumn(run, of(start) + place * of(many) + share)
    heads = durable(base.groupBy(part, run).agg(F.max(F.struct(F.col(k).alias("k"), F.col(h).alias("h"))).alias("head")))
    ends = sorted((r[0], r[1]) for r in heads.groupBy(part).agg(F.min(run)).collect())
    # the head of each run is shown to the run above; the head of the highest to the lowest
    after = {x[0]: y[1] for x, y in zip(ends, [*ends[1:], ends[0]], strict=True)}
    highest = F.get(F.array(*[F.lit(after.get(n)).cast("long") for n in range(max(after) + 1)]), F.col(part))
    above = F.lag(run).over(Window.partitionBy(part).orderBy(F.desc(run)))
    shown = heads.select(F.coalesce(above, highest).alias(to), run, F.col("head.k").alias(k), F.col("head.h").alias(h))
    copies = base.join(F.broadcast(shown), [run, k, h], "left")
    twice = F.when(F.col(to).isNull(), F.array(F.lit(False))).otherwise(F.array(F.lit(False), F.lit(True)))
    rows = copies.withColumn(copy, F.explode(twice)).withColumn(into, F.when(F.col(copy), F.col(to)).otherwise(F.col(run)))
    inside = Window.partitionBy(into).orderBy(copy, F.desc(k), F.desc(h))
    followed = rows.select("*", *[F.lead(c).over(inside).alias(f"next_{c}") for c in carry])
    return followed.where(~F.col(copy)).select(*docs.columns, *[f"next_{c}" for c in carry])


def edited(text: Column, following: Column) -> Column:
    """text with its last half (rounded down, in code points) replaced by as many of the following text's first, or all."""
    half = F.floor(F.length(text) / 2).cast("int")
    return F.concat(F.substring(text, F.lit(1), F.length(text) - half), F.substring(following, F.lit(1), half))
