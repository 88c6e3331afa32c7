"""Balance keys: skewed partition ids, words, and hashes that DuckDB computes alike."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

MODULUS = 2_147_483_647
#: The integer from which a lineitem row's uniform number is made, as SQL both engines take.
ROW_NUMBER = f"(((l_orderkey * 1000003 + l_partkey * 10007 + l_suppkey * 101 + l_linenumber) * 48271) % {MODULUS})"


def zipf_steps(k: int, s: float = 1.0) -> list[int]:
    """Thresholds of k ids whose frequency falls as rank ** -s: an integer in 0..MODULUS-1 has the id 1 + (thresholds at or under it)."""
    weights = [n**-s for n in range(1, k + 1)]
    total, sofar, out = math.fsum(weights), 0.0, []
    for w in weights[:-1]:
        sofar += w
        out.append(int(sofar / total * MODULUS))
    return out


def poisson_steps(mean: float, top: int) -> list[int]:
    """Thresholds of ids 1 + (a Poisson number), top the largest id."""
    sofar, term, out = 0.0, math.exp(-mean), []
    for n in range(1, top):
        sofar += term
        out.append(int(sofar * MODULUS))
        term *= mean / n
    return out


def step_of(number: Column, steps: list[int], cells: int = 16) -> Column:
    """1 + how many steps are at or under number, by one look into a table of equal cells and a few comparisons.

    The table is a constant; nothing is joined, and a row costs the same for 10 ids as for 10,000.
    """
    n = cells * (len(steps) + 1)
    width = -(-MODULUS // n)
    first, at = [], 0
    for c in range(n + 1):
        while at < len(steps) and steps[at] <= c * width:
            at += 1
        first.append(at)
    most = max((b - a for a, b in zip(first, first[1:], strict=False)), default=0)
    known = lambda xs: F.split(F.lit(",".join(map(str, xs))), ",").cast("array<bigint>")  # noqa: E731  folded to one constant
    table, bounds = known(first), known([*steps, *[MODULUS + 1] * (most + 1)])
    base = F.get(table, F.floor(number / width).cast("int"))
    out = base
    for k in range(most):
        out = out + F.when(F.get(bounds, (base + k).cast("int")) <= number, 1).otherwise(0)
    return (out + 1).cast("int")


def step_sql(number: str, steps: list[int]) -> str:
    """The same in DuckDB."""
    return f"(1 + len(list_filter([{', '.join(map(str, steps))}]::BIGINT[], lambda x: x <= {number})))::INT"


def row_number_of_lineitem() -> Column:
    return F.expr(ROW_NUMBER)


def md5_number(value: Column) -> Column:
    """The first 32 bits of the MD5 of value as text."""
    return F.conv(F.substring(F.md5(value.cast("string").cast("binary")), 1, 8), 16, 10).cast("long")


def md5_sql(value: str) -> str:
    return f"('0x' || substr(md5(({value})::VARCHAR), 1, 8))::BIGINT"


def md5_slot(value: Column, slots: int) -> Column:
    return F.pmod(md5_number(value), F.lit(slots)).cast("int")


def hash_slot(value: Column, slots: int) -> Column:
    """The production hash: no text, no digest."""
    return F.pmod(F.xxhash64(value), F.lit(slots)).cast("int")


def words(text: Column) -> Column:
    """Runs of a-z and 0-9 of the lower-cased text, in order."""
    return F.regexp_extract_all(F.lower(text), F.lit("([a-z0-9]+)"), 1)
