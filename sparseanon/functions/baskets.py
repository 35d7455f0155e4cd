"""Expressions over baskets' arrays. All stay in the JVM."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: Ends of Gray keys: larger than any rank.
END = 2_000_000_000


def hamming(a: Column | str, b: Column | str) -> Column:
    """Number of items in just one of two item arrays without repetitions."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return F.size(a) + F.size(b) - 2 * F.size(F.array_intersect(a, b))


def hamming_bits(x: Column, y: Column) -> Column:
    """Number of bits in which two whole numbers differ."""
    return F.bit_count(x.bitwiseXOR(y))


def conflicts(a: Column | str, b: Column | str) -> Column:
    """Whether two baskets share a sensitive item."""
    return F.arrays_overlap(a, b)


def gray_key(ranks: Column | str) -> Column:
    """Sort key of the word whose Gray code has ones at the ranks (ascending, 1 the most significant).

    The decoded word changes between 0 and 1 at each rank, so that two words
    compare as the arrays of their ranks with signs -, +, -, ... do, with an end
    mark that is low after an even number of ranks and high after an odd number.
    """
    ranks = F.col(ranks) if isinstance(ranks, str) else ranks
    signed = F.transform(ranks, lambda r, i: F.when(i % 2 == 0, -r).otherwise(r))
    end = F.when(F.size(ranks) % 2 == 0, F.lit(-END)).otherwise(F.lit(END))
    return F.concat(signed, F.array(end))


def gray_encode(x: Column) -> Column:
    return x.bitwiseXOR(F.shiftright(x, 1))


def gray_decode(x: Column, width: int = 62) -> Column:
    """Inverse of ``gray_encode`` for numbers of up to ``width`` bits: each step folds twice as many bits."""
    shift = 1
    while shift < width:
        x = x.bitwiseXOR(F.shiftright(x, shift))
        shift *= 2
    return x


def gray_run_length(bit: Column, width: Column) -> Column:
    """Length of the runs of equal values of a bit (1 the least significant) when all codes of a width are counted
    through: twice as long with each bit, but that the first two from the top are alike."""
    return F.pow(F.lit(2), F.least(bit, width - 1)).cast("long")


def has_all(items: Column, present: list[int], absent: list[int] = ()) -> Column:
    """Whether an item array holds all of ``present`` and none of ``absent``."""
    out = F.lit(True)
    for i in present:
        out = out & F.array_contains(items, i)
    for i in absent:
        out = out & ~F.array_contains(items, i)
    return out


def tables_needed(p1: Column, width: Column, delta: Column) -> Column:
    """Hash tables so that a near pair meets in one with probability 1 - delta."""
    return F.ceil(F.log(delta) / F.log(1 - F.pow(p1, width)))


def register(spark: SparkSession) -> None:
    """SQL functions of the same meaning: gray_key, hamming_items, conflicts_items."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION hamming_items(a ARRAY<INT>, b ARRAY<INT>) RETURNS INT "
        "RETURN size(a) + size(b) - 2 * size(array_intersect(a, b))"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION conflicts_items(a ARRAY<INT>, b ARRAY<INT>) RETURNS BOOLEAN RETURN arrays_overlap(a, b)")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION gray_key(r ARRAY<INT>) RETURNS ARRAY<INT> RETURN "
        f"concat(transform(r, (x, i) -> CASE WHEN i % 2 = 0 THEN -x ELSE x END), array(CASE WHEN size(r) % 2 = 0 THEN -{END} ELSE {END} END))"
    )
