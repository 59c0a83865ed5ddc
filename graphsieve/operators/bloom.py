"""Bloom filters as arrays of 64-bit words, built and tested by built-in functions only."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BITS_PER_ELEMENT = 9.6
BITS_PER_TENFOLD = 4.8


def size(elements: float, fpr: float = 0.01) -> int:
    """Bits for so many elements: 9.6 each at one in a hundred, 4.8 more for each further tenth of the rate."""
    return max(64, math.ceil(elements * (BITS_PER_ELEMENT + BITS_PER_TENFOLD * max(0.0, math.log10(0.01 / fpr)))))


def size_for_degree(mean_degree: float, fpr: float = 0.01) -> int:
    """Bits for the labels two edges away, taking the square of the mean degree as their number."""
    return size(mean_degree**2, fpr)


def optimal_hashes(bits: int, elements: float) -> int:
    return max(1, round(0.7 * bits / max(1.0, elements)))


def positions(label: Column, bits: Column | int, hashes: int) -> Column:
    """The bit positions of a label."""
    most = F.lit(bits) if isinstance(bits, int) else bits
    return F.array(*(F.pmod(F.xxhash64(label, F.lit(k)), most).cast("int") for k in range(hashes)))


def build(labels: DataFrame, key: list[str], bits: Column | int, hashes: int, words: Column | int) -> DataFrame:
    """(key, words): the filter of each key's labels. Words are OR-ed before and after the one exchange."""
    at = labels.select(*key, (F.lit(words) if isinstance(words, int) else words).alias("_n"), F.explode(positions(F.col("label"), bits, hashes)).alias("_p"))
    parts = at.groupBy(*key, "_n", F.shiftright("_p", 6).alias("_w")).agg(F.bit_or(F.expr("shiftleft(1L, _p & 63)")).alias("_b"))
    whole = parts.groupBy(*key, "_n").agg(F.map_from_entries(F.collect_list(F.struct("_w", "_b"))).alias("_m"))
    return whole.select(*key, F.expr("transform(sequence(0, _n - 1), w -> coalesce(try_element_at(_m, w), 0L))").alias("words"))


def masks(labels: Column, bits: Column | int, hashes: int, words: Column | int) -> Column:
    """The words that a filter must cover to hold all labels of an array."""
    n = F.lit(words) if isinstance(words, int) else words
    spots = F.flatten(F.transform(labels, lambda x: positions(x, bits, hashes)))
    word = lambda w: F.aggregate(F.filter(spots, lambda p: F.shiftright(p, 6) == w), F.lit(0).cast("long"), lambda acc, p: acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), p.bitwiseAND(F.lit(63)))))
    return F.transform(F.sequence(F.lit(0), n - 1), word)


def might_contain(words: Column, label: Column, bits: Column | int, hashes: int) -> Column:
    """Whether all bits of a label are set: never false for a member."""
    return F.forall(positions(label, bits, hashes), lambda p: F.call_function("shiftrightunsigned", F.get(words, F.shiftright(p, 6)), p.bitwiseAND(F.lit(63))).bitwiseAND(F.lit(1)) == 1)


def might_contain_all(words: Column, mask: Column) -> Column:
    """Whether a filter covers a mask."""
    return F.forall(F.zip_with(words, mask, lambda w, m: w.bitwiseAND(m) == m), lambda x: x)
