"""Distances and bit arithmetic as Column expressions; everything stays in the JVM.

Vectors are array<double>; words are array<bigint> with 32 payload bits each, so they
are never negative and compare alike in other engines.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

WORD_BITS = 32


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def total(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x)


def dot(a: Column | str, b: Column | str) -> Column:
    return total(F.zip_with(col(a), col(b), lambda x, y: x * y))


def norm(a: Column | str) -> Column:
    return F.sqrt(dot(a, a))


def l2(a: Column | str, b: Column | str) -> Column:
    return F.sqrt(total(F.zip_with(col(a), col(b), lambda x, y: (x - y) * (x - y))))


def l1(a: Column | str, b: Column | str) -> Column:
    return total(F.zip_with(col(a), col(b), lambda x, y: F.abs(x - y)))


def cosine(a: Column | str, b: Column | str) -> Column:
    """Null where a vector is zero."""
    return F.try_divide(dot(a, b), norm(a) * norm(b))


def cosine_distance(a: Column | str, b: Column | str) -> Column:
    return F.lit(1.0) - cosine(a, b)


METRICS = {"l2": l2, "l1": l1, "cos": cosine_distance}


def bits_to_words(bits: Column | str, m: int) -> Column:
    """array<int> of m bits to words; bit i is bit i mod 32 of word i div 32."""
    bits = col(bits)

    def word(lo: int) -> Column:
        n = min(WORD_BITS, m - lo)
        powers = F.lit([1 << i for i in range(n)]).cast("array<bigint>")
        return F.aggregate(F.zip_with(F.slice(bits, lo + 1, n), powers, lambda b, p: b * p), F.lit(0).cast("bigint"), lambda acc, x: acc + x)

    return F.array(*[word(lo) for lo in range(0, m, WORD_BITS)])


def table(values) -> Column:
    """A constant array (of arrays) of doubles: one JSON literal that the optimiser
    folds, instead of a literal node for each number."""
    import json

    kind = "array<array<double>>" if values and isinstance(values[0], list) else "array<double>"
    return F.from_json(F.lit(json.dumps(values)), kind)


def word_bit(words: Column, i: Column) -> Column:
    """Bit i of the words, as int."""
    at = (i / WORD_BITS).cast("int")
    return F.call_function("shiftright", F.element_at(words, at + 1), F.pmod(i, F.lit(WORD_BITS)).cast("int")).bitwiseAND(F.lit(1)).cast("int")


def words_to_bits(words: Column | str, m: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(m - 1)), lambda i: word_bit(col(words), i))


def hamming(a: Column | str, b: Column | str) -> Column:
    """Number of differing bits of two word arrays."""
    return F.aggregate(
        F.zip_with(col(a), col(b), lambda x, y: F.bit_count(x.bitwiseXOR(y)).cast("int")), F.lit(0), lambda s, x: s + x
    )


def weighted_hamming(bits: Column | str, query_bits: Column | str, weights: Column | str) -> Column:
    """Sum of the query's weights over the differing bits, in bit order."""
    pairs = F.arrays_zip(col(query_bits).alias("b"), col(weights).alias("w"))
    return total(F.zip_with(col(bits), pairs, lambda x, q: F.when(x != q["b"], q["w"]).otherwise(0.0)))


def complement(words: Column | str, m: int) -> Column:
    """Words of the opposite vector (half-space sketches only): all m bits turned."""
    masks = F.array(*[F.lit((1 << min(WORD_BITS, m - lo)) - 1).cast("bigint") for lo in range(0, m, WORD_BITS)])
    return F.zip_with(col(words), masks, lambda x, k: F.bitwise_not(x).bitwiseAND(k))
