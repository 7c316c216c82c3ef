"""Distances, similarities and their thresholds, as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Threshold as numerator and denominator, so that tests are integer arithmetic.
THETA = (9, 10)


def edit_similarity(a: Column, b: Column, norm: str = "max") -> Column:
    """1 - d/longest (max), 1 - 2d/(m+n+d) (metric), or 1/(1+d) (inverse) for edit distance d."""
    return similarity_of(F.levenshtein(a, b), F.length(a), F.length(b), norm)


def similarity_of(distance: Column, len_a: Column, len_b: Column, norm: str = "max") -> Column:
    """edit_similarity of texts whose distance and lengths are known."""
    d = distance.cast("double")
    if norm == "max":
        return F.when(F.greatest(len_a, len_b) == 0, 1.0).otherwise(1 - d / F.greatest(len_a, len_b))
    if norm == "metric":
        return F.when(len_a + len_b == 0, 1.0).otherwise(1 - 2 * d / (len_a + len_b + d))
    if norm == "inverse":
        return 1 / (1 + d)
    raise ValueError(norm)


def tau(len_a: Column, len_b: Column, theta: tuple[int, int] = THETA, norm: str = "max") -> Column:
    """Largest distance that a pair of these lengths may have to reach the threshold."""
    num, den = theta
    if norm == "max":
        return _div(F.greatest(len_a, len_b) * (den - num), den)
    if norm == "metric":
        return _div((len_a + len_b) * (den - num), den + num)
    if norm == "inverse":
        return F.lit((den - num) // num)
    raise ValueError(norm)


def tau_query(length: Column, theta: tuple[int, int] = THETA, norm: str = "max") -> Column:
    """tau for any partner: one that matches is at most length * den / num long."""
    num, den = theta
    if norm == "max":
        return _div(length * (den - num), num)
    if norm == "metric":
        # m <= n + d and d <= (n + m)(den - num)/(den + num) give d <= n (den - num) / num.
        return _div(length * (den - num), num)
    return F.lit((den - num) // num)


def _div(a: Column, b: int) -> Column:
    """Integer quotient of a non-negative column."""
    return ((a - a % b) / b).cast("int")


def euclid(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def jaccard(a: Column, b: Column) -> Column:
    """1 - shared / all of two arrays as sets; 0 for two empty ones."""
    union = F.size(F.array_union(a, b))
    return F.when(union == 0, 0.0).otherwise(1 - F.size(F.array_intersect(a, b)) / union)


def hamming(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def qgrams(text: Column, q: int = 3) -> Column:
    """Distinct substrings of length q; the text itself if shorter."""
    return F.when(F.length(text) < q, F.array(text)).otherwise(F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(text) - q + 1), lambda i: F.substring(text, i, F.lit(q)))))


#: Signs that words become, from the first on.
FIRST_SIGN, SIGNS = 0x4E00, 20_000


def words_as_signs(text: Column) -> Column:
    """A sign for each word of a text, by hash, so that an edit distance counts words and not characters.

    Two words share a sign once in SIGNS pairs, which makes a distance less by one, never more.
    """
    words = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(r"\S+"), F.lit(0))
    return F.array_join(F.transform(words, lambda w: F.decode(F.unhex(_three_bytes(F.pmod(F.xxhash64(w), F.lit(SIGNS)) + FIRST_SIGN)), "UTF-8")), "")


def _three_bytes(point: Column) -> Column:
    """UTF-8 of a code point from 0x0800 to 0xFFFF, as hexadecimal digits."""
    high = F.shiftright(point, 12) + 0xE0
    middle = F.shiftright(point, 6).bitwiseAND(F.lit(63).cast("long")) + 0x80
    return F.hex(high * 65536 + middle * 256 + point.bitwiseAND(F.lit(63).cast("long")) + 0x80)
