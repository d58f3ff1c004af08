"""Distances as columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def abs_diff(a: Column, b: Column) -> Column:
    return F.abs(a - b)


def euclid(a: Column, b: Column) -> Column:
    squares = F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
    return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x))


def cosine(a: Column, b: Column) -> Column:
    total = lambda v: F.aggregate(v, F.lit(0.0), lambda s, x: s + x)
    dot = lambda x, y: total(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")))
    return 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def edit(a: Column, b: Column, most: int) -> Column:
    """Edit distance, or -1 beyond ``most``."""
    return F.levenshtein(a, b, most)


def qgrams(s: Column, q: int) -> Column:
    """Distinct q-grams; a shorter string is one gram."""
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.length(s) - (q - 1), F.lit(1))), lambda i: F.substring(s, i, F.lit(q)))
    return F.array_distinct(grams)


def jaccard_thousandths(a: Column, b: Column) -> Column:
    """floor(1000 * (union - intersection) / union) of two sets as arrays, in whole numbers."""
    both = F.size(F.array_intersect(a, b)).cast("bigint")
    union = F.size(a) + F.size(b) - both
    return F.when(union == 0, F.lit(0).cast("bigint")).otherwise(F.floor(1000 * (union - both) / union).cast("bigint"))


def words(s: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(s, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def word_shingles(words: Column, n: int) -> Column:
    """Distinct n-word shingles of a column of words; fewer words give one shingle of what they have.

    The words must be a column of their own: written into this expression they would be made anew for each shingle.
    """
    grams = F.transform(F.sequence(F.lit(1), F.greatest(F.size(words) - (n - 1), F.lit(1))), lambda i: F.array_join(F.slice(words, i, F.lit(n)), " "))
    return F.when(F.size(words) == 0, F.array().cast("array<string>")).otherwise(F.array_distinct(grams))


def shingle_hashes(words: Column, n: int) -> Column:
    """The shingles of ``word_shingles`` as hashes of their words: no string is built for a shingle. Words are a column of their own, too."""
    grams = F.transform(F.sequence(F.lit(0), F.greatest(F.size(words) - n, F.lit(0))), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(n)]))
    return F.when(F.size(words) == 0, F.array().cast("array<bigint>")).otherwise(F.array_distinct(grams))


def days_apart(a: Column, b: Column) -> Column:
    return F.abs(F.datediff(a, b))


def exact(a: Column, b: Column) -> Column:
    """0 for equal values, nulls included, else 1."""
    return F.when(a.eqNullSafe(b), 0).otherwise(1)


def weighted(parts: list[tuple[Column, float]]) -> Column:
    out = F.lit(0)
    for d, w in parts:
        out = out + d * w
    return out
