"""Set similarities on grams."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from fuzzygram.functions.grams import fixed


def gram_set(s: Column, q: int) -> Column:
    """Distinct grams of a string."""
    return F.array_distinct(F.transform(fixed(s, q), lambda g: g["gram"]))


def jaccard(a: Column, b: Column, q: int) -> Column:
    """Shared grams over all grams; 0 without grams."""
    x, y = gram_set(a, q), gram_set(b, q)
    both = F.size(F.array_union(x, y))
    return F.when(both == 0, F.lit(0.0)).otherwise(F.size(F.array_intersect(x, y)) / both)


def cosine(a: Column, b: Column, q: int) -> Column:
    """Shared grams over the root of the product of the set sizes; 0 without grams."""
    x, y = gram_set(a, q), gram_set(b, q)
    norm = F.sqrt(F.size(x).cast("double") * F.size(y))
    return F.when(norm == 0, F.lit(0.0)).otherwise(F.size(F.array_intersect(x, y)) / norm)
