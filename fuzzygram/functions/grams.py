"""Fixed-length positional grams and the bounds that go with them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fixed(s: Column, q: int) -> Column:
    """All substrings of ``q`` characters with their 1-based positions, in order; none if the string is shorter."""
    last = F.length(s) - F.lit(q - 1)
    each = F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.struct(i.cast("int").alias("pos"), F.substring(s, i, F.lit(q)).alias("gram")))
    return F.when(last >= 1, each).otherwise(F.slice(each, 1, 0))


def fixed_rows(strings: DataFrame, q: int) -> DataFrame:
    """(sid, pos, gram, slen): one row a gram occurrence."""
    return strings.select("sid", F.length("s").alias("slen"), F.explode(fixed(F.col("s"), q)).alias("g")).select("sid", F.col("g.pos").alias("pos"), F.col("g.gram").alias("gram"), "slen")


def multiset(grams: Column) -> Column:
    """Gram array to a map from gram to its number of occurrences."""
    names = F.transform(grams, lambda g: g["gram"])
    return F.map_from_entries(F.transform(F.array_distinct(names), lambda n: F.struct(n, F.size(F.filter(names, lambda m: m == n)))))


def pair_bound(len1: Column, len2: Column, q: int, k: Column | int) -> Column:
    """Grams that two strings within distance k share at least, from both lengths."""
    return F.greatest(len1, len2) + 1 - (_col(k) + 1) * q


def query_bound(length: Column, q: int, k: Column | int) -> Column:
    """The same from one length alone."""
    return length + 1 - (_col(k) + 1) * q


def _col(x: Column | int) -> Column:
    return F.lit(x) if isinstance(x, int) else x
