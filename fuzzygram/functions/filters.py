"""Predicates that dismiss candidates without computing a distance, and the distance itself."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def length_ok(len1: Column, len2: Column, k: Column) -> Column:
    """Lengths of strings within distance k differ by k at most."""
    return F.abs(len1 - len2) <= k


def position_ok(pos1: Column, pos2: Column, k: Column) -> Column:
    """A shared gram moves by k places at most."""
    return F.abs(pos1 - pos2) <= k


def charbag_ok(a: Column, b: Column, k: Column) -> Column:
    """Characters that one string has and the other lacks (as bags) are at most k on either side."""

    def missing(x: Column, y: Column) -> Column:
        letters = F.array_distinct(F.split(x, ""))
        count = lambda s, c: F.length(s) - F.length(F.replace(s, c))
        return F.aggregate(F.filter(letters, lambda c: c != ""), F.lit(0), lambda n, c: n + F.greatest(F.lit(0), count(x, c) - count(y, c)))

    return (missing(a, b) <= k) & (missing(b, a) <= k)


def char_bits(s: Column) -> Column:
    """The characters of a string as 64 bits, one for each residue of their codes; computed once a string."""
    return F.aggregate(F.split(s, ""), F.lit(0).cast("long"), lambda bits, c: bits.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.ascii(c), F.lit(64)))))


def char_bits_ok(a: Column, b: Column, k: Column) -> Column:
    """An edit changes the character sets of two strings by two elements at most, so no pair within distance k differs in more than 2k bits. One instruction a pair."""
    return F.bit_count(a.bitwiseXOR(b)) <= 2 * k


def pair_share_ok(count: Column, n1: Column, loss1: Column, n2: Column, loss2: Column, k: Column) -> Column:
    """The share count reaches the thresholds of both strings."""
    return count >= F.greatest(n1 - F.element_at(loss1, k + 1), n2 - F.element_at(loss2, k + 1))


def edit_distance(a: Column, b: Column, k: int | None = None) -> Column:
    """Levenshtein distance by code points; -1 above k if given."""
    return F.levenshtein(a, b) if k is None else F.levenshtein(a, b, k)


def within(a: Column, b: Column, k: Column, k_max: int) -> Column:
    """Distance if it is at most k (a column), else null; the banded distance for each possible k."""
    out = F.lit(None).cast("int")
    for bound in range(k_max + 1):
        out = F.when(k == bound, F.nullif(F.levenshtein(a, b, bound), F.lit(-1))).otherwise(out)
    return out
