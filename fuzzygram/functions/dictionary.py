"""The gram dictionary: longest matches, and what edits at a position can destroy.

Every gram of ``q_min`` characters belongs to the dictionary without being listed. The object is small (it is built from a bounded sample) and immutable; its
DataFrame form is the source of truth for joins.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession

from fuzzygram.functions.vector import StringSet

#: Dictionaries above this many listed grams don't go into closures; they stay tables and are joined (``TableDictionary``).
BROADCAST_GRAMS = 2_000_000


@dataclass
class TableDictionary:
    """A dictionary of any size: its grams longer than ``q_min`` are a table (gram)."""

    q_min: int
    q_max: int
    grams: DataFrame


def collected(grams: DataFrame, q_min: int, limit: int | None = None) -> GramDictionary | TableDictionary:
    """The dictionary of a table (gram): an object for closures up to ``limit`` grams (``BROADCAST_GRAMS``), the table itself beyond."""
    limit = BROADCAST_GRAMS if limit is None else limit
    first = grams.select("gram").limit(limit + 1).collect()
    if len(first) <= limit:
        return GramDictionary(q_min, [r.gram for r in first])
    return TableDictionary(q_min, grams.selectExpr("max(length(gram))").first()[0], grams.select("gram"))


class GramDictionary:
    """Grams of at least ``q_min`` characters, with prefix and suffix look-up."""

    def __init__(self, q_min: int, grams: Iterable[str] = ()):
        self.q_min = q_min
        self.grams = frozenset(g for g in grams if len(g) > q_min)
        if any(len(g) < q_min for g in grams if isinstance(grams, (list, tuple, set, frozenset))):
            raise ValueError("a gram is shorter than q_min")
        self.q_max = max(map(len, self.grams), default=q_min)

    @classmethod
    def fixed(cls, q: int) -> GramDictionary:
        """The dictionary of all grams of one length."""
        return cls(q)

    @cached_property
    def prefixes(self) -> frozenset[str]:
        """Proper prefixes of grams longer than q_min."""
        return frozenset(g[:n] for g in self.grams for n in range(1, len(g)))

    @cached_property
    def suffixes(self) -> frozenset[str]:
        """Proper suffixes of grams longer than q_min."""
        return frozenset(g[-n:] for g in self.grams for n in range(1, len(g)))

    @cached_property
    def gram_set(self) -> StringSet:
        """The grams for searches in whole batches."""
        return StringSet(self.grams)

    @cached_property
    def prefix_set(self) -> StringSet:
        """The same for proper prefixes."""
        return StringSet(self.prefixes)

    @cached_property
    def suffix_set(self) -> StringSet:
        """The same for proper suffixes."""
        return StringSet(self.suffixes)

    def __contains__(self, gram: str) -> bool:
        return len(gram) == self.q_min or gram in self.grams

    def __len__(self) -> int:
        return len(self.grams)

    def __eq__(self, other: object) -> bool:
        return isinstance(other, GramDictionary) and (self.q_min, self.grams) == (other.q_min, other.grams)

    def __hash__(self) -> int:
        return hash((self.q_min, self.grams))

    def __getstate__(self) -> tuple:
        return self.q_min, self.grams

    def __setstate__(self, state: tuple) -> None:
        self.__init__(*state)

    def add(self, *grams: str) -> GramDictionary:
        """A dictionary with more grams."""
        return GramDictionary(self.q_min, [*self.grams, *grams])

    def overlay(self, gram: str) -> GramDictionary:
        """This dictionary with one more gram, without a copy of it; for trying a gram."""
        out = GramDictionary.__new__(GramDictionary)
        ends = range(1, len(gram))
        out.q_min, out.q_max, out.grams = self.q_min, max(self.q_max, len(gram)), _With(self.grams, {gram})
        out.__dict__["prefixes"] = _With(self.prefixes, {gram[:n] for n in ends})
        out.__dict__["suffixes"] = _With(self.suffixes, {gram[-n:] for n in ends})
        return out

    def longest_at(self, s: str, i: int) -> str | None:
        """Longest gram that starts at 0-based place ``i``; None where fewer than q_min characters are left."""
        grams, room = self.grams, len(s) - i
        for n in range(min(self.q_max, room), self.q_min, -1):
            if s[i : i + n] in grams:
                return s[i : i + n]
        return s[i : i + self.q_min] if room >= self.q_min else None

    def longest_suffix(self, gram: str) -> str | None:
        """Longest proper suffix of a gram that is in the dictionary."""
        return next((gram[-n:] for n in range(len(gram) - 1, self.q_min - 1, -1) if gram[-n:] in self), None)

    def decompose(self, s: str) -> list[tuple[int, str]]:
        """(1-based position, gram): longest matches that no earlier match covers."""
        out, reach = [], 0
        for i in range(len(s) - self.q_min + 1):
            gram = self.longest_at(s, i)
            if i + len(gram) > reach:
                out.append((i + 1, gram))
                reach = i + len(gram)
        return out

    def affected(self, s: str, grams: Sequence[tuple[int, str]] | None = None, sides: str = "both") -> list[tuple[int, int, list[tuple[int, str]]]]:
        """For every position: (leftmost, rightmost position that an edit there may change, the grams it may destroy).

        Besides the grams over the position, an edit may complete a longer gram with the characters on its left, if these are a prefix of one, and so
        swallow grams inside; the mirror image holds for suffixes on its right (left out with ``sides="left"``, which is not a sound bound).
        """
        grams = self.decompose(s) if grams is None else grams
        span, out = self.q_max - 1, []
        for i in range(1, len(s) + 1):
            low = next((j for j in range(max(1, i - span), i) if s[j - 1 : i - 1] in self.prefixes), i)
            high = next((j for j in range(min(len(s), i + span), i, -1) if s[i:j] in self.suffixes), i) if sides == "both" else i
            hit = [(a, g) for a, g in grams if (a <= i < a + len(g)) or (low <= a and a + len(g) <= i) or (i < a and a + len(g) - 1 <= high)]
            out.append((low, high, hit))
        return out

    def damage(self, s: str, grams: Sequence[tuple[int, str]] | None = None, sides: str = "both") -> tuple[list[int], list[int]]:
        """(most grams destroyed by edits at each position, largest start before the position of a gram that such edits leave alone)."""
        grams = self.decompose(s) if grams is None else grams
        starts = [p for p, _ in grams]
        ends = [p + len(g) - 1 for p, g in grams]
        prefixes, suffixes, span, n = self.prefixes, self.suffixes, self.q_max - 1, len(s)
        counts, reach = [], []
        for i in range(1, n + 1):
            # Starts and ends both ascend, so what an edit may destroy is one run of grams.
            first = bisect_left(ends, i)
            for j in range(max(1, i - span), i):
                if s[j - 1 : i - 1] in prefixes:
                    first = min(first, bisect_left(starts, j))
                    break
            last = bisect_right(starts, i)
            if sides == "both":
                for j in range(min(n, i + span), i, -1):
                    if s[i:j] in suffixes:
                        last = max(last, bisect_right(ends, j))
                        break
            counts.append(max(0, last - first))
            reach.append(starts[first - 1] if first else 0)
        return counts, reach

    def profile(self, s: str, k_max: int) -> tuple[list[tuple[int, str]], list[int], list[int], list[int], list[int]]:
        """(grams, damage, reach, sum-of-largest loss, dynamic-programming loss)."""
        grams = self.decompose(s)
        counts, reach = self.damage(s, grams)
        return grams, counts, reach, loss_topk(counts, k_max), loss_dp(counts, reach, k_max)

    def to_df(self, spark: SparkSession, seeds: DataFrame | None = None) -> DataFrame:
        """(gram, len): the listed grams, and the q_min-grams of ``seeds`` (gram) if given."""
        listed = spark.createDataFrame([(g, len(g)) for g in sorted(self.grams)], "gram string, len int")
        return listed if seeds is None else listed.union(seeds.selectExpr("gram", "length(gram)"))

    def save(self, spark: SparkSession, path: str) -> None:
        spark.createDataFrame([(None, self.q_min), *((g, len(g)) for g in sorted(self.grams))], "gram string, len int").coalesce(1).write.mode("overwrite").parquet(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> GramDictionary:
        rows = spark.read.schema("gram string, len int").parquet(path).collect()
        return cls(next(r.len for r in rows if r.gram is None), [r.gram for r in rows if r.gram is not None])


class _With:
    """A set with a few more elements, for membership only."""

    __slots__ = ("_base", "_more")

    def __init__(self, base, more: set[str]):
        self._base, self._more = base, more

    def __contains__(self, x: str) -> bool:
        return x in self._more or x in self._base


class GrowingDictionary(GramDictionary):
    """A dictionary that one task grows gram by gram, in place."""

    def __init__(self, q_min: int, grams: Iterable[str] = ()):
        self.q_min, self.q_max, self.grams = q_min, q_min, set()
        self.__dict__["prefixes"], self.__dict__["suffixes"] = set(), set()
        for g in grams:
            self.grow(g)

    def grow(self, gram: str) -> None:
        if len(gram) > self.q_min:
            self.grams.add(gram)
            self.prefixes.update(gram[:n] for n in range(1, len(gram)))
            self.suffixes.update(gram[-n:] for n in range(1, len(gram)))
            self.q_max = max(self.q_max, len(gram))

    __hash__ = None


def loss_topk(damage: Sequence[int], k_max: int) -> list[int]:
    """Sums of the 0, 1, .. k_max largest damages."""
    ordered = sorted(damage, reverse=True)
    return [sum(ordered[:k]) for k in range(k_max + 1)]


def loss_dp(damage: Sequence[int], reach: Sequence[int], k_max: int) -> list[int]:
    """Worst loss of 0, 1, .. k_max edits: edits at a place add its damage to the worst loss of the others before its reach."""
    before = [0] * (len(damage) + 1)
    out = [0]
    for _ in range(k_max):
        now = [0]
        for d, r in zip(damage, reach, strict=True):
            now.append(max(now[-1], before[r] + d))
        out.append(now[-1])
        before = now
    return out
