"""The cost model that decides whether a gram is worth adding."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzygram.operators import query
from fuzzygram.operators.index import GramIndex


@dataclass(frozen=True)
class CostModel:
    """Time for a list entry and level of the heap, and time for verifying a candidate (both 1 in deterministic cost units)."""

    alpha: float = 1.0
    beta: float = 1.0


def log_lists(mean_grams: float) -> float:
    """log2 of the mean number of a query's lists, at least of two."""
    return math.log2(max(mean_grams, 2.0))


def shrunk(size: Column, taken: Column) -> Column:
    """Size of a relative's list if all entries of grams accepted before leave it."""
    return F.greatest(F.lit(0), size - taken)


def list_gain(p2: float, p3: float, p4: float, own: int, l1: int, l2: int, log_h: float, alpha: float = 1.0) -> float:
    """Saved list accesses: a query with one of the relatives saves the new list once, one with both twice, one with the gram reads it instead of both relatives.

    The counts may be occurrences summed over queries, which is the general form for queries in which the gram recurs.
    """
    return alpha * log_h * (p2 * own + p3 * (l1 + l2 - own) + p4 * 2 * own)


def list_gain_column(p2: Column, p3: Column, p4: Column, own: Column, l1: Column, l2: Column, log_h: Column | float, alpha: float = 1.0) -> Column:
    """The same on columns."""
    return alpha * (log_h if isinstance(log_h, Column) else F.lit(log_h)) * (p2 * own + p3 * (l1 + l2 - own) + p4 * 2 * own)


def candidate_gain(cnt_before: int, leaving: float, entering: float, beta: float = 1.0) -> float:
    """Saved verifications, never more than there were candidates."""
    return beta * (min(leaving, cnt_before) - entering)


def case_rows(occurring: DataFrame, grams: DataFrame, generated: DataFrame | None = None) -> DataFrame:
    """(g, qid, n, a, b) for candidates (g, g1, g2): occurrences of the gram, stray ones of its parent and of its suffix, in one pass of joins.

    ``occurring`` (qid, gram, pos) holds the workload's substrings. Relatives are counted among them, or among the ``generated`` grams of the queries if those are given.
    """
    made = occurring if generated is None else generated
    shift = F.length("g") - F.length("g2")
    own = grams.join(occurring.select("qid", F.col("gram").alias("g"), "pos"), "g").select("g", "qid", "pos")
    heads = grams.join(made.select("qid", F.col("gram").alias("g1"), "pos"), "g1").select("g", "qid", "pos").join(own, ["g", "qid", "pos"], "left_anti")
    tails = grams.where("g2 <> g1").join(made.select("qid", F.col("gram").alias("g2"), "pos"), "g2").select("g", "qid", (F.col("pos") - shift).alias("pos")).join(own, ["g", "qid", "pos"], "left_anti")
    return (
        own.select("g", "qid", F.lit(1).alias("n"), F.lit(0).alias("a"), F.lit(0).alias("b"))
        .union(heads.select("g", "qid", F.lit(0), F.lit(1), F.lit(0)))
        .union(tails.select("g", "qid", F.lit(0), F.lit(0), F.lit(1)))
        .groupBy("g", "qid")
        .agg(F.sum("n").alias("n"), F.sum("a").alias("a"), F.sum("b").alias("b"))
    )


def summed_cases(rows: DataFrame) -> DataFrame:
    """(g, p2, p3, p4) from ``case_rows``: p3 sums occurrences of the gram, p2 stray occurrences of one relative, p4 counts queries in which both relatives stray and the gram is missing."""
    both = (F.col("n") == 0) & (F.col("a") > 0) & (F.col("b") > 0)
    return rows.groupBy("g").agg(F.sum(F.when(both, 0).otherwise(F.col("a") + F.col("b"))).alias("p2"), F.sum("n").alias("p3"), F.sum(F.when(both, F.least("a", "b")).otherwise(0)).alias("p4"))


def case_counts(occurring: DataFrame, grams: DataFrame, generated: DataFrame | None = None) -> DataFrame:
    """(g, p2, p3, p4) for candidates (g, g1, g2) from a table of the workload's grams."""
    return summed_cases(case_rows(occurring, grams, generated))


def case_counts_per_query(queries: DataFrame, grams: list[tuple[str, str, str | None]]) -> DataFrame:
    """The same by going through the queries (qid, q) one by one with a bounded list of candidates (g, g1, g2) in the closure; agrees with ``case_counts`` on substrings."""
    by: dict[str, set[int]] = {}
    for i, row in enumerate(grams):
        for x in row:
            if x is not None:
                by.setdefault(x, set()).add(i)
    lengths = sorted({len(x) for x in by})

    def run(batches):
        for pdf in batches:
            out = []
            for q in pdf.q:
                places: dict[str, set[int]] = {}
                for n in lengths:
                    for a in range(len(q) - n + 1):
                        if q[a : a + n] in by:
                            places.setdefault(q[a : a + n], set()).add(a)
                for i in set().union(*(by[x] for x in places)):
                    g, g1, g2 = grams[i]
                    at = places.get(g, set())
                    a = len(places.get(g1, set()) - at)
                    b = len({p - len(g) + len(g2) for p in places.get(g2, set())} - at) if g2 is not None and g2 != g1 else 0
                    both = not at and a and b
                    out.append((g, 0 if both else a + b, len(at), min(a, b) if both else 0))
            yield pd.DataFrame(out, columns=["g", "p2", "p3", "p4"])

    return queries.select("q").mapInPandas(run, "g string, p2 long, p3 long, p4 long").groupBy("g").agg(*(F.sum(c).alias(c) for c in ("p2", "p3", "p4")))


def calibrate(index: GramIndex, queries: DataFrame) -> CostModel:
    """Time a small batch of queries: alpha from counting alone, beta from verification."""
    profiled = query.profile_queries(queries, index).cache()
    grams = query.query_grams(profiled.where("threshold > 0"))
    entries = grams.join(index.lists, "gram").agg(F.sum("n")).first()[0] or 1
    start = time.perf_counter()
    n = query.candidates(index, profiled).count()
    counted = time.perf_counter() - start
    query.select(index, queries).count()
    verified = max(0.0, time.perf_counter() - start - 2 * counted)
    profiled.unpersist()
    mean = grams.groupBy("qid").count().agg(F.avg("count")).first()[0] or 2.0
    return CostModel(counted / (entries * log_lists(mean)), verified / max(1, n))
