"""Approximate selection, join and suggestion under edit distance."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fuzzygram.functions import bounds, filters
from fuzzygram.functions.grams import fixed, query_bound
from fuzzygram.operators import index as indexes
from fuzzygram.operators import merge as merges
from fuzzygram.operators.index import GramIndex
from fuzzygram.session import staged

MERGES = {"count": merges.count_merge, "heap": merges.heap_merge, "skip": merges.skip_merge, "scan": merges.scan_count, "split": merges.split_merge, "prefix": merges.prefix_merge}
#: Parts that a scan deals the strings of one length into where its queries are a whole collection.
SCAN_SALTS = 16


def scan_select(strings: DataFrame, queries: DataFrame, k_max: int = 3, salts: int = 1) -> DataFrame:
    """(qid, sid, dist) by comparing every query with all strings of a fitting length; the length band is exploded into equal keys, so the join is no nested loop.

    Lengths are few, so with many queries a length is a hot key: ``salts`` deals its strings into parts and sends the queries to each. Pairs whose character sets differ too much never
    reach the distance.
    """
    banded = queries.select("qid", "q", "k", filters.char_bits(F.col("q")).alias("q_bits"), F.explode(F.sequence(F.greatest(F.length("q") - F.col("k"), F.lit(0)), F.length("q") + F.col("k"))).alias("slen"))
    own = strings.select("sid", "s", F.length("s").alias("slen"), F.col("bits") if "bits" in strings.columns else filters.char_bits(F.col("s")).alias("bits"))
    keys = ["slen"]
    if salts > 1:
        keys = ["slen", "salt"]
        own = own.withColumn("salt", F.pmod(F.xxhash64("sid"), F.lit(salts)).cast("int"))
        banded = banded.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    met = own.join(banded, keys).where(filters.char_bits_ok(F.col("bits"), F.col("q_bits"), F.col("k")))
    return met.withColumn("dist", filters.within(F.col("q"), F.col("s"), F.col("k"), k_max)).where("dist is not null").select("qid", "sid", "dist")


def _verified(candidates: DataFrame, strings: DataFrame, queries: DataFrame, k_max: int) -> DataFrame:
    known = candidates.join(strings.select("sid", "s"), "sid").join(queries.select("qid", "q", "k"), "qid")
    return known.withColumn("dist", filters.within(F.col("q"), F.col("s"), F.col("k"), k_max)).where("dist is not null").select("qid", "sid", "dist")


def fixed_query_grams(queries: DataFrame, q: int) -> DataFrame:
    """Query grams of one length with the query-only threshold."""
    cut = queries.select("qid", "k", F.length("q").alias("slen"), query_bound(F.length("q"), q, F.col("k")).alias("threshold"), fixed(F.col("q"), q).alias("grams"))
    return cut.select("qid", "k", "slen", "threshold", F.explode_outer("grams").alias("g")).select("qid", "k", "slen", "threshold", F.col("g.gram").alias("gram"), F.col("g.pos").alias("pos"))


def select_fixed(strings: DataFrame, postings: DataFrame, queries: DataFrame, q: int, merge: str = "count", k_max: int = 3) -> DataFrame:
    """Approximate selection with grams of one length; queries whose threshold isn't positive are scanned."""
    bound = query_bound(F.length("q"), q, F.col("k"))
    indexed, scanned = queries.where(bound > 0), queries.where(bound <= 0)
    found = MERGES[merge](fixed_query_grams(indexed, q), postings)
    return _verified(found, strings, indexed, k_max).unionByName(scan_select(strings, scanned, k_max))


def profile_queries(queries: DataFrame, index: GramIndex, bound: str = "dp") -> DataFrame:
    """Queries with their grams, loss vector and threshold."""
    cut = indexes.profiled(queries.select("qid", "q", "k"), "qid", "q", index.dictionary, index.k_max)
    return cut.select("qid", "q", "k", "grams", F.col(f"loss_{bound}").alias("loss")).withColumn("threshold", bounds.threshold(F.size("grams"), F.col("loss"), F.col("k")))


def query_grams(profiled: DataFrame) -> DataFrame:
    """One row a query gram, as the merges read them."""
    rows = profiled.select("qid", "k", F.length("q").alias("slen"), "threshold", F.explode("grams").alias("g"))
    return rows.select("qid", "k", "slen", "threshold", F.col("g.gram").alias("gram"), F.col("g.pos").alias("pos"))


def candidates(index: GramIndex, profiled: DataFrame, merge: str = "count", multiset: bool = False, length_filter: bool = True, near: bool = False) -> DataFrame:
    """(qid, sid, cnt) that reach the query's threshold, of fitting length unless told otherwise; with ``near`` only entries at nearly the same place count."""
    grams = query_grams(profiled.where("threshold > 0"))
    if merge == "count":
        return merges.count_merge(grams, index.postings, multiset=multiset, banded=length_filter, near=near)
    return MERGES[merge](grams, index.postings, index.lists, near=near)


def select(index: GramIndex, queries: DataFrame, bound: str = "dp", merge: str = "count", pair_bound: bool = True, multiset: bool = False, version: int | None = None) -> DataFrame:
    """(qid, sid, dist) for all strings within k of each query, exact for any dictionary.

    ``bound`` is "dp" or "topk"; ``pair_bound`` prunes with the string's own threshold before verification; ``version`` refuses lists of another dictionary. The queries are cut once, into
    a small table. A gram that no edit touches moves by k places at most, so counting looks at such entries only.
    """
    if version is not None and version != index.version:
        raise ValueError("queries and lists were cut with different dictionaries")
    profiled = staged(profile_queries(queries, index, bound), "queries")
    found = candidates(index, profiled, merge, multiset, near=not multiset)
    asked = profiled.select("qid", "q", "k", filters.char_bits(F.col("q")).alias("q_bits"), F.size("grams").alias("n1"), F.col("loss").alias("loss1"))
    facts = index.strings.select("sid", "bits", F.col("n_grams").alias("n2"), F.col(f"loss_{bound}").alias("loss2"), "s")
    known = found.join(asked, "qid").join(facts, "sid")
    if pair_bound:
        known = known.where(filters.pair_share_ok(F.col("cnt"), F.col("n1"), F.col("loss1"), F.col("n2"), F.col("loss2"), F.col("k")))
    near = known.where(filters.char_bits_ok(F.col("bits"), F.col("q_bits"), F.col("k")))
    answers = near.withColumn("dist", filters.within(F.col("q"), F.col("s"), F.col("k"), index.k_max)).where("dist is not null").select("qid", "sid", "dist")
    return answers.unionByName(scan_select(index.strings, profiled.where("threshold <= 0").select("qid", "q", "k"), index.k_max))


def join(left: DataFrame, right: GramIndex, k: int, bound: str = "dp") -> DataFrame:
    """(lid, rid, dist): all pairs of two collections within distance k.

    A left string queries with its rarest grams only: of n grams with threshold T every partner has one of the n-T+1 rarest, at nearly the same place, so frequent grams are never joined.
    Strings too short for a threshold are compared by a salted scan.
    """
    profiled = staged(profile_queries(left.select(F.col("sid").alias("qid"), F.col("s").alias("q"), F.lit(k).alias("k")), right, bound), "left")
    grams = query_grams(profiled.where("threshold > 0")).join(right.lists.select("gram", "n"), "gram", "left")
    total = F.count("*").over(Window.partitionBy("qid"))
    ranked = grams.withColumn("total", total).withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(F.coalesce("n", F.lit(0)), "gram", "pos")))
    rare = ranked.where(F.col("rank") <= F.col("total") - F.col("threshold") + 1).where("n is not null")
    asked = rare.select("qid", "gram", "pos", F.explode(F.sequence(F.greatest(F.col("slen") - k, F.lit(0)), F.col("slen") + k)).alias("len"))
    entries = right.postings.select("gram", "sid", F.col("slen").alias("len"), F.col("pos").alias("at"))
    pairs = asked.join(entries, ["gram", "len"]).where(F.abs(F.col("at") - F.col("pos")) <= k).select("qid", "sid").distinct()
    rest = profiled.where("threshold <= 0").select("qid", "q", "k")
    near = _verified(pairs, right.strings, profiled, max(k, right.k_max)).unionByName(scan_select(right.strings, rest, max(k, right.k_max), SCAN_SALTS))
    return near.select(F.col("qid").alias("lid"), F.col("sid").alias("rid"), "dist")


def suggest(index: GramIndex, queries: DataFrame, m: int = 3, k_max: int = 2, frequency: DataFrame | None = None) -> DataFrame:
    """(qid, rank, s, dist, freq): the m nearest strings by (distance, frequency, text), searching with k = 0, 1, .. only as far as queries lack answers."""
    rounds, open_queries = [], queries.select("qid", "q")
    for k in range(k_max + 1):
        found = staged(select(index, open_queries.withColumn("k", F.lit(k))), "round")  # a later round doesn't search again
        rounds.append(found)
        if k < k_max:
            full = found.groupBy("qid").count().where(F.col("count") >= m).select("qid")
            open_queries = open_queries.join(full, "qid", "left_anti")
    best = reduce(DataFrame.unionByName, rounds).groupBy("qid", "sid").agg(F.min("dist").alias("dist"))
    named = best.join(index.strings.select("sid", "s"), "sid")
    named = named.withColumn("freq", F.lit(1).cast("long")) if frequency is None else named.join(frequency.select("s", "freq"), "s", "left").fillna({"freq": 1})
    order = Window.partitionBy("qid").orderBy("dist", F.desc("freq"), "s", "sid")
    return named.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= m).select("qid", "rank", "s", "dist", "freq")
