"""Ids that occur often enough on a query's lists.

Query grams are (qid, gram, pos, k, slen, threshold), postings (gram, sid, pos, slen), lists (gram, n, most). ``count_merge`` is one join and one aggregate with partial counts on the
map side. Lists are joined by gram and length: a query gram asks for the 2k + 1 lengths that an answer may have, so entries of other lengths are never produced.

The others reproduce list-merging algorithms; what must see sorted lists runs in tasks of one query and one range of ids, and a query has as many ranges as its lists' entries need, so
no group grows with the collection. All return (qid, sid, cnt) and equal each other.

``banded=False`` drops the length filter, ``near=True`` counts only entries whose place differs by k at most (an edit moves a gram by one place).
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from fuzzygram.session import staged

#: Entries that a task of the list-based merges sees at once, about.
ENTRIES = 100_000


def _hits(query_grams: DataFrame, postings: DataFrame, banded: bool = True, near: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """(qid, sid, threshold, ..): list entries that fit each query gram."""
    p = postings.select("gram", "sid", F.col("slen").alias("len"), F.col("pos").alias("at"))
    q = query_grams.select("qid", "gram", "pos", "k", "slen", "threshold", *keep)
    if banded:
        q = q.withColumn("len", F.explode(F.sequence(F.greatest(F.col("slen") - F.col("k"), F.lit(0)), F.col("slen") + F.col("k"))))
    return _near(q.join(p, ["gram", "len"] if banded else "gram"), near).select("qid", "sid", "threshold", *keep)


def _placed(postings: DataFrame) -> DataFrame:
    return postings.select("gram", "sid", F.col("pos").alias("at"))


def _near(met: DataFrame, near: bool) -> DataFrame:
    """Entries at nearly the place of the query gram, if asked for."""
    return met.where(F.abs(F.col("at") - F.col("pos")) <= F.col("k")) if near else met


def count_merge(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, multiset: bool = False, banded: bool = True, near: bool = False) -> DataFrame:
    """Count entries by (query, id); with ``multiset`` a gram counts as often as it occurs on the rarer side, which is tighter and still sound."""
    if multiset:
        q = query_grams.groupBy("qid", "gram", "k", "slen", "threshold").agg(F.count("*").alias("m")).withColumn("len", F.explode(F.sequence(F.greatest(F.col("slen") - F.col("k"), F.lit(0)), F.col("slen") + F.col("k"))))
        p = postings.groupBy("gram", "sid", F.col("slen").alias("len")).agg(F.count("*").alias("n"))
        counted = q.join(p, ["gram", "len"]).groupBy("qid", "sid").agg(F.sum(F.least("m", "n")).alias("cnt"), F.max("threshold").alias("threshold"))
    else:
        counted = _hits(query_grams, postings, banded, near).groupBy("qid", "sid").agg(F.count("*").alias("cnt"), F.max("threshold").alias("threshold"))
    return counted.where("cnt >= threshold").select("qid", "sid", "cnt")


def _sizes(postings: DataFrame, lists: DataFrame | None) -> DataFrame:
    from fuzzygram.operators.index import list_sizes

    return list_sizes(postings) if lists is None else lists


def _by_range(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None, merge, near: bool = False) -> DataFrame:
    numbered = query_grams.withColumn("list", F.row_number().over(Window.partitionBy("qid").orderBy("pos", "gram")))
    hits = staged(_hits(numbered, postings, near=near, keep=("list",)), "hits")
    ranges = hits.groupBy("qid").agg(F.ceil(F.count("*") / ENTRIES).cast("int").alias("ranges"))  # of what fits, which is far less than the lists
    dealt = hits.join(ranges, "qid").select("qid", "sid", "list", "threshold", F.pmod(F.xxhash64("sid"), F.col("ranges")).alias("range"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        lists = [np.sort(g.to_numpy()) for _, g in pdf.groupby("list")["sid"]]
        found = merge(lists, int(pdf.threshold.iloc[0]))
        return pd.DataFrame({"qid": np.repeat(pdf.qid.iloc[0], len(found)), "sid": [s for s, _ in found], "cnt": [c for _, c in found]}).astype({"qid": "int64", "sid": "int64", "cnt": "int64"})

    return dealt.groupBy("qid", "range").applyInPandas(run, "qid long, sid long, cnt long")


def heap_lists(lists: list[np.ndarray], least: int) -> list[tuple[int, int]]:
    """Pop the smallest id from a heap of list fronts and count its run."""
    heads = [(int(x[0]), i, 0) for i, x in enumerate(lists) if len(x)]
    heapq.heapify(heads)
    out = []
    while heads:
        sid, cnt = heads[0][0], 0
        while heads and heads[0][0] == sid:
            _, i, at = heads[0]
            cnt += 1
            if at + 1 < len(lists[i]):
                heapq.heapreplace(heads, (int(lists[i][at + 1]), i, at + 1))
            else:
                heapq.heappop(heads)
        if cnt >= least:
            out.append((sid, cnt))
    return out


def skip_lists(lists: list[np.ndarray], least: int) -> list[tuple[int, int]]:
    """As the heap merge, but when an id is too rare, fronts that can't matter jump to the next front that can."""
    at = [0] * len(lists)
    live = [i for i, x in enumerate(lists) if len(x)]
    out = []
    # Entries of one id may repeat within a list, so a list stands for as many fronts as its most frequent id has entries.
    repeats = [int(np.diff(np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1], [True]]))).max()) if len(x) else 0 for x in lists]
    while live:
        live.sort(key=lambda i: lists[i][at[i]])
        sid = int(lists[live[0]][at[live[0]]])
        cnt, ends = 0, {}
        for i in live:
            if lists[i][at[i]] != sid:
                break
            ends[i] = int(np.searchsorted(lists[i], sid, side="right"))
            cnt += ends[i] - at[i]
        if cnt >= least:
            out.append((sid, cnt))
        for i, end in ends.items():
            at[i] = end
        live = [i for i in live if at[i] < len(lists[i])]
        most = max((repeats[i] for i in live), default=1)
        need = -(-least // most)  # lists that must hold an id
        if len(live) < need:
            break
        if need > 1:
            fronts = sorted(int(lists[i][at[i]]) for i in live)
            floor = fronts[need - 1]
            for i in live:
                if lists[i][at[i]] < floor:
                    at[i] = int(np.searchsorted(lists[i], floor, side="left"))
            live = [i for i in live if at[i] < len(lists[i])]
    return out


def scan_lists(lists: list[np.ndarray], least: int) -> list[tuple[int, int]]:
    """Count all entries in one array."""
    ids, counts = np.unique(np.concatenate(lists), return_counts=True)
    return [(int(s), int(c)) for s, c in zip(ids, counts, strict=True) if c >= least]


def heap_merge(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, near: bool = False) -> DataFrame:
    return _by_range(query_grams, postings, lists, heap_lists, near)


def skip_merge(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, near: bool = False) -> DataFrame:
    return _by_range(query_grams, postings, lists, skip_lists, near)


def scan_count(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, near: bool = False) -> DataFrame:
    return _by_range(query_grams, postings, lists, scan_lists, near)


def _parted(query_grams: DataFrame, lists: DataFrame, aside) -> DataFrame:
    """Query grams with ``long`` (set aside) and ``held``: what the lists set aside may add to a count. ``aside`` makes the number of lists from (threshold, longest list)."""
    own = Window.partitionBy("qid")
    sized = query_grams.join(lists.select("gram", "n", "most"), "gram", "left").fillna(0, ["n", "most"])
    order = own.orderBy(F.desc("n"), "gram", "pos")
    # A gram that occurs twice in a query is two entries of one list: what is set aside is counted by entries with their largest multiplicity in a string.
    ranked = sized.withColumn("longest", F.max("n").over(own)).withColumn("rank", F.row_number().over(order)).withColumn("spent", F.sum("most").over(order))
    marked = ranked.withColumn("long", (F.col("rank") <= F.greatest(F.lit(0), aside(F.col("threshold"), F.col("longest")))) & (F.col("spent") <= F.col("threshold") - 1))
    return marked.withColumn("held", F.max(F.when(F.col("long"), F.col("spent")).otherwise(0)).over(own))


def split_merge(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, long_lists: str | int = "auto", mu: float = 0.01, near: bool = False) -> DataFrame:
    """Set a query's longest lists aside, count on the others with a lower threshold, and look the survivors up on the long ones.

    A query sets aside T-1 lists at most ("max"), fewer by the usual rule of thumb T / (mu log2(longest) + 1) ("auto"), or a given number. Long lists
    never travel whole: the survivors join them on (gram, id).
    """
    if long_lists == "max":
        aside = lambda t, _: t - 1
    elif long_lists == "auto":
        aside = lambda t, longest: F.least(t - 1, F.floor(t / (mu * F.log2(F.greatest(longest, F.lit(2))) + 1)))
    else:
        aside = lambda t, _: F.least(t - 1, F.lit(int(long_lists)))
    marked = _parted(query_grams, _sizes(postings, lists), aside)
    short = _hits(marked.where("not long").withColumn("low", F.col("threshold") - F.col("held")), postings, near=near, keep=("low",))
    survivors = short.groupBy("qid", "sid").agg(F.count("*").alias("cnt"), F.max("low").alias("low"), F.max("threshold").alias("threshold")).where("cnt >= low")
    probes = marked.where("long").select("qid", "gram", "pos", "k").join(survivors.select("qid", "sid"), "qid")
    probed = _near(probes.join(_placed(postings), ["gram", "sid"]), near).groupBy("qid", "sid").agg(F.count("*").alias("more"))
    total = survivors.join(probed, ["qid", "sid"], "left")
    return total.withColumn("cnt", F.col("cnt") + F.coalesce("more", F.lit(0))).where("cnt >= threshold").select("qid", "sid", "cnt")


def prefix_merge(query_grams: DataFrame, postings: DataFrame, lists: DataFrame | None = None, near: bool = False) -> DataFrame:
    """Candidates from each query's shortest lists alone (its prefix: any answer is on one of them, as the others can't add up to the threshold), each counted once on the candidate's own entries."""
    marked = _parted(query_grams, _sizes(postings, lists), lambda t, _: t - 1)
    named = _hits(marked.where("not long"), postings, near=near).select("qid", "sid", "threshold").distinct()
    own = named.join(_placed(postings), "sid")  # by id: the candidates' postings, not the queries' lists
    counted = _near(own.join(query_grams.select("qid", "gram", "pos", "k"), ["qid", "gram"]), near).groupBy("qid", "sid").agg(F.count("*").alias("cnt"), F.max("threshold").alias("threshold"))
    return counted.where("cnt >= threshold").select("qid", "sid", "cnt")
