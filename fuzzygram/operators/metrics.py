"""Cost and accuracy measures."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzygram.functions import adaptive
from fuzzygram.functions.dictionary import GramDictionary, TableDictionary
from fuzzygram.functions.vector import Batch, StringSet, code_points, window_hashes
from fuzzygram.operators import query
from fuzzygram.operators.cost import CostModel
from fuzzygram.operators.index import CLOSURE_QUERIES, GramIndex

#: Cells, and list entries, that are counted together.
CELLS = 1 << 22
#: Cells for each entry above which counts are made by sorting.
SPARSE = 8


def avg_query_time(index: GramIndex, queries: DataFrame, **options) -> float:
    """Seconds a query of a batch, answers counted on the executors."""
    n = queries.count()
    start = time.perf_counter()
    query.select(index, queries, **options).count()
    return (time.perf_counter() - start) / max(1, n)


def qps(seconds_per_query: float) -> float:
    """Queries a second."""
    return 1 / seconds_per_query if seconds_per_query else float("inf")


def avg_threshold(index: GramIndex, queries: DataFrame, bound: str = "dp") -> DataFrame:
    """(k, avg_threshold): mean share threshold."""
    return query.profile_queries(queries, index, bound).groupBy("k").agg(F.avg("threshold").alias("avg_threshold"))


def candidate_counts(index: GramIndex, queries: DataFrame, bound: str = "dp") -> DataFrame:
    """(qid, k, threshold, candidates): a query without a positive threshold has the whole collection as candidates."""
    profiled = query.profile_queries(queries, index, bound)
    found = query.candidates(index, profiled).groupBy("qid").agg(F.count("*").alias("n"))
    total = index.strings.count()
    return profiled.join(found, "qid", "left").select("qid", "k", "threshold", F.when(F.col("threshold") <= 0, F.lit(total)).otherwise(F.coalesce("n", F.lit(0))).alias("candidates"))


def false_positives(index: GramIndex, queries: DataFrame, bound: str = "dp") -> DataFrame:
    """(qid, candidates, answers, false_positives)."""
    answers = query.select(index, queries, bound).groupBy("qid").agg(F.count("*").alias("answers"))
    both = candidate_counts(index, queries, bound).join(answers, "qid", "left").fillna(0, ["answers"])
    return both.select("qid", "candidates", "answers", (F.col("candidates") - F.col("answers")).alias("false_positives"))


def list_cost(index: GramIndex, queries: DataFrame, bound: str = "dp") -> DataFrame:
    """(qid, entries, lists, merge_cost): total length of a query's lists, their number, and entries times the log of it."""
    grams = query.query_grams(query.profile_queries(queries, index, bound).where("threshold > 0")).join(index.lists.select("gram", "n"), "gram", "left").fillna(0, ["n"])
    summed = grams.groupBy("qid").agg(F.sum("n").alias("entries"), F.count("*").alias("lists"))
    return summed.withColumn("merge_cost", F.col("entries") * F.log2(F.greatest("lists", F.lit(2))))


class Shares:
    """What batches of strings share with a workload, counted in arrays: candidates of each query, and entries of each query gram's list.

    Queries are (grams, threshold, length, k) with positive thresholds. Their grams are kept by the lengths of strings that they ask for, so a string's gram meets only queries of a fitting length.
    """

    def __init__(self, queries: list[tuple[list[str], int, int, int]]):
        self.least = np.array([t for _, t, _, _ in queries], np.int64)
        grams = [g for own, _, _, _ in queries for g in own]
        owner = np.repeat(np.arange(len(queries)), [len(own) for own, _, _, _ in queries])
        self.known = StringSet(set(grams))
        sizes = {n: len(h) for n, (h, _) in self.known.by_length.items()}
        self.base = dict(zip(sizes, np.cumsum([0, *sizes.values()]).tolist(), strict=False))
        codes, offsets = code_points(grams)
        self.asked = self._numbers(codes, window_hashes(codes), offsets[:-1], np.diff(offsets))
        self.entries = np.zeros(sum(sizes.values()), np.int64)
        self.candidates = np.zeros(len(queries), np.int64)
        self.strings = 0
        low = np.array([max(0, n - k) for _, _, n, k in queries], np.int64)[owner]
        wide = np.array([n + k for _, _, n, k in queries], np.int64)[owner] - low + 1
        self.span = int((low + wide).max(initial=1))
        length = np.repeat(low - np.cumsum(wide) + wide, wide) + np.arange(wide.sum())
        key = np.repeat(self.asked, wide) * self.span + length
        order = np.argsort(key, kind="stable")
        self.owner = np.repeat(owner, wide)[order]
        self.keys, self.first = np.unique(key[order], return_index=True)
        self.many = np.diff(np.append(self.first, len(key)))

    def _numbers(self, codes: np.ndarray, hashed, at: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Numbers of the query grams at these places, -1 for other grams."""
        out = np.full(len(at), -1)
        for n, base in self.base.items():
            own = np.flatnonzero(sizes == n)
            spot = self.known.spots(codes, hashed, at[own], n)
            out[own] = np.where(spot < 0, -1, base + spot)
        return out

    def add(self, batch: Batch) -> None:
        """Count a batch of strings."""
        self.strings += len(batch.strings)
        if not len(self.keys):
            return
        starts, sizes = batch.grams
        number = self._numbers(batch.codes, batch.hashed, starts, sizes)
        owner, number = batch.owner[starts[number >= 0]], number[number >= 0]
        self.entries += np.bincount(number, minlength=len(self.entries))
        length = batch.length[owner]
        owner, key = owner[length < self.span], (number * self.span + length)[length < self.span]
        spot = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        met = self.keys[spot] == key
        owner, spot = owner[met], spot[met]
        rows, width = max(1, CELLS // len(self.least)), len(self.least)
        for a in range(0, len(batch.strings), rows):  # owners ascend
            some = slice(*np.searchsorted(owner, [a, a + rows]))
            own, at, times = owner[some] - a, self.first[spot[some]], self.many[spot[some]]
            end = np.cumsum(times)
            n_cells = min(rows, len(batch.strings) - a) * width
            if len(end) and SPARSE * end[-1] < n_cells:  # few cells are met: those alone are counted
                key, n = np.unique(np.repeat(own * width, times) + self.owner[np.repeat(at - end + times, times) + np.arange(end[-1])], return_counts=True)
                self.candidates += np.bincount(key[n >= self.least[key % width]] % width, minlength=width)
                continue
            cells = np.zeros(n_cells, np.int64)
            for b in range(0, int(end[-1]) if len(end) else 0, CELLS):
                x, y = np.searchsorted(end, [b, b + CELLS], side="right")
                part = slice(x, y + 1)  # what reaches into the piece, cut at its ends
                begin = end[part] - times[part]
                head, tail = np.maximum(begin, b), np.minimum(end[part], b + CELLS)
                n = np.maximum(tail - head, 0)
                place = np.repeat(at[part] + head - begin - np.cumsum(n) + n, n) + np.arange(n.sum())
                cells += np.bincount(np.repeat(own[part] * width, n) + self.owner[place], minlength=len(cells))
            self.candidates += (cells.reshape(-1, width) >= self.least).sum(axis=0)


COSTS = "qid long, k int, threshold int, candidates long, entries long, lists long, merge_cost double"


def workload_cost(index: GramIndex, queries: DataFrame, bound: str = "dp") -> DataFrame:
    """(qid, k, threshold, candidates, entries, lists, merge_cost): ``candidate_counts`` with ``list_cost``, null where a threshold isn't positive."""
    return workload_costs(index, [queries], bound)[0]


def workload_costs(index: GramIndex, workloads: list[DataFrame], bound: str = "dp") -> list[DataFrame]:
    """The same of several workloads.

    One narrow pass cuts the strings and counts what they share with the workloads, which travel in the closure; only sums are shuffled. Larger workloads and dictionaries are joined.
    """
    table = isinstance(index.dictionary, TableDictionary)
    profiled = [query.profile_queries(queries, index, bound).select("qid", "q", "k", "threshold", "grams.gram") for queries in workloads]
    asked = [] if table else [own.limit(CLOSURE_QUERIES + 1).collect() for own in profiled]
    if table or sum(map(len, asked)) > CLOSURE_QUERIES:
        both = [candidate_counts(index, queries, bound).join(list_cost(index, queries, bound), "qid", "left") for queries in workloads]
        return [own.select("qid", "k", "threshold", "candidates", "entries", "lists", "merge_cost") for own in both]
    indexed = [[r for r in own if r.threshold > 0] for own in asked]
    plans, dictionary = [[(list(r.gram), r.threshold, len(r.q), r.k) for r in own] for own in indexed], index.dictionary

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shares = [Shares(own) for own in plans]
        for rows in batches:
            texts = rows.column(0).to_pylist()
            for a in range(0, len(texts), adaptive.TOGETHER):
                batch = Batch(texts[a : a + adaptive.TOGETHER], dictionary)
                for own in shares:
                    own.add(batch)
        for w, own in enumerate(shares):
            for kind, values in enumerate((np.array([own.strings]), own.candidates, own.entries)):
                some = np.flatnonzero(values)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), w, np.int32)), pa.array(np.full(len(some), kind, np.int32)), pa.array(some), pa.array(values[some])], names=["w", "kind", "at", "n"])

    found = index.strings.select("s").mapInArrow(run, "w int, kind int, at long, n long").groupBy("w", "kind", "at").agg(F.sum("n").alias("n")).collect()
    sums, out = {(r.w, r.kind, r["at"]): r.n for r in found}, []
    for w, own in enumerate(asked):
        numbers = iter(Shares(plans[w]).asked.tolist())
        rows = [(r.qid, r.k, r.threshold, sums.get((w, 0, 0), 0), None, None, None) for r in own if r.threshold <= 0]
        for i, r in enumerate(indexed[w]):
            entries = sum(sums.get((w, 2, next(numbers)), 0) for _ in r.gram)
            rows.append((r.qid, r.k, r.threshold, sums.get((w, 1, i), 0), entries, len(r.gram), entries * math.log2(max(len(r.gram), 2))))
        out.append(index.strings.sparkSession.createDataFrame(rows, COSTS))
    return out


def query_cost(index: GramIndex, queries: DataFrame, model: CostModel | None = None, bound: str = "dp") -> float:
    """Deterministic cost of a workload: merge cost and candidates, weighted."""
    model = model or CostModel()
    merged, candidates = workload_cost(index, queries, bound).agg(F.sum("merge_cost"), F.sum("candidates")).first()
    return model.alpha * (merged or 0.0) + model.beta * (candidates or 0)


def decision_accuracy(estimated: pd.DataFrame, brute: pd.DataFrame) -> float:
    """Share of grams judged alike by two traces, in percent."""
    both = estimated[["g", "accepted"]].merge(brute[["g", "accepted"]], on="g")
    return 100.0 * float((both.accepted_x == both.accepted_y).mean()) if len(both) else 100.0


def decision_agreement(estimated: DataFrame, brute: DataFrame) -> float:
    """The same of two traces that stay tables."""
    both = estimated.select("g", "accepted").join(brute.select("g", F.col("accepted").alias("judged")), "g")
    alike = both.agg(F.avg((F.col("accepted") == F.col("judged")).cast("int"))).first()[0]
    return 100.0 if alike is None else 100.0 * alike


def index_size(index: GramIndex) -> DataFrame:
    """(lists, entries, longest)."""
    return index.lists.agg(F.count("*").alias("lists"), F.sum("n").alias("entries"), F.max("n").alias("longest"))


def dict_profile(dictionary: GramDictionary) -> dict[int, int]:
    """Listed grams by length."""
    out: dict[int, int] = {}
    for g in dictionary.grams:
        out[len(g)] = out.get(len(g), 0) + 1
    return dict(sorted(out.items()))


def gram_profile(strings: DataFrame, lengths, approx: bool = False, error: float = 0.02) -> DataFrame:
    """(len, grams): distinct substrings of a collection by length, exact or estimated: what a dictionary of that length would hold at most."""
    each = strings.select(F.explode(F.array(*map(F.lit, lengths))).alias("len"), "s").where(F.length("s") >= F.col("len"))
    cut = each.select("len", F.explode(F.transform(F.sequence(F.lit(1), F.length("s") - F.col("len") + 1), lambda i: F.substring("s", i, F.col("len")))).alias("gram"))
    return cut.groupBy("len").agg((F.approx_count_distinct("gram", error) if approx else F.countDistinct("gram")).alias("grams"))


def recall(index: GramIndex, queries: DataFrame, **options) -> DataFrame:
    """(qid, sid, dist) that a scan finds and the index doesn't; must be empty."""
    return query.scan_select(index.strings, queries, index.k_max).exceptAll(query.select(index, queries, **options))


def loss_slack(strings: DataFrame, edits: DataFrame, dictionary: GramDictionary, k_max: int = 3) -> DataFrame:
    """(qid, lost, loss): grams that edited strings really lost, next to the bound; ``edits`` is (qid, q, k, source_sid)."""
    pairs = edits.join(strings.select(F.col("sid").alias("source_sid"), "s"), "source_sid")
    cut = pairs.select("qid", "k", adaptive.profile(F.col("s"), dictionary, k_max).alias("p"), adaptive.decompose(F.col("q"), dictionary).alias("after"))
    names = cut.select("qid", F.element_at("p.loss_dp", F.col("k") + 1).alias("loss"), F.transform("p.grams", lambda g: g["gram"]).alias("had"), F.transform("after", lambda g: g["gram"]).alias("has"))
    times = lambda column, gram: F.size(F.filter(column, lambda x: x == gram))
    gone = F.aggregate(F.array_distinct("had"), F.lit(0), lambda n, g: n + F.greatest(F.lit(0), times("had", g) - times("has", g)))
    return names.select("qid", gone.alias("lost"), "loss")


def latency_summary(times: DataFrame, value: str = "value") -> DataFrame:
    """Mean, deviation and percentiles of a measured column by experiment, method and k (all groupings)."""
    return times.cube("experiment", "method", "k").agg(F.avg(value).alias("mean"), F.stddev(value).alias("deviation"), F.percentile_approx(value, 0.5).alias("p50"), F.percentile_approx(value, 0.95).alias("p95"), F.count("*").alias("n"))
