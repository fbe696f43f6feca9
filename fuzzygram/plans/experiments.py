"""The experiment workloads on the given tables. Every function returns rows of ``schemas.RESULTS``.

Beside wall time each run reports deterministic measures: thresholds, candidates, list entries, weighted cost, so that orderings can be compared between machines.
Sample ratios are raised where a sample would keep less than ``LEAST_SAMPLE`` strings; the second workload grows with the tables.
"""

from __future__ import annotations

import time
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.operators import builder, freq_builder, index, metrics, query
from fuzzygram.schemas import RESULTS
from fuzzygram.session import staged
from fuzzygram.sources import collections as c
from fuzzygram.sources import workload

THREE = ("names", "titles_synth", "sentences")
LEAST_SAMPLE = 500
Q_MIN = {"names": 3, "titles_synth": 3, "sentences": 4}


def second_workload(spark: SparkSession, sf: str) -> int:
    """Queries of the second workload: 1 000, 200 or 50 by the size of the tables."""
    n = spark.read.parquet(f"{sf}/documents.parquet").count()
    return 1000 if n >= 10_000 else 200 if n >= 1_000 else 50


class Lab:
    """A collection with its two disjoint workloads and shared dictionaries."""

    def __init__(self, spark: SparkSession, sf: str, collection: str = "names", w2: int | None = None, w1: int = 100, share: int = 100, copies: int = 0):
        self.spark, self.collection = spark, collection
        own = c.kept(spark, sf, collection)
        if share < 100:
            own = staged(own.where(F.pmod(F.xxhash64("sid"), F.lit(100)) < share), "share")  # a share of the collection is what the experiment varies
        if copies:
            own = staged(workload.enlarge(own, copies), "enlarged")
        self.strings, self.n = own, own.count()
        self.asked = w2 or second_workload(spark, sf)
        # Both workloads come from one: a quarter is for measuring, the rest for building.
        both = workload.split(staged(workload.make(own, 5 * max(self.asked, 100), seed=21), "workload"))
        self.w2 = staged(workload.take(both.where("split = 'W2'").drop("split"), self.asked), "w2")
        self.pool = staged(both.where("split = 'W1'").drop("split"), "w1")
        self.w1 = workload.take(self.pool, w1)
        self.q_min = Q_MIN.get(collection, 3)

    def row(self, experiment: str, method: str, metric: str, value: float, k: int | None = None, ratio: float | None = None, w1: int | None = None, q_min: int | None = None) -> tuple:
        return experiment, self.collection, self.n, ratio, w1, q_min or self.q_min, k, method, metric, float(value)

    def ratios(self, asked: Iterable[float]) -> list[float]:
        """The asked ratios, multiplied so that the least one keeps ``LEAST_SAMPLE`` strings; 1 at most."""
        asked = list(asked)
        by = max(1.0, LEAST_SAMPLE / max(1, self.n) / min(asked))
        return sorted({min(1.0, round(by * x, 6)) for x in asked})

    def build(self, ratio: float = 0.2, w1: int | None = None, q_min: int | None = None, **options) -> builder.BuildResult:
        asked = self.w1 if w1 is None else workload.take(self.pool, w1)
        return builder.build(self.strings, asked, q_min or self.q_min, ratio, **options)

    def frequent(self, threshold: int | None = None, q_min: int | None = None, q_max: int | None = None, order: str = "long") -> GramDictionary:
        low = q_min or self.q_min
        return freq_builder.build(self.strings, low, q_max or low + 2, threshold or max(10, self.n // 140), order)

    def fixed_k(self, k: int) -> DataFrame:
        """Queries of one k, as many as the second workload has."""
        return staged(workload.make(self.strings, self.asked, seed=31, k_fixed=k), "asked")

    def indexed(self, dictionary: GramDictionary, *workloads: DataFrame) -> index.GramIndex:
        """An index that answers these workloads, kept for several measurements: sizes of all lists, and of the lists what the workloads read."""
        return index.build_asked(self.strings, dictionary, reduce(DataFrame.union, [w.select("q", "k") for w in workloads]))

    def measures(self, experiment: str, method: str, made: index.GramIndex | GramDictionary, bound: str = "dp", merge: str = "split", queries: DataFrame | None = None, **where) -> list[tuple]:
        """Time, candidates, entries, cost and answers of the second workload, or of the given queries, by the split merge."""
        return self.measures_each(experiment, method, made, [(self.w2 if queries is None else queries, where)], bound, merge)

    def measures_each(self, experiment: str, method: str, made: index.GramIndex | GramDictionary, workloads: list[tuple[DataFrame, dict]], bound: str = "dp", merge: str = "split") -> list[tuple]:
        """The same of several workloads, each with what its rows say besides; the strings are cut once for all costs."""
        asked = [queries for queries, _ in workloads]
        own = made if isinstance(made, index.GramIndex) else self.indexed(made, *asked)
        entries, out = metrics.index_size(own).first().entries, []
        for (queries, where), per in zip(workloads, metrics.workload_costs(own, asked, bound), strict=True):
            ms = 1000 * metrics.avg_query_time(own, queries, bound=bound, merge=merge)
            found = per.agg(F.avg("candidates"), F.avg(F.when(F.col("threshold") > 0, F.col("candidates"))), F.avg("threshold"), F.avg("entries"), F.sum("merge_cost"), F.sum("candidates")).first()
            values = {"ms": ms, "candidates": found[0], "indexed_candidates": found[1] or 0.0, "threshold": found[2], "entries": found[3] or 0.0, "cost": (found[4] or 0.0) + found[5], "index_entries": entries}
            out += [self.row(experiment, method, m, v, **where) for m, v in values.items()]
        if own is not made:
            own.dropped()
        return out

    def done(self, rows: Iterable[tuple]) -> DataFrame:
        return self.spark.createDataFrame(list(rows), RESULTS)


def toy_examples(spark: SparkSession, sf: str = "") -> DataFrame:
    """The worked examples: candidates and thresholds of two queries under three dictionaries."""
    lab_rows = []
    strings = c.toy(spark)
    for name, extra in (("two", []), ("ing", ["ing"]), ("ing_bin", ["ing", "bin"])):
        made = index.build(strings, GramDictionary(2, extra))
        for q in ("bingon", "bitting"):
            asked = spark.createDataFrame([(1, q, 1)], "qid long, q string, k int")
            lab_rows.append(("X0", q, 6, None, None, 2, 1, name, "threshold", float(query.profile_queries(asked, made).first().threshold)))
            lab_rows += [("X0", q, 6, None, None, 2, 1, name, "candidate", float(r.sid)) for r in query.candidates(made, query.profile_queries(asked, made), length_filter=False).collect()]
            lab_rows += [("X0", q, 6, None, None, 2, 1, name, "answer", float(r.sid)) for r in query.select(made, asked).collect()]
    return spark.createDataFrame(lab_rows, RESULTS)


def bound_tightness(spark, sf, collection: str = "names", ks: Iterable[int] = (1, 2, 3, 4, 5)) -> DataFrame:
    """Mean threshold by k for both bounds."""
    lab = Lab(spark, sf, collection)
    dictionary, rows = lab.frequent(), []
    made = index.build(lab.strings, dictionary, max(ks))
    for k in ks:
        asked = lab.fixed_k(k)
        rows += [lab.row("bound_tightness", bound, "threshold", metrics.avg_threshold(made, asked, bound).first().avg_threshold, k=k) for bound in ("topk", "dp")]
    return lab.done(rows)


def _times(lab: Lab, experiment: str, ks: Iterable[int]) -> list[tuple]:
    asked = [(lab.fixed_k(k), {"k": k}) for k in ks]
    made = lab.indexed(lab.frequent(), *(queries for queries, _ in asked))
    out = [lab.measures_each(experiment, bound, made, asked, bound) for bound in ("topk", "dp")]
    n = len(out[0]) // len(asked)
    return [r for at in range(0, len(out[0]), n) for own in out for r in own[at : at + n]]


def time_vs_size(spark, sf, collection: str = "names", shares: Iterable[int] = (20, 40, 60, 80, 100), ks: Iterable[int] = (1, 2, 3)) -> DataFrame:
    """Query time and candidates by collection size, both bounds."""
    labs = [Lab(spark, sf, collection, share=share) for share in shares]
    return labs[-1].done([r for lab in labs for r in _times(lab, "time_vs_size", ks)])


def time_vs_enlarged(spark, sf, collection: str = "names", copies: Iterable[int] = (1, 3), ks: Iterable[int] = (2,)) -> DataFrame:
    """The same for a collection enlarged by edited copies."""
    labs = [Lab(spark, sf, collection, copies=n) for n in copies]
    return labs[-1].done([r for lab in labs for r in _times(lab, "time_vs_enlarged", ks)])


def _together(calls: list, most: int = 6) -> list:
    """Results of several builds, each a task of its own, that run side by side; not for builds whose time is measured."""
    with ThreadPoolExecutor(most) as pool:
        return [f.result() for f in [pool.submit(call) for call in calls]]


def _accuracy(lab: Lab, experiment: str, settings: list[tuple[float, int]]) -> DataFrame:
    """Decisions of the estimate for (ratio, queries) against brute force with the largest of both."""
    judged = max(r for r, _ in settings), max(w for _, w in settings)
    # The traces have a row for each tried gram, so they stay tables.
    judge, *estimated = _together([lambda: lab.build(*judged, evaluator="brute").table, *(lambda s=s: lab.build(*s).table for s in settings)])
    rows = []
    for (ratio, w1), trace in zip(settings, estimated, strict=True):
        rows += [lab.row(experiment, "estimate", "accuracy_pct", metrics.decision_agreement(trace, judge), ratio=ratio, w1=w1), lab.row(experiment, "estimate", "evaluated", trace.count(), ratio=ratio, w1=w1)]
    return lab.done(rows)


def accuracy_vs_sample(spark, sf, collection: str = "names", ratios: Iterable[float] = (0.02, 0.05, 0.1, 0.2)) -> DataFrame:
    """Share of decisions that agree with brute force, by sample ratio."""
    lab = Lab(spark, sf, collection)
    return _accuracy(lab, "accuracy_vs_sample", [(ratio, 100) for ratio in lab.ratios(ratios)])


def accuracy_vs_workload(spark, sf, collection: str = "names", sizes: Iterable[int] = (50, 100, 200, 400)) -> DataFrame:
    """The same by workload size."""
    lab = Lab(spark, sf, collection)
    return _accuracy(lab, "accuracy_vs_workload", [(lab.ratios([0.1])[0], w1) for w1 in sizes])


def brute_trace(spark, sf, collection: str = "names") -> DataFrame:
    """Every decision by running the workload with and without the gram."""
    lab = Lab(spark, sf, collection, w1=50)
    return lab.build(lab.ratios([0.05])[0], evaluator="brute").trace_df(spark)


def quality_vs_sample(spark, sf, collection: str = "names", ratios: Iterable[float] = (0.02, 0.1, 0.3)) -> DataFrame:
    """Query measures by sample ratio."""
    lab = Lab(spark, sf, collection)
    asked = lab.ratios(ratios)
    built = _together([lambda ratio=ratio: lab.build(ratio).dictionary for ratio in asked])
    return lab.done([r for ratio, d in zip(asked, built, strict=True) for r in lab.measures("quality_vs_sample", "cost_guided", d, ratio=ratio)])


def quality_vs_workload(spark, sf, collection: str = "names", sizes: Iterable[int] = (50, 100, 200)) -> DataFrame:
    """Query measures by workload size."""
    lab = Lab(spark, sf, collection)
    asked = list(sizes)
    built = _together([lambda w1=w1: lab.build(lab.ratios([0.1])[0], w1).dictionary for w1 in asked])
    return lab.done([r for w1, d in zip(asked, built, strict=True) for r in lab.measures("quality_vs_workload", "cost_guided", d, w1=w1)])


def _build_times(lab: Lab, experiment: str, ratio: float, w1: int) -> list[tuple]:
    built = lab.build(ratio, w1)
    return [lab.row(experiment, "cost_guided", m, v, ratio=ratio, w1=w1) for m, v in (("seconds", built.seconds), ("evaluated", built.table.count()), ("grams", len(built.dictionary)))]


def build_vs_sample(spark, sf, collection: str = "names", ratios: Iterable[float] = (0.05, 0.1, 0.2, 0.4)) -> DataFrame:
    """Construction time by sample ratio."""
    lab = Lab(spark, sf, collection)
    return lab.done([r for ratio in lab.ratios(ratios) for r in _build_times(lab, "build_vs_sample", ratio, 100)])


def build_vs_workload(spark, sf, collection: str = "names", sizes: Iterable[int] = (50, 100, 200, 400)) -> DataFrame:
    """Construction time by workload size."""
    lab = Lab(spark, sf, collection)
    return lab.done([r for w1 in sizes for r in _build_times(lab, "build_vs_workload", lab.ratios([0.1])[0], w1)])


def _q_min_costs(lab: Lab, experiment: str, ratio: float, w1: int, candidates: Iterable[int]) -> list[tuple]:
    best, costs = builder.choose_q_min(lab.strings, workload.take(lab.pool, w1), lab.w2, candidates, ratio)
    return [lab.row(experiment, "cost_guided", "cost", v, ratio=ratio, w1=w1, q_min=q) for q, v in costs.items()] + [lab.row(experiment, "cost_guided", "best_q_min", best, ratio=ratio, w1=w1)]


def q_min_vs_sample(spark, sf, collection: str = "sentences", candidates: Iterable[int] = tuple(range(2, 9)), ratios: Iterable[float] = (0.05, 0.1)) -> DataFrame:
    """Cost of the second workload by q_min, for several sample ratios."""
    lab = Lab(spark, sf, collection)
    return lab.done([r for ratio in lab.ratios(ratios) for r in _q_min_costs(lab, "q_min_vs_sample", ratio, 100, candidates)])


def q_min_vs_workload(spark, sf, collection: str = "sentences", candidates: Iterable[int] = tuple(range(2, 9)), sizes: Iterable[int] = (50, 100)) -> DataFrame:
    """The same for several workload sizes."""
    lab = Lab(spark, sf, collection)
    return lab.done([r for w1 in sizes for r in _q_min_costs(lab, "q_min_vs_workload", lab.ratios([0.05])[0], w1, candidates)])


def auto_q_min(spark, sf, collections: Iterable[str] = THREE) -> DataFrame:
    """The q_min that is cheapest for each collection."""
    rows = []
    for name in collections:
        lab = Lab(spark, sf, name)
        rows += _q_min_costs(lab, "auto_q_min", lab.ratios([0.05])[0], 60, tuple(range(2, 9)))
    return lab.done(rows)


def compare_builders_size(spark, sf, collection: str = "sentences", shares: Iterable[int] = (20, 40, 60, 80, 100)) -> DataFrame:
    """Cost-guided and frequency-threshold dictionaries by collection size."""
    out = []
    for share in shares:
        lab = Lab(spark, sf, collection, share=share)
        out += lab.measures("compare_builders_size", "cost_guided", lab.build(lab.ratios([0.2])[0]).dictionary)
        out += lab.measures("compare_builders_size", "frequency", lab.frequent())
        out += lab.measures("compare_builders_size", "fixed", GramDictionary.fixed(lab.q_min))
    return lab.done(out)


def compare_builders_k(spark, sf, collection: str = "sentences", ks: Iterable[int] = (1, 2, 3)) -> DataFrame:
    """The same by k."""
    lab, out = Lab(spark, sf, collection), []
    dictionaries = {"cost_guided": lab.build(lab.ratios([0.2])[0]).dictionary, "frequency": lab.frequent()}
    asked = [(lab.fixed_k(k), {"k": k}) for k in ks]
    for method, d in dictionaries.items():
        out += lab.measures_each("compare_builders_k", method, d, asked)
    return lab.done(sorted(out, key=lambda r: r[6]))


def compare_orders(spark, sf, collection: str = "names") -> DataFrame:
    """Visiting orders of the builder."""
    lab, out = Lab(spark, sf, collection), []
    for order in ("long", "short", "random"):
        built = lab.build(lab.ratios([0.1])[0], order=order)
        out += [*lab.measures("compare_orders", order, built.dictionary), lab.row("compare_orders", order, "grams", len(built.dictionary))]
    return lab.done(out)


def fixed_q_sweep(spark, sf, collection: str = "names", qs: Iterable[int] = (2, 3, 4, 5)) -> DataFrame:
    """The dilemma of fixed grams: longer ones have shorter lists and weaker bounds."""
    lab = Lab(spark, sf, collection)
    return lab.done([r for q in qs for r in lab.measures("fixed_q_sweep", f"q{q}", GramDictionary.fixed(q), q_min=q)])


def compare_merges(spark, sf, collection: str = "names") -> DataFrame:
    """List-merging algorithms on the same lists."""
    lab = Lab(spark, sf, collection)
    made, rows = lab.indexed(lab.frequent(), lab.w2), []
    for merge in ("count", "heap", "skip", "scan", "split", "prefix"):
        start = time.perf_counter()
        n = query.select(made, lab.w2, merge=merge).count()
        rows += [lab.row("compare_merges", merge, "ms", 1000 * (time.perf_counter() - start) / lab.asked), lab.row("compare_merges", merge, "answers", n)]
    return lab.done(rows)


def stress_duplicates(spark, sf) -> DataFrame:
    """Bags with many equal strings, and strings with one long common prefix."""
    out = []
    for name in ("part_names", "customer_names"):
        lab = Lab(spark, sf, name)
        out += lab.measures("stress_duplicates", "cost_guided", lab.build(lab.ratios([0.2])[0]).dictionary)
        out += lab.measures("stress_duplicates", "fixed", GramDictionary.fixed(3))
    return lab.done(out)


def summarise(results: DataFrame) -> DataFrame:
    """Mean value by experiment, collection, method and k with subtotals."""
    return results.groupingSets([["experiment", "metric", "method", "k"], ["experiment", "metric", "method"], ["experiment", "metric"]], "experiment", "metric", "method", "k").agg(F.avg("value").alias("value"), F.count("*").alias("n"))


EXPERIMENTS = {f"x_{f.__name__}": f for f in (toy_examples, bound_tightness, time_vs_size, time_vs_enlarged, accuracy_vs_sample, accuracy_vs_workload, brute_trace, quality_vs_sample, quality_vs_workload, build_vs_sample, build_vs_workload, q_min_vs_sample, q_min_vs_workload, auto_q_min, compare_builders_size, compare_builders_k, compare_orders, fixed_q_sweep, compare_merges, stress_duplicates)}
EXPERIMENTS |= {f"x_bound_tightness_{n}": (lambda spark, sf, n=n: bound_tightness(spark, sf, n)) for n in ("sentences", "titles_synth")}
_EACH = (time_vs_size, accuracy_vs_sample, accuracy_vs_workload, brute_trace, quality_vs_sample, quality_vs_workload, build_vs_sample, build_vs_workload, compare_orders, fixed_q_sweep, compare_merges)
EXPERIMENTS |= {f"x_{f.__name__}_{n}": (lambda spark, sf, f=f, n=n: f(spark, sf, n)) for f in _EACH for n in ("sentences", "titles_synth")}
