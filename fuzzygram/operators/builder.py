"""Dictionary construction guided by cost: grams grow by one character a level, and each candidate is added if it saves more than it costs.

``sequential`` decides one candidate after the other on exact, updated lists (one task, whose memory and time grow with the sample and the workload). ``level`` scores all candidates of a level
with joins and aggregates over a sample of any size: list sizes are discounted by better-ranked acceptances with a running sum for each list, and sample and workload are cut anew for the next
level. Neither has a bound on levels: growth ends when no candidate is accepted, or at ``max_len``.
"""

from __future__ import annotations

import random
import time
from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor, as_completed
from dataclasses import dataclass
from functools import cached_property, reduce
from itertools import batched

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fuzzygram.functions.adaptive import decompose
from fuzzygram.functions.dictionary import GramDictionary, TableDictionary, collected
from fuzzygram.operators import cost as costs
from fuzzygram.operators import index as indexes
from fuzzygram.operators import query
from fuzzygram.operators.sample_state import SHIFT, SampleState
from fuzzygram.schemas import TRACE
from fuzzygram.session import staged
from fuzzygram.sources.workload import sample_order

COLUMNS = [c.split()[0] for c in TRACE.split(", ")]
#: Decisions that are kept as objects before they become columns.
ROWS = 1 << 15


@dataclass
class BuildResult:
    """The dictionary, a row (``TRACE``) for every evaluated gram, seconds spent; where the sample was the whole collection also its postings, which are the index."""

    dictionary: GramDictionary | TableDictionary
    table: DataFrame
    seconds: float
    postings: DataFrame | None = None

    @cached_property
    def trace(self) -> pd.DataFrame:
        """The rows in order of evaluation, on the driver."""
        return self.table.toPandas().sort_values(["level", "ord", "g"]).reset_index(drop=True)[COLUMNS]

    def trace_df(self, spark: SparkSession) -> DataFrame:
        """The rows as a table."""
        return self.table

    def index(self, strings: DataFrame, k_max: int = 3) -> indexes.GramIndex:
        """The collection's index without cutting it again, if the builder saw all of it."""
        if self.postings is None:
            raise ValueError("the sample was not the whole collection")
        kept = indexes.build(strings, self.dictionary, k_max)
        return indexes.GramIndex(self.dictionary, self.postings, kept.strings, k_max)


def sample(strings: DataFrame, ratio: float, seed: int = 3) -> DataFrame:
    """A share of the strings by a pseudo-random order of ids that SQL repeats; any string may be drawn."""
    return strings.where(sample_order(F.col("sid"), seed) < int(ratio * 2147483648))


def sample_by_length(strings: DataFrame, shares: dict[int, float], width: int = 10, seed: int = 3) -> DataFrame:
    """A stratified sample: ``shares`` of the strings of each length class (length // width); classes without a share aren't drawn."""
    return strings.sampleBy((F.length("s") / width).cast("int"), shares, seed)


def order_key(order: str, seed: int):
    """Sort key of (gram, list size) for a visiting order; ties by the gram."""
    if order == "random":
        return lambda x: (random.Random(f"{seed}:{x[0]}").random(), x[0])
    return lambda x: (x[1] if order == "short" else -x[1], x[0])


def order_columns(order: str, gram: Column, size: Column, seed: int) -> list[Column]:
    """The same as sort columns; random by a hash."""
    if order == "random":
        return [F.crc32(F.concat(gram, F.lit(f":{seed}"))), gram]
    return [size if order == "short" else -size, gram]


def grow(state: SampleState, *args, **options) -> list[dict]:
    """The literal level-by-level algorithm on a sample in memory; returns the trace."""
    return list(decisions(state, *args, **options))


def decisions(state: SampleState, order: str = "long", evaluator: str = "estimate", max_len: int | None = None, seed: int = 1, min_gain: float = 0.0) -> Iterator[dict]:
    """The same, decision by decision."""
    q_min = state.dictionary.q_min
    complete, done, level = state.occurrences(q_min) if state.dictionary.grams else dict(state.lists), 0, 0  # lists are replaced, never changed in place
    while complete and (max_len is None or q_min + level < max_len):
        level += 1
        below = {}
        for g1 in [g for g, _ in sorted(((g, len(state.lists.get(g, ()))) for g in complete), key=order_key(order, seed))]:
            children = state.children(g1, complete[g1])
            for g in [g for g, _ in sorted(((g, len(x)) for g, x in children.items()), key=order_key(order, seed))]:
                row = state.evaluate(g, children[g], evaluator)
                row["accepted"] = row["gain"] > min_gain
                yield {"level": level, "ord": done} | row
                done += 1
                if row["accepted"]:
                    state.accept(g, children[g])
                    below[g] = children[g]
        complete = below


def build(strings: DataFrame, workload: DataFrame, q_min: int, ratio: float = 1.0, order: str = "long", evaluator: str = "estimate", mode: str = "sequential", max_len: int | None = None, model: costs.CostModel | None = None, seed: int = 1, min_gain: float = 0.0) -> BuildResult:
    """A dictionary for a collection from a sample of it and a workload (qid, q, k)."""
    model, start = model or costs.CostModel(), time.perf_counter()
    drawn = staged((strings if ratio >= 1 else sample(strings, ratio)).select("sid", "s"), "sample")
    asked = staged(workload.select("qid", "q", "k"), "workload")
    if mode == "level":
        if evaluator not in ("lists", "estimate"):
            raise ValueError(f"the level builder scores with 'lists' or 'estimate', not {evaluator!r}; mode='sequential' has the others")
        dictionary, table, postings = _build_levels(drawn, asked, q_min, ratio, order, max_len, model, seed, min_gain, evaluator)
        return BuildResult(dictionary, table, time.perf_counter() - start, postings if ratio >= 1 else None)
    whole = ratio >= 1

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own = pdf.sort_values("id")
        texts, ids = own.s[own.kind == "s"].tolist(), own.id[own.kind == "s"].to_numpy()
        state = SampleState(texts, list(zip(own.s[own.kind == "q"], own.k[own.kind == "q"].astype(int), strict=True)), GramDictionary(q_min), model, ratio)
        parts = [pd.DataFrame(some, columns=COLUMNS) for some in batched(decisions(state, order, evaluator, max_len, seed, min_gain), ROWS)]  # objects of all rows would outgrow the lists
        rows = pd.concat(parts or [pd.DataFrame(columns=COLUMNS)], ignore_index=True)
        rows["sid"] = rows["pos"] = pd.array([None] * len(rows), "Int64")
        if whole:
            places = [(g, int(ids[x >> SHIFT]), int(x & ((1 << SHIFT) - 1))) for g, own_places in state.lists.items() for x in own_places]
            rows = pd.concat([rows, pd.DataFrame({"g": [p[0] for p in places], "sid": [p[1] for p in places], "pos": [p[2] for p in places]})])
        return rows[[*COLUMNS, "sid", "pos"]]

    both = drawn.select(F.lit("s").alias("kind"), F.col("sid").alias("id"), "s", F.lit(0).alias("k")).union(asked.select(F.lit("q"), F.col("qid"), F.col("q"), F.col("k")))
    made = staged(both.groupBy(F.lit(1).alias("all")).applyInPandas(run, f"{TRACE}, sid long, pos int"), "built")
    table = made.where("sid is null").select(*COLUMNS)
    postings = made.where("sid is not null").select(F.col("g").alias("gram"), "sid", "pos").join(drawn.select("sid", F.length("s").alias("slen")), "sid").select("gram", "sid", "pos", "slen") if whole else None
    dictionary = collected(table.where("accepted").select(F.col("g").alias("gram")), q_min)
    return BuildResult(dictionary, table, time.perf_counter() - start, postings)


def level_candidates(spots: DataFrame, strings: DataFrame) -> DataFrame:
    """(g, g1, sid, pos): occurrences of grams (gram, sid, pos) with the character that follows."""
    known = spots.join(strings.select("sid", "s"), "sid")
    grown = F.substring(F.col("s"), F.col("pos"), F.length("gram") + 1)
    return known.where(F.col("pos") + F.length("gram") <= F.length("s")).select(grown.alias("g"), F.col("gram").alias("g1"), "sid", "pos")


def longest_suffixes(grams: DataFrame, listed: DataFrame, q_min: int) -> DataFrame:
    """(g, g2): each gram's longest proper suffix that is listed or has q_min characters."""
    tried = grams.select("g", F.explode(F.transform(F.sequence(F.lit(q_min), F.length("g") - 1), lambda n: F.substring("g", F.length("g") - n + 1, n))).alias("g2"))
    known = tried.where(F.length("g2") == q_min).union(tried.where(F.length("g2") > q_min).join(listed.select(F.col("gram").alias("g2")), "g2").select("g", "g2"))
    return known.groupBy("g").agg(F.max_by("g2", F.length("g2")).alias("g2"))


def workload_substrings(workload: DataFrame, lengths: DataFrame) -> DataFrame:
    """(qid, gram, pos): the workload's substrings of the given lengths (n)."""
    places = workload.select("qid", "q", F.explode(F.sequence(F.lit(1), F.greatest(F.length("q"), F.lit(1)))).alias("pos"))
    return places.join(F.broadcast(lengths)).where(F.col("n") <= F.length("q") - F.col("pos") + 1).select("qid", F.substring(F.col("q"), F.col("pos"), F.col("n")).alias("gram"), "pos")  # a few lengths


def _generated(rows: DataFrame, key: str, text: str, dictionary: GramDictionary | TableDictionary) -> DataFrame:
    """(key, gram, pos, slen) of the texts under a dictionary."""
    if isinstance(dictionary, TableDictionary):
        from fuzzygram.functions.adaptive import decompose_rows

        return decompose_rows(rows.select(F.col(key).alias("sid"), F.col(text).alias("s")), dictionary.grams, dictionary.q_min, dictionary.q_max).select(F.col("sid").alias(key), "gram", "pos", "slen")
    return rows.select(key, F.length(text).alias("slen"), F.explode(decompose(F.col(text), dictionary)).alias("g")).select(key, F.col("g.gram").alias("gram"), F.col("g.pos").alias("pos"), "slen")


def candidate_table(grown: DataFrame, local: DataFrame, listed: DataFrame, workload: DataFrame, q_min: int, dictionary: GramDictionary | TableDictionary, rows_to: list | None = None) -> DataFrame:
    """(g, g1, g2, c_size, l1_size, l2_size, p2, p3, p4) of a level's candidates; ``rows_to`` receives their ``case_rows``."""
    sizes = grown.groupBy("g", "g1").agg(F.count("*").alias("c_size"))
    lists = local.groupBy("gram").agg(F.count("*").alias("n"))
    named = staged(sizes.join(longest_suffixes(sizes, listed, q_min), "g"), "candidates")
    lengths = named.select(F.length("g").alias("n")).distinct()
    cases = staged(costs.case_rows(workload_substrings(workload, lengths), named.select("g", "g1", "g2"), _generated(workload, "qid", "q", dictionary)), "cases")
    if rows_to is not None:
        rows_to.append(cases)
    counted = named.join(costs.summed_cases(cases), "g", "left")
    counted = counted.join(lists.select(F.col("gram").alias("g1"), F.col("n").alias("l1_size")), "g1", "left").join(lists.select(F.col("gram").alias("g2"), F.col("n").alias("l2_size")), "g2", "left").fillna(0, ["p2", "p3", "p4", "l1_size", "l2_size"])
    return counted.select("g", "g1", "g2", "c_size", "l1_size", F.when(F.col("g1") == F.col("g2"), F.lit(0)).otherwise(F.col("l2_size")).alias("l2_size"), "p2", "p3", "p4")


def candidate_savings(cases: DataFrame, grown: DataFrame, local: DataFrame, strings: DataFrame, workload: DataFrame, dictionary: GramDictionary, beta: float = 1.0) -> DataFrame:
    """(g, saved): estimated verifications that each candidate saves, as a relational form of ``SampleState``'s histogram model.

    Every (candidate, query) pair whose case isn't 1 gets its new threshold; the query's histogram of share counts and the counts of the strings that hold the candidate tell who enters and leaves.
    """
    spark = strings.sparkSession
    n = strings.count()
    facts = indexes.GramIndex(dictionary, local, strings, 3, local.select("gram"))
    k_max = workload.agg(F.max("k")).first()[0] or 0
    facts.k_max = max(3, k_max)
    plans = staged(query.profile_queries(workload, facts).select("qid", "q", "k", "grams", "threshold"), "plans")
    shares = staged(plans.select("qid", F.explode("grams.gram").alias("gram")).join(local.select("gram", "sid"), "gram").groupBy("qid", "sid").agg(F.count("*").alias("cnt")), "shares")
    bars = shares.groupBy("qid", "cnt").agg(F.count("*").alias("n"))

    @F.arrow_udf("int")
    def tried(q: pa.Array, k: pa.Array, g: pa.Array) -> pa.Array:
        out, last, grown_by = [], None, None
        for text, edits, gram in zip(q.to_pylist(), k.to_pylist(), g.to_pylist(), strict=True):
            if gram != last:
                last, grown_by = gram, dictionary.overlay(gram)
            grams, _, _, _, loss = grown_by.profile(text, edits)
            out.append(len(grams) - min(loss[edits], len(grams)))
        return pa.array(out, pa.int32())

    case = F.when(F.col("n") > 0, 3).when((F.col("a") > 0) & (F.col("b") > 0), 4).otherwise(2)
    pairs = cases.select("g", "qid", case.alias("case")).join(plans.select("qid", "q", "k", "threshold"), "qid")
    pairs = staged(pairs.sortWithinPartitions("g").select("g", "qid", "case", F.col("threshold").alias("t1"), tried("q", "k", "g").alias("t2")), "pairs")
    over = pairs.join(bars, "qid", "left").groupBy("g", "qid", "case", "t1", "t2").agg(F.coalesce(F.sum(F.when(F.col("cnt") >= F.col("t1"), F.col("n"))), F.lit(0)).alias("old"), F.coalesce(F.sum(F.when(F.col("cnt") >= F.col("t2"), F.col("n"))), F.lit(0)).alias("new"))
    holders = grown.select("g", "sid").distinct()
    held = pairs.where("t1 > 0 and t2 > 0").join(holders, "g").join(shares, ["qid", "sid"], "left").fillna(0, ["cnt"])
    lost = F.when(F.col("case") == 2, 1).when(F.col("case") == 4, 2).otherwise(0)
    moves = held.groupBy("g", "qid").agg(F.count_if((F.col("t2") <= F.col("cnt")) & (F.col("cnt") < F.col("t1"))).alias("stay_out"), F.count_if((F.col("t1") <= F.col("cnt")) & (F.col("cnt") - lost < F.col("t2"))).alias("leave"))
    whole = over.join(moves, ["g", "qid"], "left").fillna(0, ["stay_out", "leave"])
    simple = F.when(F.col("t1") <= 0, F.lit(n)).otherwise(F.col("old")) - F.when(F.col("t2") <= 0, F.lit(n)).otherwise(F.col("new"))
    entering = F.greatest(F.lit(0), F.col("new") - F.col("old")) - F.col("stay_out")
    leaving = F.when(F.col("case") == 3, F.greatest(F.lit(0), F.col("old") - F.col("new"))).otherwise(F.col("leave"))
    saved = F.when((F.col("t1") <= 0) | (F.col("t2") <= 0), simple).otherwise(F.least(leaving, F.col("old")) - entering)
    return whole.groupBy("g").agg((F.lit(beta) * F.sum(saved)).alias("saved"))


def decide(table: DataFrame, log_h: float, ratio: float, order: str, model: costs.CostModel, seed: int, min_gain: float) -> DataFrame:
    """The level's table with discounted list sizes, ``gain`` and ``accepted``.

    A first sweep without discounts accepts provisionally. In the second, a list has lost what better-ranked provisional grams take from it: a running sum for each list, in visiting order.
    """
    gain = lambda l1, l2: (costs.list_gain_column(F.col("p2"), F.col("p3"), F.col("p4"), F.col("c_size"), l1, l2, log_h, model.alpha) + F.col("saved")) / ratio
    first = table.withColumn("maybe", gain(F.col("l1_size"), F.col("l2_size")) > min_gain).withColumn("full1", F.col("l1_size"))
    relatives = F.array_distinct(F.array("g1", "g2"))
    takes = first.select("g", "g1", "c_size", "full1", F.when(F.col("maybe"), F.col("c_size")).otherwise(0).alias("take"), F.explode(relatives).alias("x"))
    rank = Window.partitionBy("x").orderBy(*order_columns(order, F.col("g1"), F.col("full1"), seed), *order_columns(order, F.col("g"), F.col("c_size"), seed)).rowsBetween(Window.unboundedPreceding, -1)
    taken = takes.select("g", "x", F.coalesce(F.sum("take").over(rank), F.lit(0)).alias("taken"))
    of = lambda c, name: taken.select("g", F.col("x").alias(c), F.col("taken").alias(name))
    seen = first.join(of("g1", "t1"), ["g", "g1"], "left").join(of("g2", "t2"), ["g", "g2"], "left").fillna(0, ["t1", "t2"])
    l1 = costs.shrunk(F.col("l1_size"), F.col("t1"))
    l2 = F.when(F.col("g1") == F.col("g2"), F.lit(0)).otherwise(costs.shrunk(F.col("l2_size"), F.col("t2")))
    sized = seen.withColumn("l1_size", l1).withColumn("l2_size", l2)
    return sized.withColumn("gain", gain(F.col("l1_size"), F.col("l2_size"))).withColumn("accepted", F.col("gain") > min_gain)


def _build_levels(drawn: DataFrame, workload: DataFrame, q_min: int, ratio: float, order: str, max_len: int | None, model: costs.CostModel, seed: int, min_gain: float, evaluator: str) -> tuple[GramDictionary | TableDictionary, DataFrame, DataFrame]:
    """Every level is a handful of joins between tables in the shared folder; the driver receives the dictionary (as long as closures may hold it) and one number a level."""
    spark = drawn.sparkSession
    dictionary: GramDictionary | TableDictionary = GramDictionary(q_min)
    listed = spark.createDataFrame([], "gram string")
    spots = staged(indexes.build_fixed(drawn, q_min).select("gram", "sid", "pos"), "spots")
    local, tables, level = spots, [], 0
    while max_len is None or q_min + level < max_len:
        level += 1
        grown = staged(level_candidates(spots, drawn), "grown")
        if grown.isEmpty():
            break
        cases: list[DataFrame] = []
        table = candidate_table(grown, local, listed, workload, q_min, dictionary, cases)
        if evaluator == "estimate":
            if isinstance(dictionary, TableDictionary):
                raise ValueError("the dictionary has outgrown closures; evaluator='lists' goes on with tables")
            table = table.join(candidate_savings(cases[0], grown, local, drawn, workload, dictionary, model.beta), "g", "left").fillna(0, ["saved"])
        else:
            table = table.withColumn("saved", F.lit(0))
        mean = _generated(workload, "qid", "q", dictionary).count() / max(1, workload.count())
        decided = decide(table, costs.log_lists(mean), ratio, order, model, seed, min_gain)
        fields = {"level": F.lit(level), "ord": F.lit(None).cast("int")}
        decided = staged(decided.select(*(fields.get(c, F.col(c)).alias(c) if c not in ("level", "ord") else fields[c].alias(c) for c in COLUMNS)), "level")
        tables.append(decided)
        accepted = decided.where("accepted").select(F.col("g").alias("gram"))
        if accepted.isEmpty():
            break
        listed = staged(listed.union(accepted), "listed")
        spots = staged(grown.join(accepted.select(F.col("gram").alias("g")), "g", "left_semi").select(F.col("g").alias("gram"), "sid", "pos"), "spots")
        dictionary = collected(listed, q_min)
        local = staged(_generated(drawn, "sid", "s", dictionary), "local")
    empty = spark.createDataFrame([], TRACE)
    if "slen" not in local.columns:
        local = local.join(drawn.select("sid", F.length("s").alias("slen")), "sid")
    return dictionary, reduce(DataFrame.union, tables, empty), local.select("gram", "sid", "pos", "slen")


def choose_q_min(strings: DataFrame, w1: DataFrame, w2: DataFrame, candidates: Iterator[int] = range(2, 7), ratio: float = 1.0, measure=None, **options) -> tuple[int, dict[int, float]]:
    """Build for each q_min, measure the second workload (list entries and candidates unless told otherwise), keep the cheapest."""
    from fuzzygram.operators.metrics import query_cost

    candidates, found = list(candidates), {}
    with ThreadPoolExecutor(min(6, max(1, len(candidates)))) as pool:  # a build is one task; several go side by side, and what is built is measured meanwhile
        built = {pool.submit(build, strings, w1, q, ratio, **options): q for q in candidates}
        for done in as_completed(built):
            made = indexes.build(strings, done.result().dictionary)
            if measure is None:  # one pass over the strings, without lists
                found[built[done]] = query_cost(made, w2)
                continue
            found[built[done]] = measure(made.cached(), w2)
            made.dropped()
    found = {q: found[q] for q in candidates}
    return min(found, key=lambda q: (found[q], q)), found
