"""What adding one gram does to lists, query grams, thresholds and candidates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from fuzzygram.functions import adaptive, bounds
from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.functions.grams import fixed
from fuzzygram.operators import index as indexes
from fuzzygram.operators import query


@dataclass
class ListState:
    """A collection with its local lists under a dictionary and complete lists of some grams, both (gram, sid, pos)."""

    strings: DataFrame
    dictionary: GramDictionary
    local: DataFrame
    complete: DataFrame

    @classmethod
    def start(cls, strings: DataFrame, dictionary: GramDictionary) -> ListState:
        local = indexes.build(strings, dictionary).postings.select("gram", "sid", "pos")
        listed = indexes.build_fixed(strings, dictionary.q_min).select("gram").distinct().union(dictionary.to_df(strings.sparkSession).select("gram"))
        return cls(strings, dictionary, local, indexes.complete(strings, listed))


def relatives(dictionary: GramDictionary, g: str) -> tuple[str, str | None]:
    """(the gram without its last character, its longest proper suffix in the dictionary)."""
    return g[:-1], dictionary.longest_suffix(g)


def add_gram(state: ListState, g: str, general: bool = False) -> ListState:
    """The state with one more gram. Only the lists of the gram, its parent and its suffix change; a gram that isn't a longest one needs ``general``."""
    grown = state.dictionary.add(g)
    if g in state.dictionary:
        return state
    if len(g) < grown.q_max and not general:
        raise ValueError("only a longest gram can be added by looking at three lists")
    g1, g2 = relatives(state.dictionary, g)
    spots = state.complete.where(F.col("gram") == g1).join(state.strings, "sid").where(F.substring(F.col("s"), F.col("pos"), F.lit(len(g))) == g)
    own = spots.select(F.lit(g).alias("gram"), "sid", "pos")
    if general:
        local = indexes.build(state.strings, grown).postings.select("gram", "sid", "pos")
    else:
        gone = own.select(F.lit(g1).alias("gram"), "sid", "pos")
        if g2 is not None:
            gone = gone.union(own.select(F.lit(g2).alias("gram"), "sid", F.col("pos") + len(g) - len(g2)))
        local = state.local.join(gone.distinct(), ["gram", "sid", "pos"], "left_anti").unionByName(own)
    return ListState(state.strings, grown, local, state.complete.unionByName(own))


def query_grams_delta(queries: DataFrame, dictionary: GramDictionary, g: str) -> DataFrame:
    """(qid, before, after, delta): the query's grams with and without the new one."""
    cut = queries.select("qid", adaptive.decompose(F.col("q"), dictionary).alias("b"), adaptive.decompose(F.col("q"), dictionary.add(g)).alias("a"))
    return cut.select("qid", F.transform("b", lambda x: x["gram"]).alias("before"), F.transform("a", lambda x: x["gram"]).alias("after"), (F.size("a") - F.size("b")).alias("delta"))


def threshold_delta(queries: DataFrame, dictionary: GramDictionary, g: str, k_max: int = 3, bound: str = "dp") -> DataFrame:
    """(qid, damage, loss and threshold before and after)."""
    cut = queries.select("qid", "k", adaptive.profile(F.col("q"), dictionary, k_max).alias("b"), adaptive.profile(F.col("q"), dictionary.add(g), k_max).alias("a"))
    side = lambda p: bounds.threshold(F.size(f"{p}.grams"), F.col(f"{p}.loss_{bound}"), F.col("k"))
    return cut.select("qid", F.col("b.damage").alias("damage_before"), F.col("a.damage").alias("damage_after"), F.element_at(f"b.loss_{bound}", F.col("k") + 1).alias("loss_before"), F.element_at(f"a.loss_{bound}", F.col("k") + 1).alias("loss_after"), side("b").alias("t_before"), side("a").alias("t_after"))


def _places(q: Column, gram: str | None) -> Column:
    """Positions of a substring."""
    if gram is None:
        return F.array().cast("array<int>")
    return F.transform(F.filter(fixed(q, len(gram)), lambda x: x["gram"] == gram), lambda x: x["pos"])


def _local_places(grams: Column, gram: str | None) -> Column:
    return F.transform(F.filter(grams, lambda x: x["gram"] == F.lit(gram)), lambda x: x["pos"])


def classify(queries: DataFrame, g: str, g1: str, g2: str | None, dictionary: GramDictionary | None = None) -> DataFrame:
    """(qid, n_g, n_1, n_2, impact): occurrences of the gram, of its parent that aren't its head, of its suffix that aren't its tail.

    Cases: 1 none; 2 parent or suffix; 3 the gram itself; 4 parent and suffix apart. By substrings, or by generated grams if a dictionary is given.
    """
    at = _places(F.col("q"), g)
    if dictionary is None:
        heads, tails = _places(F.col("q"), g1), _places(F.col("q"), g2)
        cut = queries.select("qid", at.alias("at"), heads.alias("heads"), tails.alias("tails"))
    else:
        made = queries.select("qid", "q", adaptive.decompose(F.col("q"), dictionary).alias("grams"))
        cut = made.select("qid", at.alias("at"), _local_places(F.col("grams"), g1).alias("heads"), _local_places(F.col("grams"), g2).alias("tails"))
    shift = len(g) - len(g2 or "")
    counted = cut.select("qid", F.size("at").alias("n_g"), F.size(F.array_except("heads", "at")).alias("n_1"), F.size(F.array_except("tails", F.transform("at", lambda p: p + shift))).alias("n_2"))
    case = F.when(F.col("n_g") > 0, 3).when((F.col("n_1") > 0) & (F.col("n_2") > 0), 4).when((F.col("n_1") > 0) | (F.col("n_2") > 0), 2).otherwise(1)
    return counted.withColumn("impact", case)


def candidate_delta(strings: DataFrame, queries: DataFrame, dictionary: GramDictionary, g: str, k_max: int = 3) -> DataFrame:
    """(impact, region, transition, n): how (query, string) pairs enter or leave the candidates, by the query's case and the lists that the string was on."""
    g1, g2 = relatives(dictionary, g)
    sides = []
    for d, name in ((dictionary, "before"), (dictionary.add(g), "after")):
        own = indexes.build(strings, d, k_max)
        profiled = query.profile_queries(queries, own)
        sides.append((own, query.candidates(own, profiled).select("qid", "sid", F.lit(True).alias(name))))
    (old, before), (_, after) = sides
    both = before.join(after, ["qid", "sid"], "full_outer").fillna(False, ["before", "after"])
    on = lambda gram, name: old.postings.where(F.col("gram") == F.lit(gram)).select("sid", F.lit(True).alias(name)).distinct()
    placed = both.join(on(g1, "on1"), "sid", "left").join(on(g2, "on2"), "sid", "left").join(strings.select("sid", F.col("s").contains(g).alias("has_g")), "sid")
    region = F.when(F.col("has_g"), "g").when(F.col("on1") & F.col("on2"), "both").when(F.col("on1"), "parent").when(F.col("on2"), "suffix").otherwise("none")
    move = F.when(F.col("before") & F.col("after"), "stays").when(F.col("before"), "leaves").otherwise("enters")
    cases = classify(queries, g, g1, g2, dictionary).select("qid", "impact")
    return placed.join(cases, "qid").groupBy("impact", region.alias("region"), move.alias("transition")).agg(F.count("*").alias("n"))
