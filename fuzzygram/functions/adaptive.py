"""Variable-length gram decomposition as a column (Arrow) or as relational operators."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.functions.vector import Batch, rows_of
from fuzzygram.schemas import FACTS, GRAMS, PROFILE

#: Strings that are cut together in arrays.
TOGETHER = 1024


def by_batches(returns: str, dictionary: GramDictionary, make):
    """An Arrow function of a string column; ``make`` gets a ``Batch`` and returns an Arrow array with an entry for each string. Null counts as empty."""

    @F.arrow_udf(returns)
    def run(values: pa.Array) -> pa.Array:
        texts = [s or "" for s in values.to_pylist()]
        parts = [make(Batch(texts[k : k + TOGETHER], dictionary)) for k in range(0, len(texts), TOGETHER)]
        return parts[0] if len(parts) == 1 else pa.concat_arrays(parts or [make(Batch([], dictionary))])

    return run


def decompose(s: Column, dictionary: GramDictionary) -> Column:
    """The grams of a string column with their positions; a narrow operation, Arrow batches, the dictionary is in the closure."""
    return by_batches(GRAMS, dictionary, lambda b: b.gram_column())(s)


def profile(s: Column, dictionary: GramDictionary, k_max: int) -> Column:
    """Grams, damage, reach and both loss vectors of a string column, in one pass."""

    def make(b: Batch) -> pa.Array:
        damage, reach = b.damage()
        return pa.StructArray.from_arrays([b.gram_column(), b.by_string(damage), b.by_string(reach), rows_of(b.loss_topk(damage, k_max)), rows_of(b.loss_dp(damage, reach, k_max))], names=["grams", "damage", "reach", "loss_topk", "loss_dp"])

    return by_batches(PROFILE, dictionary, make)(s)


def facts(s: Column, dictionary: GramDictionary, k_max: int) -> Column:
    """The number of grams and both loss vectors: what prunes a candidate."""

    def make(b: Batch) -> pa.Array:
        damage, reach = b.damage()
        return pa.StructArray.from_arrays([pa.array(b.counts, pa.int32()), rows_of(b.loss_topk(damage, k_max)), rows_of(b.loss_dp(damage, reach, k_max))], names=["n_grams", "loss_topk", "loss_dp"])

    return by_batches(FACTS, dictionary, make)(s)


def decompose_rows(strings: DataFrame, grams: DataFrame, q_min: int, q_max: int) -> DataFrame:
    """(sid, pos, gram, slen) with built-in operators only; ``grams`` (gram) lists what is longer than q_min.

    Every place and length is looked up by an equi-join, so the dictionary may be of any size; the longest match of a place is an aggregate and
    the cover test a running maximum over a string's places.
    """
    lengths = F.sequence(F.lit(q_min), F.lit(q_max))
    places = strings.where(F.length("s") >= q_min).select("sid", "s", F.explode(F.sequence(F.lit(1), F.length("s") - F.lit(q_min - 1))).alias("pos"))
    tried = places.select("sid", F.length("s").alias("slen"), "pos", F.explode(F.transform(F.filter(lengths, lambda n: n <= F.length("s") - F.col("pos") + 1), lambda n: F.substring("s", F.col("pos"), n))).alias("gram"))
    listed = grams.where(F.length("gram") > q_min).select("gram", F.lit(True).alias("listed")).distinct()
    found = tried.join(listed, "gram", "left").where(F.col("listed") | (F.length("gram") == q_min))
    longest = found.groupBy("sid", "slen", "pos").agg(F.max_by("gram", F.length("gram")).alias("gram"))
    earlier = Window.partitionBy("sid").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    ends = longest.withColumn("end", F.col("pos") + F.length("gram") - 1).withColumn("reach", F.coalesce(F.max("end").over(earlier), F.lit(0)))
    return ends.where("end > reach").select("sid", F.col("pos").cast("int").alias("pos"), "gram", "slen")


def damage_rows(strings: DataFrame, grams: DataFrame, q_min: int, q_max: int) -> DataFrame:
    """(sid, grams, damage, reach) with built-in operators only, for dictionaries of any size: proper prefixes and suffixes of listed grams are tables too."""
    listed = grams.where(F.length("gram") > q_min).select("gram").distinct()
    proper = F.sequence(F.lit(1), F.length("gram") - 1)
    prefixes = listed.select(F.explode(F.transform(proper, lambda n: F.substring("gram", F.lit(1), n))).alias("part")).distinct()
    suffixes = listed.select(F.explode(F.transform(proper, lambda n: F.substring("gram", F.length("gram") - n + 1, n))).alias("part")).distinct()
    places = strings.where(F.length("s") > 0).select("sid", "s", F.explode(F.sequence(F.lit(1), F.length("s"))).alias("i"))
    spans = F.sequence(F.lit(1), F.lit(max(1, q_max - 1)))

    def longest(room: Column, start, known: DataFrame, name: str) -> DataFrame:
        """(sid, map from place to the longest known run on one side of it)."""
        tried = places.select("sid", "i", F.explode(F.transform(F.filter(spans, lambda n: n <= room), lambda n: F.struct(n.alias("n"), F.substring("s", start(n), n).alias("part")))).alias("t")).select("sid", "i", "t.n", "t.part")
        hit = tried.join(known, "part").groupBy("sid", "i").agg(F.max("n").alias("n"))
        return hit.groupBy("sid").agg(F.map_from_entries(F.collect_list(F.struct("i", "n"))).alias(name))

    left = longest(F.col("i") - 1, lambda n: F.col("i") - n, prefixes, "left")
    right = longest(F.length("s") - F.col("i"), lambda n: F.col("i") + 1, suffixes, "right")
    own = decompose_rows(strings, grams, q_min, q_max).groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("pos", "gram"))).alias("grams"))
    whole = strings.select("sid", F.length("s").alias("n")).join(own, "sid", "left").join(left, "sid", "left").join(right, "sid", "left")
    whole = whole.withColumn("grams", F.coalesce("grams", F.array().cast(GRAMS)))
    at = F.when(F.col("n") > 0, F.sequence(F.lit(1), F.col("n"))).otherwise(F.array().cast("array<int>"))

    def low(i: Column) -> Column:
        return i - F.coalesce(F.try_element_at("left", i), F.lit(0))

    def high(i: Column) -> Column:
        return i + F.coalesce(F.try_element_at("right", i), F.lit(0))

    def hit(g: Column, i: Column) -> Column:
        end = g["pos"] + F.length(g["gram"]) - 1
        return ((g["pos"] <= i) & (i <= end)) | ((low(i) <= g["pos"]) & (end < i)) | ((i < g["pos"]) & (end <= high(i)))

    damage = F.transform(at, lambda i: F.size(F.filter("grams", lambda g: hit(g, i))))
    reach = F.transform(at, lambda i: F.coalesce(F.array_max(F.transform(F.filter("grams", lambda g: (g["pos"] < i) & ~hit(g, i)), lambda g: g["pos"])), F.lit(0)))
    return whole.select("sid", "grams", damage.alias("damage"), reach.alias("reach"))
