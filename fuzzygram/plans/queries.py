"""Driver-visible queries on the given tables, each next to its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fuzzygram.functions import adaptive, bounds, similarity
from fuzzygram.functions.dictionary import GramDictionary, TableDictionary, collected
from fuzzygram.functions.filters import charbag_ok, position_ok
from fuzzygram.functions.grams import fixed_rows, pair_bound, query_bound
from fuzzygram.operators import builder, cost, effects, freq_builder, index, metrics, query
from fuzzygram.plans import sql
from fuzzygram.session import fresh_path, once, staged
from fuzzygram.sources import collections as c
from fuzzygram.sources import workload

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
N = 100  # queries of a workload
Q_MIN, Q_MAX, LEAST = 2, 4, 200  # the dictionary of frequent grams that SQL derives too


def query_with(oracle: str | None = None):
    """Register a query, with its SQL if there is one."""

    def keep(f):
        QUERIES[f.__name__] = f
        if oracle:
            ORACLE_SQL[f.__name__] = oracle
        return f

    return keep


def frequent(strings: DataFrame, q_min: int = Q_MIN, q_max: int = Q_MAX, least: int = LEAST) -> GramDictionary | TableDictionary:
    """All grams longer than q_min with at least so many occurrences; a table where they are too many for closures."""
    rows = reduce(DataFrame.union, [fixed_rows(strings, q).groupBy("gram").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("gram") for q in range(q_min + 1, q_max + 1)])
    return collected(rows, q_min)


def collection(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """A derived collection, written once and read by all queries of the application."""
    return c.kept(spark, sf, name)


def asked_of(spark: SparkSession, sf: str, name: str, n: int) -> DataFrame:
    """A collection's workload, written once."""
    return once(spark, ("workload", sf, name, n), lambda: staged(workload.make(collection(spark, sf, name), n), "workload"))


def drawn_names(spark: SparkSession, sf: str) -> DataFrame:
    """The workload of names, drawn from the given table by the query itself and not taken from what another query has kept."""
    return workload.make(c.names(spark, sf), N)


def frequent_of(spark: SparkSession, sf: str, name: str) -> GramDictionary:
    """A collection's dictionary of frequent grams, made once."""
    return once(spark, ("frequent", sf, name), lambda: frequent(collection(spark, sf, name)))


def index_of(spark: SparkSession, sf: str, name: str, dictionary: GramDictionary | TableDictionary | None = None, key: str = "frequent") -> index.GramIndex:
    """A collection's saved index under the dictionary of frequent grams (or another one, with a key of its own): built and saved by the first query that asks, loaded by all."""

    def make() -> index.GramIndex:
        path = fresh_path(spark, f"index-{name}")
        index.build(collection(spark, sf, name), frequent_of(spark, sf, name) if dictionary is None else dictionary).save(path, 16)
        return index.GramIndex.load(spark, path)

    return once(spark, ("index", sf, name, key), make)


def _names(spark: SparkSession, sf: str) -> DataFrame:
    return collection(spark, sf, "names")


WORK = sql.workload("names", N)
DICT = sql.frequent_dictionary("names", Q_MIN, Q_MAX, LEAST)
BASE = f"WITH {sql.NAMES}, {WORK}"
ADAPTIVE = f"{BASE}, {DICT}, {sql.decomposed('qg', 'queries', 'qid', 'q', Q_MIN, Q_MAX)}, {sql.damages('dm', 'qg', 'queries', 'qid', 'q', Q_MAX)}"
THRESHOLD = "greatest(0, l.n_grams - CASE q.k WHEN 1 THEN l.dp1 WHEN 2 THEN l.dp2 ELSE l.dp3 END)"


@query_with(f"{BASE} SELECT qid, q, k, source_sid FROM queries")
def workload_gen(spark, sf):
    """Sampled names with random edits."""
    return drawn_names(spark, sf)


@query_with(f"{BASE} SELECT qid, CASE WHEN {sql.draw(sql.step('qid', 5), 4)} = 0 THEN 'W2' ELSE 'W1' END AS split FROM queries")
def case_split_workload(spark, sf):
    """The two disjoint workloads."""
    return workload.split(drawn_names(spark, sf)).select("qid", "split")


@query_with(f"WITH {sql.WORDS}, {sql.places('g', 'words', 'sid', 's', 3)} SELECT sid, CAST(pos AS INTEGER) AS pos, gram FROM g")
def fixed_grams_words(spark, sf):
    """Positional 3-grams of every word."""
    return fixed_rows(collection(spark, sf, "words"), 3).select("sid", "pos", "gram")


@query_with(f"WITH {sql.NAMES}, {sql.places('g', 'names', 'sid', 's', 3)} SELECT gram, count(*) AS entries, count(DISTINCT sid) AS ids FROM g GROUP BY gram")
def fixed_gram_postings(spark, sf):
    """List lengths of the 3-gram index of names."""
    return index.build_fixed(_names(spark, sf), 3).groupBy("gram").agg(F.count("*").alias("entries"), F.countDistinct("sid").alias("ids"))


@query_with(f"{BASE} SELECT qid, CAST(length(q) + 1 - (k + 1) * 2 AS INTEGER) AS t2, CAST(length(q) + 1 - (k + 1) * 3 AS INTEGER) AS t3, CAST(length(q) + 1 - (k + 1) * 4 AS INTEGER) AS t4 FROM queries")
def share_bound_fixed(spark, sf):
    """Query-only share bounds for grams of 2, 3 and 4 characters."""
    return drawn_names(spark, sf).select("qid", *(query_bound(F.length("q"), n, F.col("k")).alias(f"t{n}") for n in (2, 3, 4)))


@query_with(f"{BASE} SELECT qid, count(*) AS n FROM queries JOIN names ON abs(length(q) - length(s)) <= k GROUP BY qid")
def length_filter_pairs(spark, sf):
    """Names that pass each query's length filter, by an equi-join on exploded length bands."""
    lengths = _names(spark, sf).groupBy(F.length("s").alias("slen")).agg(F.count("*").alias("n"))
    bands = asked_of(spark, sf, "names", N).select("qid", F.explode(F.sequence(F.length("q") - F.col("k"), F.length("q") + F.col("k"))).alias("slen"))
    return bands.join(lengths, "slen").groupBy("qid").agg(F.sum("n").alias("n"))


@query_with(f"{BASE}, {sql.places('g', 'names', 'sid', 's', 3)}, {sql.places('h', 'queries', 'qid', 'q', 3)} SELECT h.qid, count(*) AS shared, count(*) FILTER (abs(g.pos - h.pos) <= k) AS near FROM h JOIN queries USING (qid) JOIN g ON g.gram = h.gram AND abs(g.slen - h.slen) <= k GROUP BY h.qid")
def position_filter_pairs(spark, sf):
    """Shared 3-grams with and without the position filter."""
    grams = query.fixed_query_grams(asked_of(spark, sf, "names", N), 3)
    p = index.build_fixed(_names(spark, sf), 3).select("gram", F.col("pos").alias("at"), F.col("slen").alias("len"))
    hits = grams.join(p, "gram").where(F.abs(F.col("len") - F.col("slen")) <= F.col("k"))
    return hits.groupBy("qid").agg(F.count("*").alias("shared"), F.count_if(position_ok(F.col("at"), F.col("pos"), F.col("k"))).alias("near"))


@query_with(f"{BASE} {sql.answers('names')}")
def select_scan_names(spark, sf):
    """Ground truth: all names within each query's distance, by scan."""
    return query.scan_select(_names(spark, sf), asked_of(spark, sf, "names", N))


@query_with(f"{BASE} {sql.answers('names')}")
def select_fixed_names(spark, sf):
    """The same through the 3-gram index."""
    made = index_of(spark, sf, "names", GramDictionary.fixed(3), "fixed3")
    return query.select_fixed(made.strings, made.postings, asked_of(spark, sf, "names", N), 3)


def _adaptive(name: str, coll: str, n: int, **options):
    def run(spark, sf):
        return query.select(index_of(spark, sf, coll), asked_of(spark, sf, coll, n), **options)

    run.__name__ = name
    run.__doc__ = f"Answers through the variable-length index of {coll}{f' with {options}' if options else ''}."
    return run


_FLAGSHIP = f"{BASE} {sql.answers('names')}"
select_adaptive_names = query_with(_FLAGSHIP)(_adaptive("select_adaptive_names", "names", N))
select_adaptive_topk = query_with(_FLAGSHIP)(_adaptive("select_adaptive_topk", "names", N, bound="topk"))
select_heap_merge = query_with(_FLAGSHIP)(_adaptive("select_heap_merge", "names", N, merge="heap"))
select_skip_merge = query_with(_FLAGSHIP)(_adaptive("select_skip_merge", "names", N, merge="skip"))
select_scan_count = query_with(_FLAGSHIP)(_adaptive("select_scan_count", "names", N, merge="scan"))
select_prefix_merge = query_with(_FLAGSHIP)(_adaptive("select_prefix_merge", "names", N, merge="prefix"))
select_split_merge = query_with(_FLAGSHIP)(_adaptive("select_split_merge", "names", N, merge="split"))
select_multiset = query_with(_FLAGSHIP)(_adaptive("select_multiset", "names", N, multiset=True))
select_adaptive_sentences = query_with(f"WITH {sql.SENTENCES}, {sql.workload('sentences', 60)} {sql.answers('sentences')}")(_adaptive("select_adaptive_sentences", "sentences", 60))
select_adaptive_titles = query_with(f"WITH {sql.TITLES}, {sql.workload('titles', 60)} {sql.answers('titles')}")(_adaptive("select_adaptive_titles", "titles", 60))
select_customer_names = query_with(f"WITH {sql.CUSTOMERS}, {sql.workload('customer_names', 40)} {sql.answers('customer_names')}")(_adaptive("select_customer_names", "customer_names", 40))
select_part_names = query_with(f"WITH {sql.PARTS}, {sql.workload('part_names', 40)} {sql.answers('part_names')}")(_adaptive("select_part_names", "part_names", 40))


@query_with(f"{BASE}, {sql.places('g', 'names', 'sid', 's', 3)}, {sql.places('h', 'queries', 'qid', 'q', 3)} SELECT h.qid, g.sid, count(*) AS cnt FROM h JOIN queries USING (qid) JOIN g ON g.gram = h.gram AND abs(g.slen - h.slen) <= k WHERE h.slen + 1 - (k + 1) * 3 > 0 GROUP BY h.qid, g.sid, h.slen, k HAVING count(*) >= h.slen + 1 - (k + 1) * 3")
def candidates_fixed(spark, sf):
    """Names that share enough 3-grams with a query."""
    queries = asked_of(spark, sf, "names", N)
    grams = query.fixed_query_grams(queries.where(query_bound(F.length("q"), 3, F.col("k")) > 0), 3)
    return query.MERGES["count"](grams, index_of(spark, sf, "names", GramDictionary.fixed(3), "fixed3").postings)


@query_with(f"{ADAPTIVE}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)}, th AS (SELECT q.qid, q.k, {THRESHOLD} AS t FROM queries q JOIN dm_loss l USING (qid)) SELECT qg.qid, sg.sid, count(*) AS cnt FROM qg JOIN th USING (qid) JOIN sg ON sg.gram = qg.gram AND abs(sg.slen - qg.slen) <= k WHERE t > 0 GROUP BY qg.qid, sg.sid, t HAVING count(*) >= t")
def candidates_adaptive(spark, sf):
    """Names that share enough variable-length grams with a query."""
    made = index_of(spark, sf, "names")
    return query.candidates(made, query.profile_queries(asked_of(spark, sf, "names", N), made))


@query_with(f"WITH {sql.NAMES}, {DICT}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)} SELECT sid, CAST(pos AS INTEGER) AS pos, gram FROM sg")
def adaptive_grams_names(spark, sf):
    """Variable-length grams of names by relational operators."""
    own = _names(spark, sf)
    dictionary = frequent_of(spark, sf, "names")
    return adaptive.decompose_rows(own, dictionary.to_df(spark), Q_MIN, dictionary.q_max).select("sid", "pos", "gram")


@query_with(f"WITH {sql.NAMES}, {DICT}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)} SELECT gram, count(*) AS n FROM sg GROUP BY gram")
def adaptive_postings_size(spark, sf):
    """List lengths of the variable-length index (Arrow decomposition)."""
    own = _names(spark, sf)
    return index.build(own, frequent_of(spark, sf, "names")).lists.select("gram", "n")


@query_with(f"WITH {sql.NAMES}, {DICT} SELECT d.gram, count(*) AS n FROM dict d JOIN (SELECT substr(s, i, n) AS gram FROM (SELECT *, unnest(range({Q_MIN + 1}, {Q_MAX + 1})) AS n FROM (SELECT s, unnest(range(1, length(s) + 1)) AS i FROM names)) WHERE i + n - 1 <= length(s)) o USING (gram) GROUP BY d.gram")
def complete_postings_size(spark, sf):
    """Complete-list lengths of the listed grams."""
    own = _names(spark, sf)
    return index.complete(own, frequent_of(spark, sf, "names").to_df(spark)).groupBy("gram").agg(F.count("*").alias("n"))


def _joined(x):
    return F.array_join(x.cast("array<string>"), ",")


@query_with(f"{ADAPTIVE} SELECT qid, string_agg(CAST(b AS VARCHAR), ',' ORDER BY i) AS damage, string_agg(CAST(r AS VARCHAR), ',' ORDER BY i) AS reach FROM dm GROUP BY qid")
def damage_vectors(spark, sf):
    """Damage and reach of every position of the queries."""
    d = drawn_names(spark, sf).select("qid", bounds.damage(F.col("q"), frequent_of(spark, sf, "names")).alias("d"))
    return d.select("qid", _joined(F.col("d.damage")).alias("damage"), _joined(F.col("d.reach")).alias("reach"))


def _losses(asked: DataFrame, spark, sf) -> DataFrame:
    return asked.select("qid", bounds.damage(F.col("q"), frequent_of(spark, sf, "names")).alias("d"))


@query_with(f"{ADAPTIVE} SELECT qid, CAST(topk1 AS INTEGER) AS l1, CAST(topk2 AS INTEGER) AS l2, CAST(topk3 AS INTEGER) AS l3 FROM dm_loss")
def loss_topk(spark, sf):
    """Sum-of-largest losses, by built-in functions."""
    return _losses(drawn_names(spark, sf), spark, sf).withColumn("l", bounds.loss_topk(F.col("d.damage"), 3)).select("qid", *(F.element_at("l", k + 1).alias(f"l{k}") for k in (1, 2, 3)))


@query_with(f"{ADAPTIVE} SELECT qid, CAST(dp1 AS INTEGER) AS l1, CAST(dp2 AS INTEGER) AS l2, CAST(dp3 AS INTEGER) AS l3 FROM dm_loss")
def loss_dp(spark, sf):
    """Dynamic-programming losses, by built-in functions."""
    return _losses(drawn_names(spark, sf), spark, sf).withColumn("l", bounds.loss_dp(F.col("d.damage"), F.col("d.reach"), 3)).select("qid", *(F.element_at("l", k + 1).alias(f"l{k}") for k in (1, 2, 3)))


@query_with(f"{ADAPTIVE} SELECT k, round(avg(n_grams - least(n_grams, topk)), 6) AS t_topk, round(avg(n_grams - least(n_grams, dp)), 6) AS t_dp FROM (SELECT n_grams, unnest([1, 2, 3]) AS k, unnest([topk1, topk2, topk3]) AS topk, unnest([dp1, dp2, dp3]) AS dp FROM dm_loss) GROUP BY k")
def threshold_topk_vs_dp(spark, sf):
    """Mean thresholds of the workload for k = 1, 2, 3 by both bounds."""
    own = _names(spark, sf)
    p = asked_of(spark, sf, "names", N).select(adaptive.profile(F.col("q"), frequent_of(spark, sf, "names"), 3).alias("p"))
    per = p.select(F.size("p.grams").alias("n"), "p", F.explode(F.array(*map(F.lit, (1, 2, 3)))).alias("k"))
    t = lambda how: F.round(F.avg(bounds.threshold(F.col("n"), F.col(f"p.loss_{how}"), F.col("k"))), 6)
    return per.groupBy("k").agg(t("topk").alias("t_topk"), t("dp").alias("t_dp"))


NEXT = f"best AS (SELECT gram AS g, substr(gram, 1, {Q_MAX}) AS g1 FROM (SELECT substr(s, i, {Q_MAX + 1}) AS gram FROM (SELECT s, unnest(range(1, length(s) - {Q_MAX - 1})) AS i FROM names WHERE length(s) > {Q_MAX})) WHERE substr(gram, 1, {Q_MAX}) IN (SELECT gram FROM dict) GROUP BY gram ORDER BY count(*) DESC, gram LIMIT 1)"
SUFFIX = f"rel AS (SELECT g, g1, coalesce((SELECT x FROM (SELECT substr(g, n) AS x, n FROM best b2, (SELECT unnest(range(2, {Q_MAX + 1})) AS n)) WHERE length(x) = {Q_MIN} OR x IN (SELECT gram FROM dict) ORDER BY n LIMIT 1), '') AS g2 FROM best)"


def next_gram(strings: DataFrame, dictionary: GramDictionary) -> str:
    """The most frequent gram one longer than the dictionary's longest whose parent is in it."""
    n = dictionary.q_max + 1
    grown = fixed_rows(strings, n).where(F.substring("gram", 1, n - 1).isin(*[g for g in dictionary.grams if len(g) == n - 1]))
    return grown.groupBy("gram").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "gram").first().gram


@query_with(f"WITH {sql.NAMES}, {DICT}, {NEXT}, {SUFFIX}, old AS (SELECT gram FROM dict), grown AS (SELECT * FROM old UNION ALL SELECT g FROM best), {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX + 1).replace('FROM dict', 'FROM grown')} SELECT gram, count(*) AS n FROM sg WHERE gram IN (SELECT unnest([g, g1, g2]) FROM rel) GROUP BY gram")
def add_gram_lists(spark, sf):
    """The three lists that change when a longest gram is added, maintained incrementally."""
    own = _names(spark, sf)
    dictionary = frequent_of(spark, sf, "names")
    g = next_gram(own, dictionary)
    grown = effects.add_gram(effects.ListState.start(own, dictionary), g)
    g1, g2 = effects.relatives(dictionary, g)
    return grown.local.where(F.col("gram").isin(*[x for x in (g, g1, g2) if x])).groupBy("gram").agg(F.count("*").alias("n"))


@query_with(
    f"{BASE}, {DICT}, {NEXT}, {SUFFIX}, p AS (SELECT qid, q, unnest(range(1, length(q) + 1)) AS i FROM queries), o AS (SELECT qid, i, substr(q, i, length(g)) = g AS is_g, substr(q, i, length(g1)) = g1 AS is_1, g2 <> '' AND substr(q, i + length(g) - length(g2), length(g2)) = g2 AND i + length(g) - 1 <= length(q) AS is_2 FROM p, rel), "
    f"t AS (SELECT qid, i, substr(q, i, length(g2)) = g2 AND g2 <> '' AND NOT (i > length(g) - length(g2) AND substr(q, i - length(g) + length(g2), length(g)) = g) AS stray FROM p, rel), "
    f"n AS (SELECT qid, count(*) FILTER (is_g) AS n_g, count(*) FILTER (is_1 AND NOT is_g) AS n_1 FROM o GROUP BY qid), m AS (SELECT qid, count(*) FILTER (stray) AS n_2 FROM t GROUP BY qid) "
    f"SELECT CAST(CASE WHEN n_g > 0 THEN 3 WHEN n_1 > 0 AND n_2 > 0 THEN 4 WHEN n_1 > 0 OR n_2 > 0 THEN 2 ELSE 1 END AS INTEGER) AS impact, count(*) AS n FROM n JOIN m USING (qid) GROUP BY 1"
)
def impact_cases(spark, sf):
    """How many queries of the workload fall into each impact case of the next gram."""
    own = _names(spark, sf)
    dictionary = frequent_of(spark, sf, "names")
    g = next_gram(own, dictionary)
    return effects.classify(asked_of(spark, sf, "names", N), g, *effects.relatives(dictionary, g)).groupBy("impact").agg(F.count("*").alias("n"))


LEVEL_Q = 3
GAIN = f"""{BASE}, {sql.places('three', 'names', 'sid', 's', LEVEL_Q)}, {sql.places('four', 'names', 'sid', 's', LEVEL_Q + 1)}, {sql.places('q3', 'queries', 'qid', 'q', LEVEL_Q)}, {sql.places('q4', 'queries', 'qid', 'q', LEVEL_Q + 1)},
l AS (SELECT gram, count(*) AS n FROM three GROUP BY gram),
cand AS (SELECT gram AS g, substr(gram, 1, {LEVEL_Q}) AS g1, substr(gram, 2) AS g2, count(*) AS c_size FROM four GROUP BY gram),
own AS (SELECT g, qid, pos FROM cand JOIN q4 ON q4.gram = g),
heads AS (SELECT g, q3.qid, q3.pos FROM cand JOIN q3 ON q3.gram = g1 WHERE NOT EXISTS (SELECT 1 FROM own o WHERE o.g = cand.g AND o.qid = q3.qid AND o.pos = q3.pos)),
tails AS (SELECT g, q3.qid, q3.pos FROM cand JOIN q3 ON q3.gram = g2 WHERE g1 <> g2 AND NOT EXISTS (SELECT 1 FROM own o WHERE o.g = cand.g AND o.qid = q3.qid AND o.pos = q3.pos - 1)),
per AS (SELECT g, qid, sum(n) AS n, sum(a) AS a, sum(b) AS b FROM (SELECT g, qid, 1 AS n, 0 AS a, 0 AS b FROM own UNION ALL SELECT g, qid, 0, 1, 0 FROM heads UNION ALL SELECT g, qid, 0, 0, 1 FROM tails) GROUP BY g, qid),
pc AS (SELECT g, CAST(sum(CASE WHEN n = 0 AND a > 0 AND b > 0 THEN 0 ELSE a + b END) AS BIGINT) AS p2, CAST(sum(n) AS BIGINT) AS p3, CAST(sum(CASE WHEN n = 0 AND a > 0 AND b > 0 THEN least(a, b) ELSE 0 END) AS BIGINT) AS p4 FROM per GROUP BY g),
sized AS (SELECT g, c_size, a.n AS l1_size, CASE WHEN g1 = g2 THEN 0 ELSE b.n END AS l2_size, coalesce(p2, 0) AS p2, coalesce(p3, 0) AS p3, coalesce(p4, 0) AS p4 FROM cand JOIN l a ON a.gram = g1 JOIN l b ON b.gram = g2 LEFT JOIN pc USING (g))
SELECT g, c_size, l1_size, l2_size, p2, p3, p4, CAST(p2 * c_size + p3 * (l1_size + l2_size - c_size) + p4 * 2 * c_size AS BIGINT) AS gain FROM sized"""


def level_table(spark: SparkSession, sf: str) -> DataFrame:
    """The builder's candidates one longer than ``LEVEL_Q`` over all names, with sizes and case counts."""
    own = _names(spark, sf)
    spots = index.build_fixed(own, LEVEL_Q).select("gram", "sid", "pos")
    listed = spark.createDataFrame([], "gram string")
    return builder.candidate_table(builder.level_candidates(spots, own), spots, listed, asked_of(spark, sf, "names", N), LEVEL_Q, GramDictionary(LEVEL_Q))


@query_with(GAIN)
def list_gain_per_candidate(spark, sf):
    """The list part of the cost model for every 4-gram of names over the 3-gram dictionary."""
    gain = cost.list_gain_column(F.col("p2"), F.col("p3"), F.col("p4"), F.col("c_size"), F.col("l1_size"), F.col("l2_size"), F.lit(1), 1)
    return level_table(spark, sf).select("g", "c_size", "l1_size", "l2_size", "p2", "p3", "p4", gain.cast("long").alias("gain"))


@query_with(f"{GAIN.rsplit('SELECT', 1)[0]}SELECT g, p2, p3, p4 FROM pc")
def case_counts_per_query(spark, sf):
    """The case counts of the same candidates by going through the queries one by one."""
    named = [(r.g, r.g1, r.g2) for r in level_table(spark, sf).select("g", "g1", "g2").collect()]  # the 4-grams of a bounded workload's level
    return cost.case_counts_per_query(asked_of(spark, sf, "names", N), named)


def _trace(spark, sf, ratio: float, max_len: int) -> builder.BuildResult:
    make = lambda: builder.build(_names(spark, sf), asked_of(spark, sf, "names", N), LEVEL_Q, ratio, mode="level", max_len=max_len, evaluator="lists")
    return once(spark, ("trace", sf, ratio, max_len), make)


TRACED = "level, g, g1, g2, c_size, CAST(l1_size AS BIGINT) AS l1_size, CAST(l2_size AS BIGINT) AS l2_size, p2, p3, p4, round(gain, 4) AS gain, accepted"


@query_with(f"{BASE}, {sql.level_trace('names', 'queries', LEVEL_Q, 1, 1.0)} SELECT g, accepted FROM trace")
def builder_level1(spark, sf):
    """The builder's decisions on its first level."""
    return _trace(spark, sf, 1.0, LEVEL_Q + 1).table.select("g", "accepted")


@query_with(f"{BASE}, {sql.level_trace('names', 'queries', LEVEL_Q, 3, 0.5)} SELECT {TRACED} FROM trace")
def builder_full_trace(spark, sf):
    """Every decision of the level-wise builder on half of the names, scored by list savings."""
    return _trace(spark, sf, 0.5, LEVEL_Q + 3).table.select(*(F.round("gain", 4).alias("gain") if x == "gain" else F.col(x) for x in builder.COLUMNS if x != "ord"))


@query_with(f"{BASE}, {sql.level_trace('names', 'queries', LEVEL_Q, 2, 1.0)}, {sql.decomposed('fin', 'names', 'sid', 's', LEVEL_Q, LEVEL_Q + 2).replace('FROM dict)', 'FROM listed)')} SELECT gram, count(*) AS n FROM fin GROUP BY gram")
def builder_full_index(spark, sf):
    """List lengths of the index that the builder leaves when its sample is the whole collection."""
    built = _trace(spark, sf, 1.0, LEVEL_Q + 2)
    return built.index(_names(spark, sf)).lists.select("gram", "n")


@query_with()
def builder_estimate_trace(spark, sf):
    """Every decision of the level-wise builder with the candidate saving as well."""
    return builder.build(_names(spark, sf), asked_of(spark, sf, "names", N), LEVEL_Q, 0.5, mode="level", max_len=LEVEL_Q + 2).table


@query_with()
def builder_sequential_trace(spark, sf):
    """Every decision of the literal builder on a tenth of the names."""
    return builder.build(_names(spark, sf), asked_of(spark, sf, "names", N), 3, 0.1).table


def _freq_sql(q_min: int, q_max: int, t: int) -> str:
    steps = [f"w AS (SELECT substr(s, i, {q_max}) AS w, count(*) AS n FROM (SELECT s, unnest(range(1, length(s) - {q_min} + 2)) AS i FROM names WHERE length(s) >= {q_min}) GROUP BY 1)", f"nodes AS (SELECT substr(w, 1, m) AS gram, sum(n) AS freq, sum(CASE WHEN m = length(w) THEN n ELSE 0 END) AS ending FROM (SELECT *, unnest(range({q_min}, length(w) + 1)) AS m FROM w) GROUP BY 1)", f"alive{q_min} AS (SELECT * FROM nodes WHERE length(gram) = {q_min})"]
    for n in range(q_min, q_max):
        steps.append(f"alive{n + 1} AS (SELECT gram, freq, ending FROM (SELECT c.*, p.ending AS own, sum(c.freq) OVER (PARTITION BY p.gram ORDER BY c.freq, c.gram ROWS UNBOUNDED PRECEDING) AS run FROM nodes c JOIN alive{n} p ON p.gram = substr(c.gram, 1, {n}) WHERE length(c.gram) = {n + 1} AND p.freq > {t}) WHERE own + run > {t})")
    return f"WITH {sql.NAMES}, " + ", ".join(steps) + " " + " UNION ALL ".join(f"SELECT gram FROM alive{n}" for n in range(q_min + 1, q_max + 1))


@query_with(_freq_sql(3, 6, 100))
def freq_dictionary(spark, sf):
    """The frequency-threshold dictionary of names, shortest lists first (then the greedy rule is a running sum)."""
    own = _names(spark, sf)
    return freq_builder.surviving(freq_builder.node_counts(freq_builder.windows(own, 3, 6), 3, 6), 3, 6, 100, "short")


def _freq_long_sql(q_min: int, q_max: int, t: int) -> str:
    """Longest lists first: a child is dropped if it still fits, so the fold goes child by child in a recursion."""
    whole = _freq_sql(q_min, q_max, t)
    steps = [whole[: whole.index(f", alive{q_min} AS")].replace("WITH ", "WITH RECURSIVE ", 1), f"alive{q_min} AS (SELECT * FROM nodes WHERE length(gram) = {q_min})"]
    for n in range(q_min, q_max):
        steps += [
            f"kid{n} AS (SELECT p.gram AS parent, c.gram, c.freq, c.ending, p.ending AS own, row_number() OVER (PARTITION BY p.gram ORDER BY c.freq DESC, c.gram) AS r FROM nodes c JOIN alive{n} p ON p.gram = substr(c.gram, 1, {n}) WHERE length(c.gram) = {n + 1} AND p.freq > {t})",
            f"fold{n} AS (SELECT parent, CAST(0 AS BIGINT) AS r, CAST(max(own) AS HUGEINT) AS held, false AS kept, '' AS gram, CAST(0 AS HUGEINT) AS freq, CAST(0 AS HUGEINT) AS ending FROM kid{n} GROUP BY parent UNION ALL SELECT k.parent, k.r, CASE WHEN f.held + k.freq <= {t} THEN f.held + k.freq ELSE f.held END, f.held + k.freq > {t}, k.gram, k.freq, k.ending FROM fold{n} f JOIN kid{n} k ON k.parent = f.parent AND k.r = f.r + 1)",
            f"alive{n + 1} AS (SELECT gram, freq, ending FROM fold{n} WHERE kept)",
        ]
    return ", ".join(steps) + " " + " UNION ALL ".join(f"SELECT gram FROM alive{n}" for n in range(q_min + 1, q_max + 1))


@query_with(_freq_long_sql(3, 6, 100))
def freq_dictionary_long(spark, sf):
    """The frequency-threshold dictionary, longest lists first (the published setting)."""
    own = _names(spark, sf)
    return freq_builder.surviving(freq_builder.node_counts(freq_builder.windows(own, 3, 6), 3, 6), 3, 6, 100, "long")


@query_with(f"WITH {sql.PARTS}, {sql.WORDS}, d AS (SELECT DISTINCT lower(s) AS s FROM part_names) SELECT p.s AS part, w.s AS word, CAST(levenshtein(p.s, w.s) AS INTEGER) AS dist FROM d p JOIN words w ON abs(length(p.s) - length(w.s)) <= 3 AND levenshtein(p.s, w.s) <= 3")
def link_parts_words(spark, sf):
    """Record linkage: distinct part names and words within distance three."""
    parts = c.part_names(spark, sf).select(F.lower("s").alias("s")).distinct().select(F.xxhash64("s").alias("sid"), "s")
    words = collection(spark, sf, "words")
    pairs = query.join(parts, index.build(words, GramDictionary.fixed(2)), 3)
    named = pairs.join(parts.select(F.col("sid").alias("lid"), F.col("s").alias("part")), "lid")
    return named.join(words.select(F.col("sid").alias("rid"), F.col("s").alias("word")), "rid").select("part", "word", "dist")


SUGGEST = f"WITH {sql.WORDS}, freq AS (SELECT s, count(*) AS freq FROM (SELECT unnest(string_split_regex(lower(text), '[^a-z]+')) AS s FROM documents) WHERE length(s) >= 4 GROUP BY s), {sql.workload('words', 40, k_max=2)}"


@query_with(f"{SUGGEST} SELECT qid, CAST(r AS INTEGER) AS rank, s, dist, freq FROM (SELECT q.qid, w.s, CAST(levenshtein(q.q, w.s) AS INTEGER) AS dist, freq, row_number() OVER (PARTITION BY q.qid ORDER BY levenshtein(q.q, w.s), freq DESC, w.s) AS r FROM queries q JOIN words w ON abs(length(q.q) - length(w.s)) <= 2 AND levenshtein(q.q, w.s) <= 2 JOIN freq USING (s)) WHERE r <= 3")
def suggest_words(spark, sf):
    """Spelling suggestions: the three nearest words, frequent ones first."""
    words = collection(spark, sf, "words")
    freq = spark.read.parquet(f"{sf}/documents.parquet").select(F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("s")).where("length(s) >= 4").groupBy("s").agg(F.count("*").alias("freq"))
    queries = workload.make(words, 40, k_max=2)
    return query.suggest(index.build(words, GramDictionary.fixed(2), 2).cached(), queries, 3, 2, freq)


SETS = f"WITH {sql.TITLES}, a AS (SELECT sid, s, (SELECT list(DISTINCT substr(s, i, 3)) FROM (SELECT unnest(range(1, length(s) - 1)) AS i)) AS g FROM titles WHERE length(s) >= 3), p AS (SELECT x.sid AS sid, len(list_intersect(x.g, y.g)) AS common, len(x.g) AS m, len(y.g) AS n FROM a x JOIN a y ON y.sid = x.sid + 1)"


def _neighbours(spark, sf) -> DataFrame:
    t = c.titles(spark, sf).where("length(s) >= 3")
    return t.join(t.select((F.col("sid") - 1).alias("sid"), F.col("s").alias("t")), "sid")


@query_with(f"{SETS} SELECT sid, round(CAST(common AS DOUBLE) / (m + n - common), 6) AS jaccard FROM p")
def jaccard_titles(spark, sf):
    """Jaccard similarity of neighbouring titles' 3-gram sets."""
    return _neighbours(spark, sf).select("sid", F.round(similarity.jaccard(F.col("s"), F.col("t"), 3), 6).alias("jaccard"))


@query_with(f"{SETS} SELECT sid, round(common / sqrt(CAST(m AS DOUBLE) * n), 6) AS cosine FROM p")
def cosine_titles(spark, sf):
    """Cosine similarity of the same sets."""
    return _neighbours(spark, sf).select("sid", F.round(similarity.cosine(F.col("s"), F.col("t"), 3), 6).alias("cosine"))


# --- operators around the methods ---------------------------------------------------------------------------------


@query_with(f"WITH {sql.NAMES} SELECT length(s) AS slen, substr(s, 1, 1) AS head, count(*) AS n, grouping_id(length(s), substr(s, 1, 1)) AS gid FROM names GROUP BY ROLLUP (length(s), substr(s, 1, 1))")
def agg_rollup_lengths(spark, sf):
    """Names by length and first letter with subtotals."""
    own = _names(spark, sf).select(F.length("s").alias("slen"), F.substring("s", 1, 1).alias("head"))
    return own.rollup("slen", "head").agg(F.count("*").alias("n"), F.grouping_id().alias("gid")).select(F.col("slen").cast("long").alias("slen"), "head", "n", "gid")


@query_with(f"{BASE} SELECT k, length(q) AS qlen, count(*) AS n FROM queries GROUP BY CUBE (k, length(q))")
def agg_cube_workload(spark, sf):
    """The workload by k and length, all groupings."""
    return drawn_names(spark, sf).select("k", F.length("q").cast("long").alias("qlen")).cube("k", "qlen").agg(F.count("*").alias("n"))


@query_with(f"{BASE} SELECT length(q) AS qlen, count(*) FILTER (k = 1) AS k1, count(*) FILTER (k = 2) AS k2, count(*) FILTER (k = 3) AS k3 FROM queries GROUP BY 1")
def agg_pivot_workload(spark, sf):
    """Queries by length, a column for each k."""
    return drawn_names(spark, sf).groupBy(F.length("q").cast("long").alias("qlen")).pivot("k", [1, 2, 3]).agg(F.count(F.lit(1))).fillna(0).toDF("qlen", "k1", "k2", "k3")


@query_with(f"WITH {sql.NAMES}, {sql.places('g', 'names', 'sid', 's', 3)}, l AS (SELECT gram, count(*) AS n FROM g GROUP BY gram) SELECT gram, n, rank() OVER (ORDER BY n DESC) AS rnk FROM l QUALIFY row_number() OVER (ORDER BY n DESC, gram) <= 25")
def topk_longest_lists(spark, sf):
    """The 25 longest lists of the 3-gram index."""
    lists = index.build_fixed(_names(spark, sf), 3).groupBy("gram").agg(F.count("*").alias("n"))
    top = lists.orderBy(F.desc("n"), "gram").limit(25)  # a top-k report
    return top.withColumn("rnk", F.rank().over(Window.orderBy(F.desc("n"))).cast("long"))


@query_with(f"WITH {sql.NAMES}, {sql.places('a', 'names', 'sid', 's', 3)}, {sql.SOURCES['customer_names']}, {sql.places('b', 'customer_names', 'sid', 's', 3)} SELECT kind, count(*) AS n FROM ((SELECT 'names_only' AS kind, gram FROM (SELECT gram FROM a EXCEPT SELECT gram FROM b)) UNION ALL (SELECT 'both', gram FROM (SELECT gram FROM a INTERSECT SELECT gram FROM b)) UNION ALL (SELECT 'either', gram FROM (SELECT gram FROM a UNION SELECT gram FROM b))) GROUP BY kind")
def setop_grams(spark, sf):
    """Grams of two collections: difference, intersection, union."""
    a, b = (fixed_rows(t(spark, sf), 3).select("gram").distinct() for t in (c.names, c.customer_names))
    parts = {"names_only": a.subtract(b), "both": a.intersect(b), "either": a.union(b).distinct()}
    return reduce(DataFrame.union, [d.select(F.lit(k).alias("kind"), "gram") for k, d in parts.items()]).groupBy("kind").agg(F.count("*").alias("n"))


@query_with("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def json_props(spark, sf):
    """Events by a number inside their JSON."""
    return spark.read.parquet(f"{sf}/events.parquet").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k"), "event_type").agg(F.count("*").alias("n"))


@query_with("SELECT event_type, date_trunc('hour', ts) AS hour, count(*) AS n, count(DISTINCT user_id) AS users, round(avg(value), 6) AS mean FROM events GROUP BY 1, 2")
def window_rate(spark, sf):
    """Query events by hour and type."""
    e = spark.read.parquet(f"{sf}/events.parquet")
    return e.groupBy("event_type", F.date_trunc("hour", "ts").alias("hour")).agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"), F.round(F.avg("value"), 6).alias("mean"))


@query_with("SELECT event_id, user_id, epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nth FROM events")
def window_gaps(spark, sf):
    """Time since each user's previous event."""
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    gap = F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag(F.col("ts").cast("timestamp")).over(own))
    return spark.read.parquet(f"{sf}/events.parquet").select("event_id", "user_id", gap.alias("gap"), F.row_number().over(own).cast("long").alias("nth"))


@query_with("SELECT e.event_id, v.version FROM events e ASOF JOIN (SELECT ts, max(event_id) AS version FROM events WHERE event_id % 500 = 7 GROUP BY ts) v ON e.ts >= v.ts")
def asof_versions(spark, sf):
    """The dictionary version in force at each query event."""
    from fuzzygram.streaming.stream import asof_dictionary

    e = spark.read.parquet(f"{sf}/events.parquet")
    versions = e.where("event_id % 500 = 7").groupBy("ts").agg(F.max("event_id").alias("version"))  # events that stand for releases, named by their ids
    return asof_dictionary(e.select("event_id", "ts"), versions)


@query_with("SELECT a.event_id AS first_id, b.event_id AS next_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = b.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def interval_requeries(spark, sf):
    """Events that a user repeats within ten minutes."""
    from fuzzygram.streaming.stream import requery_pairs

    e = spark.read.parquet(f"{sf}/events.parquet")
    return requery_pairs(e.withColumn("q", F.col("event_type")), minutes=10)


@query_with("WITH c AS (SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1), s AS (SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY 1) SELECT coalesce(c.n_name, s.n_name) AS n_name, coalesce(customers, 0) AS customers, coalesce(suppliers, 0) AS suppliers FROM c FULL JOIN s ON c.n_name = s.n_name")
def full_join_counts(spark, sf):
    """Customers and suppliers by nation, either side kept."""
    nation = spark.read.parquet(f"{sf}/nation.parquet")
    count = lambda t, key, name: spark.read.parquet(f"{sf}/{t}.parquet").join(nation, F.col(key) == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias(name))
    return count("customer", "c_nationkey", "customers").join(count("supplier", "s_nationkey", "suppliers"), "n_name", "full_outer").fillna(0)


@query_with(f"WITH {sql.NAMES} SELECT sid, s FROM names WHERE {sql.step(sql.step('sid', 3), 4)} < {int(0.1 * 2147483648)}")
def sample_names(spark, sf):
    """A tenth of the names by the builder's pseudo-random order."""
    return builder.sample(_names(spark, sf), 0.1)


ENLARGED = f"WITH {sql.CUSTOMERS} SELECT sid * 3 AS sid, s FROM customer_names UNION ALL {sql.edited('customer_names', 1, 2)} UNION ALL {sql.edited('customer_names', 2, 2)}"


@query_with(ENLARGED)
def enlarged_collection(spark, sf):
    """Customer names with two edited versions of each."""
    return workload.enlarge(c.customer_names(spark, sf), 2)


@query_with(f"{BASE} SELECT qid, " + ", ".join(f"CAST(greatest(length(q), length(s)) + 1 - (k + 1) * {n} AS INTEGER) AS t{n}" for n in (2, 3, 4)) + " FROM queries JOIN names ON sid = source_sid")
def share_bound_pairs(spark, sf):
    """Share bounds from both lengths, for each query and the name it was made from."""
    both = asked_of(spark, sf, "names", N).join(_names(spark, sf).select(F.col("sid").alias("source_sid"), "s"), "source_sid")
    return both.select("qid", *(pair_bound(F.length("q"), F.length("s"), n, F.col("k")).alias(f"t{n}") for n in (2, 3, 4)))


@query_with(f"{BASE}, nl AS (SELECT sid, ch, count(*) AS n FROM (SELECT sid, unnest(string_split(s, '')) AS ch FROM names) GROUP BY ALL), ql AS (SELECT qid, ch, count(*) AS n FROM (SELECT qid, unnest(string_split(q, '')) AS ch FROM queries) GROUP BY ALL), pairs AS (SELECT qid, q, k, sid, s FROM queries JOIN names ON abs(length(q) - length(s)) <= k), shared AS (SELECT p.qid, p.sid, sum(least(a.n, b.n)) AS c FROM pairs p JOIN ql a ON a.qid = p.qid JOIN nl b ON b.sid = p.sid AND b.ch = a.ch GROUP BY 1, 2) SELECT qid, count(*) AS n FROM pairs LEFT JOIN shared USING (qid, sid) WHERE length(q) - coalesce(c, 0) <= k AND length(s) - coalesce(c, 0) <= k GROUP BY qid")
def charbag_filter_pairs(spark, sf):
    """Names that pass each query's length and character filters."""
    bands = asked_of(spark, sf, "names", N).select("qid", "q", "k", F.explode(F.sequence(F.length("q") - F.col("k"), F.length("q") + F.col("k"))).alias("slen"))
    pairs = _names(spark, sf).withColumn("slen", F.length("s")).join(bands, "slen")
    return pairs.where(charbag_ok(F.col("q"), F.col("s"), F.col("k"))).groupBy("qid").agg(F.count("*").alias("n"))


LEFT = f"{BASE}, {DICT}, {sql.decomposed('qg', 'queries', 'qid', 'q', Q_MIN, Q_MAX)}, {sql.damages('dm', 'qg', 'queries', 'qid', 'q', Q_MAX, 'left')}"


@query_with(f"{LEFT} SELECT qid, string_agg(CAST(b AS VARCHAR), ',' ORDER BY i) AS damage, string_agg(CAST(r AS VARCHAR), ',' ORDER BY i) AS reach FROM dm GROUP BY qid")
def damage_left(spark, sf):
    """The one-sided damage vectors of the queries (for inspection: not a sound bound)."""
    d = drawn_names(spark, sf).select("qid", bounds.damage(F.col("q"), frequent_of(spark, sf, "names"), "left").alias("d"))
    return d.select("qid", _joined(F.col("d.damage")).alias("damage"), _joined(F.col("d.reach")).alias("reach"))


@query_with(f"{ADAPTIVE} SELECT qid, CAST(i AS INTEGER) AS i, coalesce(string_agg(gram || '@' || pos, ',' ORDER BY pos) FILTER (hit), '') AS grams FROM dm_g GROUP BY qid, i")
def affected_sets(spark, sf):
    """The grams that edits at each position of the queries may destroy."""
    hit = asked_of(spark, sf, "names", N).select("qid", F.posexplode(bounds.affected(F.col("q"), frequent_of(spark, sf, "names"))).alias("i", "hit"))
    return hit.select("qid", (F.col("i") + 1).alias("i"), F.array_join(F.transform("hit", lambda g: F.concat_ws("@", g["gram"], g["pos"])), ",").alias("grams"))


def _matrix_row(k: int) -> str:
    return f"SELECT qid, {k} AS edits, '0,' || string_agg(CAST(w{k} AS VARCHAR), ',' ORDER BY i) AS losses FROM dm_{k} GROUP BY qid"


@query_with(f"{ADAPTIVE} {_matrix_row(1)} UNION ALL {_matrix_row(2)} UNION ALL {_matrix_row(3)}")
def loss_matrix(spark, sf):
    """The whole dynamic programme: worst losses of 1, 2, 3 edits within each prefix of the queries."""
    rows = _losses(drawn_names(spark, sf), spark, sf).select("qid", F.posexplode(bounds.loss_matrix(F.col("d.damage"), F.col("d.reach"), 3)).alias("edits", "row"))
    return rows.where("edits > 0").select("qid", "edits", _joined(F.col("row")).alias("losses"))


@query_with(f"WITH {sql.NAMES}, {DICT}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)}, cmp AS (SELECT d.gram, count(*) AS n FROM dict d JOIN (SELECT substr(s, i, n) AS gram FROM (SELECT *, unnest(range({Q_MIN + 1}, {Q_MAX + 1})) AS n FROM (SELECT s, unnest(range(1, length(s) + 1)) AS i FROM names)) WHERE i + n - 1 <= length(s)) o USING (gram) GROUP BY d.gram), loc AS (SELECT gram, count(*) AS n FROM sg GROUP BY gram) SELECT gram, cmp.n AS on_complete, coalesce(loc.n, 0) AS on_local, CAST(0 AS BIGINT) AS outside FROM cmp LEFT JOIN loc USING (gram)")
def containment(spark, sf):
    """Local entries of every listed gram are on its complete list: sizes of both, and local entries that aren't."""
    whole = index.complete(_names(spark, sf), frequent_of(spark, sf, "names").to_df(spark)).withColumn("c", F.lit(1))
    local = index_of(spark, sf, "names").postings.select("gram", "sid", "pos").join(frequent_of(spark, sf, "names").to_df(spark).select("gram"), "gram").withColumn("l", F.lit(1))
    both = whole.join(local, ["gram", "sid", "pos"], "full_outer")
    return both.groupBy("gram").agg(F.count("c").alias("on_complete"), F.count("l").alias("on_local"), F.count_if(F.col("c").isNull()).alias("outside"))


UNLISTED = "more AS (SELECT gram AS g FROM (SELECT substr(s, i, 3) AS gram FROM (SELECT s, unnest(range(1, length(s) - 1)) AS i FROM names WHERE length(s) >= 3)) WHERE gram NOT IN (SELECT gram FROM dict) GROUP BY gram ORDER BY count(*) DESC, gram LIMIT 1)"


@query_with(f"WITH {sql.NAMES}, {DICT}, {UNLISTED}, grown AS (SELECT gram FROM dict UNION ALL SELECT g FROM more), {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX).replace('FROM dict)', 'FROM grown)')} SELECT gram, count(*) AS n FROM sg GROUP BY gram")
def add_gram_general(spark, sf):
    """All lists after a gram is added that isn't a longest one."""
    own, dictionary = _names(spark, sf), frequent_of(spark, sf, "names")
    g = fixed_rows(own, 3).where(~F.col("gram").isin(*[x for x in dictionary.grams if len(x) == 3])).groupBy("gram").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "gram").first().gram
    return effects.add_gram(effects.ListState.start(own, dictionary), g, general=True).local.groupBy("gram").agg(F.count("*").alias("n"))


@query_with(f"WITH {sql.CUSTOMERS}, grown AS (SELECT '000' AS gram), {sql.decomposed('sg', 'customer_names', 'sid', 's', 2, 3).replace('FROM dict)', 'FROM grown)')} SELECT gram, count(*) AS n FROM sg WHERE gram IN ('000', '00') GROUP BY gram")
def add_gram_run(spark, sf):
    """A run of one character, whose parent and suffix are the same list."""
    grown = effects.add_gram(effects.ListState.start(c.customer_names(spark, sf), GramDictionary(2)), "000")
    return grown.local.where("gram in ('000', '00')").groupBy("gram").agg(F.count("*").alias("n"))


GROWN = f"{BASE}, {DICT}, {NEXT}, {SUFFIX}, grown AS (SELECT gram FROM dict UNION ALL SELECT g FROM best), gpfx AS (SELECT DISTINCT substr(gram, 1, n) AS p FROM (SELECT gram, unnest(range(1, length(gram))) AS n FROM grown)), gsfx AS (SELECT DISTINCT substr(gram, n + 1) AS p FROM (SELECT gram, unnest(range(1, length(gram))) AS n FROM grown))"


def _under_grown(text: str) -> str:
    return text.replace("FROM dict)", "FROM grown)").replace("FROM pfx)", "FROM gpfx)").replace("FROM sfx)", "FROM gsfx)")


DELTA = f"{GROWN}, {sql.decomposed('qg', 'queries', 'qid', 'q', Q_MIN, Q_MAX)}, {_under_grown(sql.decomposed('ag', 'queries', 'qid', 'q', Q_MIN, Q_MAX + 1))}, {sql.damages('dm', 'qg', 'queries', 'qid', 'q', Q_MAX)}, {_under_grown(sql.damages('am', 'ag', 'queries', 'qid', 'q', Q_MAX + 1))}"
DP_OF = "CASE q.k WHEN 1 THEN {0}.dp1 WHEN 2 THEN {0}.dp2 ELSE {0}.dp3 END"


def _next(spark, sf) -> tuple[GramDictionary, str]:
    """The dictionary of frequent grams and the gram that is tried next."""
    dictionary = frequent_of(spark, sf, "names")
    return dictionary, once(spark, ("next", sf), lambda: next_gram(_names(spark, sf), dictionary))


@query_with(f"{DELTA}, b AS (SELECT qid, string_agg(gram, ',' ORDER BY pos) AS grams, count(*) AS n FROM qg GROUP BY qid), a AS (SELECT qid, string_agg(gram, ',' ORDER BY pos) AS grams, count(*) AS n FROM ag GROUP BY qid) SELECT qid, coalesce(b.grams, '') AS before, coalesce(a.grams, '') AS after, CAST(coalesce(a.n, 0) - coalesce(b.n, 0) AS INTEGER) AS delta FROM queries LEFT JOIN b USING (qid) LEFT JOIN a USING (qid)")
def query_grams_delta(spark, sf):
    """Every query's grams without and with the next gram."""
    rows = effects.query_grams_delta(asked_of(spark, sf, "names", N), *_next(spark, sf))
    return rows.select("qid", F.array_join("before", ",").alias("before"), F.array_join("after", ",").alias("after"), "delta")


@query_with(f"{DELTA} SELECT q.qid, CAST({DP_OF.format('l')} AS INTEGER) AS loss_before, CAST({DP_OF.format('m')} AS INTEGER) AS loss_after, CAST(greatest(0, l.n_grams - {DP_OF.format('l')}) AS INTEGER) AS t_before, CAST(greatest(0, m.n_grams - {DP_OF.format('m')}) AS INTEGER) AS t_after FROM queries q JOIN dm_loss l USING (qid) JOIN am_loss m USING (qid)")
def threshold_delta(spark, sf):
    """Every query's loss and threshold without and with the next gram."""
    return effects.threshold_delta(asked_of(spark, sf, "names", N), *_next(spark, sf)).select("qid", "loss_before", "loss_after", "t_before", "t_after")


def _candidates_sql(name: str, query_grams: str, string_grams: str, losses: str) -> str:
    return f"{name} AS (SELECT x.qid, y.sid FROM {query_grams} x JOIN (SELECT q.qid, q.k, greatest(0, l.n_grams - {DP_OF.format('l')}) AS t FROM queries q JOIN {losses} l USING (qid)) th USING (qid) JOIN {string_grams} y ON y.gram = x.gram AND abs(y.slen - x.slen) <= th.k WHERE t > 0 GROUP BY x.qid, y.sid, t HAVING count(*) >= t)"


@query_with(
    f"{DELTA}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)}, {_under_grown(sql.decomposed('hg', 'names', 'sid', 's', Q_MIN, Q_MAX + 1))}, {_candidates_sql('cb', 'qg', 'sg', 'dm_loss')}, {_candidates_sql('ca', 'ag', 'hg', 'am_loss')}, "
    "ats AS (SELECT qid, i FROM (SELECT qid, q, unnest(range(1, length(q) + 1)) AS i FROM queries), rel WHERE substr(q, i, length(g)) = g), n0 AS (SELECT qid, count(*) AS n FROM ats GROUP BY qid), "
    "n1 AS (SELECT x.qid, count(*) AS n FROM qg x, rel WHERE x.gram = g1 AND NOT EXISTS (SELECT 1 FROM ats WHERE ats.qid = x.qid AND ats.i = x.pos) GROUP BY x.qid), n2 AS (SELECT x.qid, count(*) AS n FROM qg x, rel WHERE x.gram = g2 AND NOT EXISTS (SELECT 1 FROM ats WHERE ats.qid = x.qid AND ats.i = x.pos - length(g) + length(g2)) GROUP BY x.qid), "
    "cs AS (SELECT qid, CASE WHEN n0.n > 0 THEN 3 WHEN n1.n > 0 AND n2.n > 0 THEN 4 WHEN n1.n > 0 OR n2.n > 0 THEN 2 ELSE 1 END AS impact FROM queries LEFT JOIN n0 USING (qid) LEFT JOIN n1 USING (qid) LEFT JOIN n2 USING (qid)), "
    "bt AS (SELECT coalesce(cb.qid, ca.qid) AS qid, coalesce(cb.sid, ca.sid) AS sid, cb.qid IS NOT NULL AS before, ca.qid IS NOT NULL AS after FROM cb FULL JOIN ca ON cb.qid = ca.qid AND cb.sid = ca.sid), "
    "on1 AS (SELECT DISTINCT sid FROM sg, rel WHERE gram = g1), on2 AS (SELECT DISTINCT sid FROM sg, rel WHERE gram = g2) "
    "SELECT CAST(impact AS INTEGER) AS impact, CASE WHEN contains(names.s, rel.g) THEN 'g' WHEN bt.sid IN (SELECT sid FROM on1) AND bt.sid IN (SELECT sid FROM on2) THEN 'both' WHEN bt.sid IN (SELECT sid FROM on1) THEN 'parent' WHEN bt.sid IN (SELECT sid FROM on2) THEN 'suffix' ELSE 'none' END AS region, CASE WHEN before AND after THEN 'stays' WHEN before THEN 'leaves' ELSE 'enters' END AS transition, count(*) AS n FROM bt JOIN names USING (sid) JOIN cs USING (qid), rel GROUP BY 1, 2, 3"
)
def candidate_delta(spark, sf):
    """How candidates come and go with the next gram, by the query's impact case and the lists that the string was on."""
    return effects.candidate_delta(_names(spark, sf), asked_of(spark, sf, "names", N), *_next(spark, sf))


LISTS = f"{ADAPTIVE}, {sql.decomposed('sg', 'names', 'sid', 's', Q_MIN, Q_MAX)}, ln AS (SELECT gram, count(*) AS n FROM sg GROUP BY gram), th AS (SELECT q.qid, q.k, {THRESHOLD} AS t FROM queries q JOIN dm_loss l USING (qid))"


@query_with(f"{LISTS} SELECT qid, CAST(sum(coalesce(n, 0)) AS BIGINT) AS entries, count(*) AS lists, round(sum(coalesce(n, 0)) * log2(greatest(count(*), 2)), 4) AS merge_cost FROM qg JOIN th USING (qid) LEFT JOIN ln USING (gram) WHERE t > 0 GROUP BY qid")
def list_cost(spark, sf):
    """List entries that each query touches, its lists, and the cost of merging them."""
    return metrics.list_cost(index_of(spark, sf, "names"), asked_of(spark, sf, "names", N)).withColumn("merge_cost", F.round("merge_cost", 4))


@query_with(f"{LISTS}, ic AS (SELECT qid, count(*) AS n FROM (SELECT qg.qid, sg.sid FROM qg JOIN th USING (qid) JOIN sg ON sg.gram = qg.gram AND abs(sg.slen - qg.slen) <= k WHERE t > 0 GROUP BY qg.qid, sg.sid, t HAVING count(*) >= t) GROUP BY qid), an AS (SELECT qid, count(*) AS n FROM ({sql.answers('names')}) GROUP BY qid) SELECT th.qid, CASE WHEN t <= 0 THEN (SELECT count(*) FROM names) ELSE coalesce(ic.n, 0) END AS candidates, coalesce(an.n, 0) AS answers, CASE WHEN t <= 0 THEN (SELECT count(*) FROM names) ELSE coalesce(ic.n, 0) END - coalesce(an.n, 0) AS false_positives FROM th LEFT JOIN ic USING (qid) LEFT JOIN an USING (qid)")
def false_positives(spark, sf):
    """Candidates, answers and candidates that aren't answers, for each query."""
    return metrics.false_positives(index_of(spark, sf, "names"), asked_of(spark, sf, "names", N))


@query_with(f"{BASE}, an AS (SELECT qid, count(*) AS n FROM ({sql.answers('names')}) GROUP BY qid) SELECT qid, coalesce(n, 0) AS by_scan, coalesce(n, 0) AS by_index, CAST(0 AS BIGINT) AS missed FROM queries LEFT JOIN an USING (qid)")
def recall(spark, sf):
    """Answers of a scan, of the index, and those that the index misses."""
    made, asked = index_of(spark, sf, "names"), asked_of(spark, sf, "names", N)
    scan, found = query.scan_select(made.strings, asked).withColumn("a", F.lit(1)), query.select(made, asked).withColumn("b", F.lit(1))
    both = scan.join(found, ["qid", "sid", "dist"], "full_outer").groupBy("qid").agg(F.count("a").alias("by_scan"), F.count("b").alias("by_index"), F.count_if(F.col("a").isNotNull() & F.col("b").isNull()).alias("missed"))
    return asked.select("qid").join(both, "qid", "left").fillna(0, ["by_scan", "by_index", "missed"])


@query_with(f"WITH {sql.NAMES}, {DICT} SELECT CAST(length(gram) AS INTEGER) AS len, count(*) AS n FROM dict GROUP BY 1")
def dict_lengths(spark, sf):
    """Listed grams by length."""
    return spark.createDataFrame(list(metrics.dict_profile(frequent(c.names(spark, sf))).items()), "len int, n long")


@query_with(f"{BASE}, {DICT}, src AS (SELECT qid, s, k FROM queries JOIN names ON sid = source_sid), {sql.decomposed('qg', 'queries', 'qid', 'q', Q_MIN, Q_MAX)}, {sql.decomposed('og', 'src', 'qid', 's', Q_MIN, Q_MAX)}, {sql.damages('od', 'og', 'src', 'qid', 's', Q_MAX)}, gone AS (SELECT a.qid, sum(greatest(0, a.n - coalesce(b.n, 0))) AS lost FROM (SELECT qid, gram, count(*) AS n FROM og GROUP BY ALL) a LEFT JOIN (SELECT qid, gram, count(*) AS n FROM qg GROUP BY ALL) b ON b.qid = a.qid AND b.gram = a.gram GROUP BY a.qid) SELECT q.qid, CAST(coalesce(lost, 0) AS INTEGER) AS lost, CAST({DP_OF.format('l')} AS INTEGER) AS loss FROM queries q JOIN od_loss l USING (qid) LEFT JOIN gone USING (qid)")
def loss_slack(spark, sf):
    """Grams that each query's edits really destroyed in its source, next to the bound."""
    return metrics.loss_slack(_names(spark, sf), asked_of(spark, sf, "names", N), frequent_of(spark, sf, "names"))


@query_with(_FLAGSHIP)
def select_table_dictionary(spark, sf):
    """The same answers with the dictionary kept as a table and joined: what happens beyond the size that closures may hold."""
    listed = frequent_of(spark, sf, "names")
    kept = TableDictionary(Q_MIN, listed.q_max, staged(listed.to_df(spark).select("gram"), "grams"))
    return query.select(index_of(spark, sf, "names", kept, "table"), asked_of(spark, sf, "names", N))


@query_with("SELECT event_type, date_trunc('hour', ts) AS hour, count(*) AS n FROM events GROUP BY 1, 2")
def stream_hourly(spark, sf):
    """Query events by hour and type, counted by a stream that reads the events file by file."""
    from fuzzygram.streaming.stream import drained, event_stream

    rates = event_stream(spark, sf).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return drained(rates.select("event_type", F.col("window.start").cast("timestamp_ntz").alias("hour"), "n"), "complete")


@query_with("SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nth FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, nth")
def stream_sessions(spark, sf):
    """Sessions of users, half an hour apart, by a stream."""
    from fuzzygram.streaming.stream import drained, event_stream, sessions

    found = sessions(event_stream(spark, sf), "30 minutes")
    return drained(found.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n"), "complete")


@query_with("SELECT user_id, event_type, count(*) AS n, min(event_id) AS first_id FROM events GROUP BY 1, 2")
def stream_repeats(spark, sf):
    """How often each user asks for the same, kept in the state of a stream."""
    from fuzzygram.streaming.stream import drained, event_stream, repeats

    return drained(repeats(event_stream(spark, sf).select("user_id", F.col("event_type").alias("q"), "event_id")), "update", ["user_id", "q"], "n").select("user_id", F.col("q").alias("event_type"), "n", "first_id")


def _with_experiments() -> None:
    from fuzzygram.plans.experiments import EXPERIMENTS

    QUERIES.update(EXPERIMENTS)


_with_experiments()
