"""Worked examples, soundness of the bounds, exactness of answers, builders, effects, streaming and plans of the string-query engine."""

import itertools
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from fuzzygram.functions import adaptive, bounds, filters, grams, similarity
from fuzzygram.functions.dictionary import GramDictionary, loss_dp, loss_topk
from fuzzygram.functions.vector import Batch
from fuzzygram.operators import builder, cost, effects, freq_builder, index, merge, metrics, query, sqlext
from fuzzygram.operators.sample_state import SHIFT, SampleState
from fuzzygram.sources import collections as c
from fuzzygram.sources import files, workload

SF = "/root/testdata/sf0.001"
D = {"two": GramDictionary(2), "ing": GramDictionary(2, ["ing"]), "bin": GramDictionary(2, ["ing", "bin"])}


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_worked_decompositions():
    assert [g for _, g in D["two"].decompose("bingon")] == ["bi", "in", "ng", "go", "on"]
    assert [g for _, g in D["ing"].decompose("bingon")] == ["bi", "ing", "go", "on"]
    assert [g for _, g in D["bin"].decompose("bingon")] == ["bin", "ing", "go", "on"]
    assert all([g for _, g in D[d].decompose("biinding")] == ["bi", "ii", "in", "nd", "di", "ing"] for d in ("ing", "bin"))


def test_worked_damage_and_loss():
    assert [D[d].damage("bingon")[0] for d in D] == [[1, 2, 2, 2, 2, 1], [1, 2, 1, 2, 2, 1], [1, 2, 2, 2, 2, 1]]
    assert [D[d].damage("bitting")[0] for d in D] == [[1, 2, 2, 2, 2, 2, 1], [1, 2, 2, 2, 2, 1, 1], [1, 2, 3, 2, 2, 1, 1]]
    assert loss_dp([1, 2, 3, 2, 3, 2, 1, 1], [0, 0, 0, 2, 2, 4, 5, 5], 2) == [0, 3, 5] and loss_topk([1, 2, 3, 2, 3, 2, 1, 1], 2) == [0, 3, 6]
    assert D["ing"].damage("biinding") == ([1, 2, 2, 2, 3, 2, 1, 1], [0, 0, 1, 2, 2, 4, 5, 5])
    assert D["ing"].profile("biinding", 2)[4] == [0, 3, 5] and D["bin"].profile("biinding", 2)[4] == [0, 3, 6]
    assert D["bin"].damage("biinding", sides="left") == ([1, 2, 3, 2, 3, 2, 1, 1], [0, 0, 0, 2, 2, 4, 5, 5])


def test_worked_postings_and_candidates(spark):
    toy = c.toy(spark)
    want = {"two": (30, {1, 2, 3, 4, 6}, {3, 4}, 3, 4), "ing": (25, {1, 3, 4, 6}, {3, 4}, 2, 3), "bin": (25, {1, 6}, {3, 4}, 2, 2)}
    for d, (entries, first, second, t1, t2) in want.items():
        made = index.build(toy, D[d])
        assert made.postings.count() == entries
        for q, candidates, t, answer in (("bingon", first, t1, {1}), ("bitting", second, t2, {4})):
            asked = spark.createDataFrame([(1, q, 1)], "qid long, q string, k int")
            profiled = query.profile_queries(asked, made)
            assert profiled.first().threshold == t
            assert {r.sid for r in query.candidates(made, profiled, length_filter=False).collect()} == candidates
            assert {r.sid for r in query.select(made, asked).collect()} == answer
    compact = {r.gram: [tuple(p) for p in r.postings] for r in index.compact(index.build_fixed(toy, 2)).collect()}
    assert [s for s, _ in compact["in"]] == [1, 2, 3, 3, 4, 5, 6]


def random_dictionary(rng, letters="abc"):
    return GramDictionary(2, ["".join(rng.choices(letters, k=rng.randrange(3, 5))) for _ in range(rng.randrange(8))])


def one_edit(rng, s, letters="abc"):
    i, kind = rng.randrange(len(s) + 1), rng.randrange(3)
    if kind == 0 or not s:
        return s[:i] + rng.choice(letters) + s[i:]
    i = min(i, len(s) - 1)
    return s[:i] + (rng.choice(letters) if kind == 1 else "") + s[i + 1 :]


def lost(d, s, t):
    from collections import Counter

    return sum((Counter(g for _, g in d.decompose(s)) - Counter(g for _, g in d.decompose(t))).values())


def test_bounds_are_sound():
    rng = random.Random(1)
    tighter = 0
    for _ in range(400):
        d = random_dictionary(rng)
        s = "".join(rng.choices("abc", k=rng.randrange(2, 12)))
        got, damage, reach, topk, dp = d.profile(s, 3)
        assert dp[0] == 0 and dp == sorted(dp) and all(a <= b for a, b in zip(dp, topk, strict=True))
        tighter += dp[2] < topk[2]
        for i in range(len(s)):
            for t in [s[:i] + s[i + 1 :], *(s[:i] + x + s[i + 1 :] for x in "abc"), *(s[: i + e] + x + s[i + e :] for x in "abc" for e in (0, 1))]:
                assert lost(d, s, t) <= min(damage[i], dp[1])
        t = s
        for k in (1, 2, 3):
            t = one_edit(rng, t)
            assert lost(d, s, t) <= dp[k]
    assert tighter > 50


def test_column_bounds_equal_the_dictionary(spark):
    rng = random.Random(2)
    texts = ["", "a", "ab", *("".join(rng.choices("abcé", k=rng.randrange(2, 14))) for _ in range(40))]
    d = GramDictionary(2, ["aba", "abc", "bcab", "éa", "éab"])
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "sid long, s string")
    cols = df.select("s", adaptive.profile(F.col("s"), d, 3).alias("p"), bounds.damage(F.col("s"), d).alias("d"))
    rows = cols.select("s", "p", bounds.loss_topk(F.col("d.damage"), 3).alias("topk"), bounds.loss_dp(F.col("d.damage"), F.col("d.reach"), 3).alias("dp"), bounds.affected(F.col("s"), d).alias("hit")).collect()
    for r in rows:
        g, damage, reach, topk, dp = d.profile(r.s, 3)
        assert [(x.pos, x.gram) for x in r.p.grams] == g and r.p.damage == damage and r.p.reach == reach
        assert (r.topk, r.dp, r.p.loss_dp) == (topk, dp, dp) and [len(h) for h in r.hit] == damage
    native = {(r.sid, r.pos, r.gram) for r in adaptive.decompose_rows(df, d.to_df(spark), 2, d.q_max).collect()}
    assert native == {(i, p, g) for i, t in enumerate(texts) for p, g in d.decompose(t)}
    fixed = {(r.sid, r.pos, r.gram) for r in grams.fixed_rows(df, 2).collect()}
    assert fixed == {(i, p, g) for i, t in enumerate(texts) for p, g in GramDictionary.fixed(2).decompose(t)}


def test_arrays_equal_the_dictionary():
    """Whole batches against string by string: any characters, empty strings, dictionaries with and without grams."""
    from fuzzygram.functions.vector import Batch

    rng = random.Random(12)
    for _ in range(60):
        d = GramDictionary(rng.choice([1, 2, 3]), ["".join(rng.choices("abé🙂", k=rng.randrange(4, 7))) for _ in range(rng.randrange(9))])
        texts = ["", "a", *("".join(rng.choices("abé🙂", k=rng.randrange(0, 16))) for _ in range(12)), ""]
        batch = Batch(texts, d)
        grams = [[(x["pos"], x["gram"]) for x in row] for row in batch.gram_column().to_pylist()]
        assert grams == [d.decompose(t) for t in texts]
        for sides in ("both", "left"):
            damage, reach = batch.damage(sides)
            assert list(zip(batch.by_string(damage).to_pylist(), batch.by_string(reach).to_pylist(), strict=True)) == [d.damage(t, sides=sides) for t in texts]
        damage, reach = batch.damage()
        profiles = [d.profile(t, 4) for t in texts]
        assert batch.loss_topk(damage, 4).tolist() == [p[3] for p in profiles] and batch.loss_dp(damage, reach, 4).tolist() == [p[4] for p in profiles]
        extra = "".join(rng.choices("abé", k=6))
        assert all(d.overlay(extra).profile(t, 3) == d.add(extra).profile(t, 3) for t in texts)


def test_dictionaries_that_stay_tables(spark, edge):
    """The relational path gives what the arrays give: cuts, bounds, answers."""
    from fuzzygram.functions.dictionary import TableDictionary, collected

    strings, queries, truth = edge
    d = GramDictionary(2, ["abc", "bca", "aaa", "aaaa", "caf"])
    kept = collected(d.to_df(spark).select("gram"), 2, limit=3)
    assert isinstance(kept, TableDictionary) and kept.q_max == 4 and collected(d.to_df(spark).select("gram"), 2) == d
    rows = {r.sid: r for r in adaptive.damage_rows(strings, kept.grams, 2, 4).collect()}
    for r in strings.collect():
        assert (rows[r.sid].damage, rows[r.sid].reach) == d.damage(r.s) and [(g.pos, g.gram) for g in rows[r.sid].grams] == d.decompose(r.s)
    assert {tuple(r) for r in query.select(index.build(strings, kept), queries).collect()} == truth


def test_filters_never_dismiss_answers(spark):
    rng = random.Random(3)
    pairs = [("".join(rng.choices("abc", k=rng.randrange(8))), "".join(rng.choices("abc", k=rng.randrange(8))), rng.randrange(4)) for _ in range(300)]
    rows = spark.createDataFrame(pairs, "a string, b string, k int").select("a", "b", "k", (filters.charbag_ok(F.col("a"), F.col("b"), F.col("k")) & filters.char_bits_ok(filters.char_bits(F.col("a")), filters.char_bits(F.col("b")), F.col("k"))).alias("bag"), filters.within(F.col("a"), F.col("b"), F.col("k"), 3).alias("d"), filters.length_ok(F.length("a"), F.length("b"), F.col("k")).alias("len"), filters.edit_distance(F.col("a"), F.col("b")).alias("e")).collect()
    for r in rows:
        true = distance(r.a, r.b)
        assert r.e == true and r.d == (true if true <= r.k else None) and (true > r.k or (r.bag and r.len))


EDGE = ["", "a", "ab", "aaaaaaaa", "naïve café", "naive cafe", "🙂🙂ab", "tab\there", "x" * 300, "abc", "abc", "abd", "bcd"]


@pytest.fixture(scope="module")
def edge(spark):
    rng = random.Random(4)
    texts = EDGE + ["".join(rng.choices("abc", k=rng.randrange(3, 10))) for _ in range(150)]
    strings = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "sid long, s string")
    asked = [(i, t, k) for i, (t, k) in enumerate([("", 0), ("", 2), ("a", 1), ("abc", 0), ("naive café", 2), ("zzzzzzzzzzzzzz", 3), ("🙂ab", 1), ("abcabc", 3), ("abcab", 1), ("aaaaaaa", 2), ("y" * 299, 1), ("x" * 299, 1)])]
    queries = spark.createDataFrame(asked, "qid long, q string, k int")
    truth = {(q, i, distance(a, t)) for q, a, k in asked for i, t in enumerate(texts) if abs(len(a) - len(t)) <= k and distance(a, t) <= k}
    return strings, queries, truth


OPTIONS = [{}, {"bound": "topk"}, {"merge": "heap"}, {"merge": "skip"}, {"merge": "scan"}, {"merge": "split"}, {"merge": "prefix"}, {"pair_bound": False}, {"multiset": True}]


@pytest.mark.parametrize("options", OPTIONS, ids=str)
def test_answers_are_exact(spark, edge, options):
    strings, queries, truth = edge
    made = index.build(strings, GramDictionary(2, ["abc", "bca", "aaa", "aaaa", "caf"]))
    assert {tuple(r) for r in query.select(made, queries, **options).collect()} == truth


def test_scan_and_fixed_answers_are_exact(spark, edge):
    strings, queries, truth = edge
    assert {tuple(r) for r in query.scan_select(strings, queries).collect()} == truth
    for q in (2, 3):
        assert {tuple(r) for r in query.select_fixed(strings, index.build_fixed(strings, q), queries, q).collect()} == truth
    assert metrics.recall(index.build(strings, GramDictionary.fixed(2)), queries).isEmpty()


@pytest.mark.parametrize("how", ["auto", "max", 2])
def test_merges_agree_entry_by_entry(spark, edge, how):
    strings, queries, _ = edge
    made = index.build(strings, GramDictionary(2, ["abc", "bca"]))
    rows = query.query_grams(query.profile_queries(queries, made).where("threshold > 0"))
    want = {tuple(r) for r in merge.count_merge(rows, made.postings).collect()}
    assert {tuple(r) for r in merge.split_merge(rows, made.postings, made.lists, how).collect()} == want
    lists = [sorted(random.Random(i).choices(range(30), k=20)) for i in range(6)]
    arrays = [np.array(x) for x in lists]
    for least in range(1, 9):
        assert merge.heap_lists(arrays, least) == merge.skip_lists(arrays, least) == merge.scan_lists(arrays, least)


def test_join_and_suggestions(spark, edge):
    strings, _, _ = edge
    made = index.build(strings, GramDictionary(2, ["abc", "bca"]))
    texts = {r.sid: r.s for r in strings.collect()}
    pairs = {tuple(r) for r in query.join(strings, made, 1).collect()}
    assert pairs == {(a, b, distance(s, t)) for a, s in texts.items() for b, t in texts.items() if abs(len(s) - len(t)) <= 1 and distance(s, t) <= 1}
    best = query.suggest(made, spark.createDataFrame([(1, "abx")], "qid long, q string"), 2, 2).collect()
    assert [(r.rank, r.dist) for r in sorted(best)] == [(1, 1), (2, 1)]


def test_index_round_trip(spark, edge, tmp_path):
    strings, queries, truth = edge
    made = index.build(strings, D["bin"].add("abc"))
    made.save(str(tmp_path / "i"), 4)
    again = index.GramIndex.load(spark, str(tmp_path / "i"))
    assert again.dictionary == made.dictionary and {tuple(r) for r in query.select(again, queries, version=made.version).collect()} == truth
    with pytest.raises(ValueError):
        query.select(again, queries, version=1)
    files.write_answers(query.select(again, queries), str(tmp_path / "a"), "csv")
    assert spark.read.option("header", True).csv(str(tmp_path / "a")).count() == len(truth)
    (tmp_path / "w.txt").write_text("one\ntwo\n")
    assert {r.s for r in files.read_strings(spark, str(tmp_path / "w.txt")).collect()} == {"one", "two"}


def test_adding_a_gram_changes_three_lists(spark):
    rng = random.Random(6)
    strings = spark.createDataFrame([(i, "".join(rng.choices("ab", k=rng.randrange(2, 9)))) for i in range(40)], "sid long, s string")
    for base, g in (([], "aab"), (["aab"], "aaba"), (["aaa"], "aaaa"), ([], "aaa")):
        state = effects.ListState.start(strings, GramDictionary(2, base))
        assert index.check_containment(state.local, state.complete)
        grown = effects.add_gram(state, g)
        rebuilt = index.build(strings, GramDictionary(2, [*base, g])).postings.select("gram", "sid", "pos")
        assert grown.local.exceptAll(rebuilt).isEmpty() and rebuilt.exceptAll(grown.local).isEmpty()
        changed = {r.gram for r in grown.local.exceptAll(state.local).select("gram").union(state.local.exceptAll(grown.local).select("gram")).distinct().collect()}
        assert changed <= {g, *effects.relatives(state.dictionary, g)}
    with pytest.raises(ValueError):
        effects.add_gram(effects.ListState.start(strings, GramDictionary(2, ["aaba"])), "abb")
    general = effects.add_gram(effects.ListState.start(strings, GramDictionary(2, ["aaba"])), "aba", general=True)
    rebuilt = index.build(strings, GramDictionary(2, ["aaba", "aba"])).postings.select("gram", "sid", "pos")
    assert general.local.exceptAll(rebuilt).isEmpty()


def test_impact_cases(spark):
    queries = spark.createDataFrame([(1, "xxyy", 1), (2, "abxx", 1), (3, "abc", 1), (4, "abxbc", 1), (5, "abcab", 1)], "qid long, q string, k int")
    rows = {r.qid: (r.n_g, r.n_1, r.n_2, r.impact) for r in effects.classify(queries, "abc", "ab", "bc").collect()}
    assert rows == {1: (0, 0, 0, 1), 2: (0, 1, 0, 2), 3: (1, 0, 0, 3), 4: (0, 1, 1, 4), 5: (1, 1, 0, 3)}
    delta = {r.qid: r.delta for r in effects.query_grams_delta(queries, GramDictionary(2), "abc").collect()}
    assert delta[1] == delta[2] == 0 and delta[3] == -1
    t = {r.qid: (r.t_before, r.t_after) for r in effects.threshold_delta(queries, GramDictionary(2), "abc").collect()}
    assert t[1][0] == t[1][1]
    strings = spark.createDataFrame([(1, "abcx"), (2, "abx"), (3, "xbcab")], "sid long, s string")
    moved = effects.candidate_delta(strings, queries, GramDictionary(2), "abc").collect()
    assert all(r.transition == "stays" for r in moved if r.impact == 1)


def test_cost_model_and_case_counts(spark):
    assert cost.list_gain(1, 2, 3, 10, 30, 20, 2.0) == 2.0 * (10 + 2 * 40 + 3 * 20) and cost.log_lists(1) == 1.0
    occurring = spark.createDataFrame([("ab", 1, 1), ("bc", 1, 2), ("abc", 1, 1), ("ab", 2, 1), ("bc", 2, 5), ("ab", 3, 4)], "gram string, qid long, pos int")
    counted = cost.case_counts(occurring, spark.createDataFrame([("abc", "ab", "bc")], "g string, g1 string, g2 string")).first()
    assert (counted.p2, counted.p3, counted.p4) == (1, 1, 1)


def test_builders_agree_with_their_definitions(spark):
    strings = c.names(spark, SF).limit(400)
    asked = workload.make(strings, 40)
    full = builder.build(strings, asked, 3, 1.0, max_len=6)
    again = builder.build(strings, asked, 3, 1.0, max_len=6)
    assert full.trace.equals(again.trace) and len(full.dictionary) == full.trace.accepted.sum() > 0
    accepted = set(full.trace.g[full.trace.accepted])
    assert all(len(g) == 4 or g[:-1] in accepted for g in full.trace.g)
    brute = builder.build(strings, asked, 3, 1.0, evaluator="brute", max_len=6)
    exact = builder.build(strings, asked, 3, 1.0, evaluator="exact_candidates", max_len=5)
    assert metrics.decision_accuracy(full.trace, brute.trace) >= 50 and len(exact.trace)
    texts = [r.s for r in strings.orderBy("sid").collect()]
    queries = [(r.q, r.k) for r in asked.orderBy("qid").collect()]
    plain, guided = (SampleState(texts, queries, GramDictionary(3, g)).total_cost() for g in ([], brute.dictionary.grams))
    assert guided < plain
    level = builder.build(strings, asked, 3, 1.0, mode="level", max_len=5)
    shared = len(level.dictionary.grams & full.dictionary.grams)
    assert shared > 0 and all(len(g) <= 5 for g in level.dictionary.grams)
    best, costs = builder.choose_q_min(strings, asked, asked, (2, 3), 0.5, max_len=5)
    assert costs[best] == min(costs.values())


def test_level_builder_scores_as_the_state_does(spark):
    """First level, before any discount: sizes, case counts and the estimated saving of every candidate, by joins and in memory."""
    rng = random.Random(14)
    texts = ["".join(rng.choices("abc", k=rng.randrange(3, 12))) for _ in range(80)]
    asked = [("".join(rng.choices("abc", k=rng.randrange(4, 12))), rng.randrange(1, 3)) for _ in range(14)]
    strings = spark.createDataFrame(list(enumerate(texts)), "sid long, s string")
    workload_df = spark.createDataFrame([(i, q, k) for i, (q, k) in enumerate(asked)], "qid long, q string, k int")
    for base in ([], ["abc", "cab", "bca"]):
        d = GramDictionary(2, base)
        state = SampleState(texts, asked, d)
        local = index.build(strings, d).postings
        listed = d.to_df(spark).select("gram")
        spots = index.build_fixed(strings, 2).select("gram", "sid", "pos") if not base else index.complete(strings, listed).select("gram", "sid", "pos")
        grown = builder.level_candidates(spots, strings)
        cases = []
        table = builder.candidate_table(grown, local, listed, workload_df, 2, d, cases)
        saved = {r.g: r.saved for r in builder.candidate_savings(cases[0], grown, local, strings, workload_df, d).collect()}
        log_h = cost.log_lists(state.mean_grams())
        rows = table.collect()
        assert len(rows) > 5
        for r in rows:
            places = np.array([(i << SHIFT) + a + 1 for i, t in enumerate(texts) for a in range(len(t)) if t.startswith(r.g, a)])
            plain = state.evaluate(r.g, places, "estimate")
            assert all(plain[x] == r[x] for x in ("g1", "g2", "c_size", "l1_size", "l2_size", "p2", "p3", "p4")), r.g
            assert abs(plain["gain"] - cost.list_gain(r.p2, r.p3, r.p4, r.c_size, r.l1_size, r.l2_size, log_h) - saved.get(r.g, 0)) < 1e-6, r.g


def test_estimates_against_exact_counts():
    """Exact candidate counts of the state equal those of a state that was built with the gram."""
    rng = random.Random(15)
    texts = ["".join(rng.choices("ab", k=rng.randrange(3, 10))) for _ in range(40)]
    state = SampleState(texts, [(t, 1) for t in texts[:10]], GramDictionary(2))
    for g in ("aab", "bab", "bba"):
        places = state.children(g[:2], state.occurrences(2)[g[:2]])[g]
        lists = state.evaluate(g, places, "lists")["gain"]
        exact = state.evaluate(g, places, "exact_candidates")["gain"]
        other = SampleState(texts, state.queries, GramDictionary(2, [g]))
        moved = sum(state._candidates(a, p[1]) - other._candidates(b, q[1]) for a, p, b, q in zip(state.at_least, state.plans, other.at_least, other.plans, strict=True))
        assert abs(exact - lists - moved) < 1e-6
        assert isinstance(state.evaluate(g, places, "brute_time")["gain"], float)
    truth = [[i for i, t in enumerate(texts) if distance(q, t) <= k] for q, k in state.queries]
    assert [state.answers(i) for i in range(10)] == truth


def test_index_of_a_builder_that_saw_everything(spark):
    strings = c.names(spark, SF).limit(200)
    asked = workload.make(strings, 30)
    for mode in ("sequential", "level"):
        built = builder.build(strings, asked, 3, 1.0, mode=mode, evaluator="lists")
        made, again = built.index(strings).postings, index.build(strings, built.dictionary).postings
        assert made.exceptAll(again).isEmpty() and again.exceptAll(made).isEmpty()
    with pytest.raises(ValueError):
        builder.build(strings, asked, 3, 0.5).index(strings)
    with pytest.raises(ValueError):
        builder.build(strings, asked, 3, mode="level", evaluator="brute")


def test_literal_builder_takes_samples_of_any_size(spark):
    """60 000 strings, decided as the state does that has them in memory; the counts of all candidates are those of the strings."""
    texts = [f"{i * 7919 % 60_000:05d}" for i in range(60_000)]
    strings = spark.range(60_000).select(F.col("id").alias("sid"), F.lpad(F.pmod(F.col("id") * 7919, F.lit(60_000)).cast("string"), 5, "0").alias("s"))
    asked = spark.createDataFrame([(1, "1234512", 1), (2, "9912345", 1), (3, "00000", 2)], "qid long, q string, k int")
    for evaluator in ("estimate", "brute"):
        trace = builder.build(strings, asked, 3, 1.0, evaluator=evaluator, max_len=4).trace
        state = SampleState(texts, [("1234512", 1), ("9912345", 1), ("00000", 2)], GramDictionary(3))
        plain = builder.grow(state, evaluator=evaluator, max_len=4)
        assert [(r["g"], r["accepted"]) for r in plain] == list(zip(trace.g, trace.accepted, strict=True)) and trace.accepted.any()
        sizes = Counter(t[a : a + 4] for t in texts for a in (0, 1))
        assert dict(zip(trace.g, trace.c_size, strict=True)) == sizes


def test_share_counts_beyond_two_bytes():
    """A text and a query of one letter share more entries than a short number holds."""
    texts = ["a" * 400, "a" * 90, "ab" * 20]
    state = SampleState(texts, [("a" * 300, 2), ("aba", 1)], GramDictionary(2))
    assert state.counts[0].tolist() == [299 * 399, 299 * 89, 0]
    for g in ("aaa", "aba"):
        state.accept(g, state.children(g[:2], state.occurrences(2)[g[:2]])[g])
        fresh = SampleState(texts, state.queries, state.dictionary)
        assert all((a == b).all() for x in ("counts", "at_least") for a, b in zip(getattr(state, x), getattr(fresh, x), strict=True))


def test_state_after_acceptance_equals_a_rebuild():
    rng = random.Random(8)
    texts = ["".join(rng.choices("ab", k=rng.randrange(3, 9))) for _ in range(30)]
    state = SampleState(texts, [(t, 1) for t in texts[:8]], GramDictionary(2))
    for g in ("aab", "aba", "aaba"):
        spots = np.array([(i << SHIFT) + a + 1 for i, t in enumerate(texts) for a in range(len(t)) if t.startswith(g, a)])
        gain = state.evaluate(g, spots, "brute")["gain"]
        before = state.total_cost()
        state.accept(g, spots)
        fresh = SampleState(texts, state.queries, state.dictionary)
        lists = lambda s: {g: s.entries(g) for g in s.lists if len(s.lists[g])}
        assert lists(state) == lists(fresh) and state.plans == fresh.plans and all((a == b).all() for a, b in zip(state.counts, fresh.counts, strict=True))
        assert all((a == b).all() for a, b in zip(state.at_least, fresh.at_least, strict=True)) and state.mean_grams() == fresh.mean_grams()
        assert abs(before - state.total_cost() - gain) < 1e-6


def test_frequency_builder(spark):
    rng = random.Random(9)
    texts = ["".join(rng.choices("aab", k=rng.randrange(2, 9))) for _ in range(60)]
    strings = spark.createDataFrame(list(enumerate(texts)), "sid long, s string")
    for order, limit in itertools.product(("short", "long", "random"), (3, 20)):
        kept = freq_builder.build(strings, 2, 4, limit, order).grams
        windows = [t[i : i + 4] for t in texts for i in range(len(t) - 1)]
        freq = lambda g: sum(w.startswith(g) for w in windows)  # noqa: B023, E731
        want, level = set(), {w[:2] for w in windows}
        for n in (2, 3):
            below = set()
            for node in level:
                if freq(node) <= limit:
                    continue
                held = windows.count(node)
                children = {w[: n + 1] for w in windows if len(w) > n and w.startswith(node)}
                import zlib

                rank = {"short": freq, "long": lambda g: -freq(g), "random": lambda g: zlib.crc32(f"{g}:1".encode())}[order]
                for child in sorted(children, key=lambda g: (rank(g), g)):
                    if held + freq(child) <= limit:
                        held += freq(child)
                    else:
                        below.add(child)
            want |= below
            level = below
        assert kept == want, (order, limit)


def test_workloads(spark):
    names = c.names(spark, SF)
    rows = workload.make(names, 80).join(names.withColumnRenamed("sid", "source_sid"), "source_sid").collect()
    assert len(rows) == 80 and all(distance(r.q, r.s) <= r.k <= 3 and r.k >= 1 for r in rows)
    parts = {r.split for r in workload.split(workload.make(names, 80)).collect()}
    assert parts == {"W1", "W2"}
    toy = workload.enlarge(c.toy(spark), 2)
    assert toy.count() == 18 and toy.select("sid").distinct().count() == 18
    empty = spark.createDataFrame([(1, "")], "sid long, s string")
    assert all(distance(r.q, "") <= r.k for r in workload.make(empty, 1).collect())


def test_similarities(spark):
    r = spark.createDataFrame([("abcd", "bcde"), ("a", "b")], "a string, b string").select(similarity.jaccard(F.col("a"), F.col("b"), 2).alias("j"), similarity.cosine(F.col("a"), F.col("b"), 2).alias("c")).collect()
    assert [(x.j, round(x.c, 6)) for x in r] == [(0.5, 0.666667), (0.0, 0.0)]


def test_sql_surface(spark):
    made = index.build(c.toy(spark), D["ing"])
    sqlext.register(spark, made, "toy")
    assert spark.sql("SELECT toy_threshold('bingon', 1) AS t, toy_grams('bingon') AS g, toy_loss('bingon') AS l").first().asDict() == {"t": 2, "g": ["bi", "ing", "go", "on"], "l": D["ing"].profile("bingon", 3)[4]}
    assert spark.sql("SELECT * FROM toy_adaptive_grams('bingon')").count() == 4 and spark.sql("SELECT g.gram FROM toy_strings t, LATERAL toy_fixed_grams(t.s, 2) g").count() == 30
    assert spark.sql("SELECT count(*) AS n FROM toy_postings").first().n == 25
    assert spark.sql("SELECT * FROM toy_grams_of(TABLE(SELECT s FROM toy_strings))").count() == 25 and spark.sql("SELECT toy_fixed_bound(6, 2, 1) AS t").first().t == 3
    assert {r.sid for r in spark.sql("SELECT * FROM toy_approx_match('bingon', 1)").collect()} == {1} and {r.sid for r in spark.sql("SELECT * FROM toy_approx_match('bitting', 1)").collect()} == {4}
    made_map = c.toy(spark).agg(sqlext.gram_histogram(D["two"])(F.col("s")).alias("h")).first().h
    assert made_map["in"] == 7


def test_workload_costs_come_from_one_pass(spark, monkeypatch):
    """Candidates, entries and merge costs are those of the joins, with repeated grams, thresholds at and below zero, and blocks of any size; no list is cached or shuffled."""
    rng = random.Random(31)
    texts = ["".join(rng.choices("ab", k=rng.randrange(0, 15))) for _ in range(300)] + ["aaaaaaaa"] * 5 + ["é", "bébé aé"]
    strings = spark.createDataFrame(list(enumerate(texts)), "sid long, s string")
    asked = spark.createDataFrame([(i, "".join(rng.choices("ab", k=rng.randrange(0, 14))), rng.randrange(0, 3)) for i in range(60)] + [(60, "aaaaaaaa", 1), (61, "zzzz", 1)], "qid long, q string, k int")
    for dictionary in (D["two"], GramDictionary(2, ["aba", "abab", "bbb", "bé"])):
        made = index.build(strings, dictionary)
        for bound in ("dp", "topk"):
            joined = metrics.candidate_counts(made, asked, bound).join(metrics.list_cost(made, asked, bound), "qid", "left").select("qid", "k", "threshold", "candidates", "entries", "lists", F.round("merge_cost", 6)).collect()
            counted = metrics.workload_cost(made, asked, bound).withColumn("merge_cost", F.round("merge_cost", 6)).collect()
            assert sorted(joined) == sorted(counted) and {r.threshold > 0 for r in counted} == {True, False}
    plans = [(list(r.grams), r.threshold, len(r.q), r.k) for r in query.profile_queries(asked, made).withColumn("grams", F.col("grams.gram")).collect() if r.threshold > 0]
    found = []
    for cells in (1, 7, 1 << 22):
        monkeypatch.setattr(metrics, "CELLS", cells)
        shares = metrics.Shares(plans)
        for at in (0, 100, 307):
            shares.add(Batch(texts[at : {0: 100, 100: 307, 307: 307}[at]], dictionary))
        found.append((shares.candidates.tolist(), shares.entries.tolist(), shares.strings))
    assert found[0] == found[1] == found[2] and sum(found[0][0]) and found[0][2] == 307
    empty = metrics.workload_cost(index.build(strings.where("sid < 0"), dictionary), asked).agg(F.sum("candidates"), F.sum("entries")).first()
    assert tuple(empty) == (0, 0)
    monkeypatch.setattr(index.GramIndex, "cached", None)
    assert set(builder.choose_q_min(strings, asked, asked, (2, 3), 1.0, max_len=4)[1]) == {2, 3}


def test_decisions_become_columns(spark):
    """A build's rows are the decisions in their order, also where nothing can grow; grams at one place grow as others do."""
    assert list(SampleState(["xabcd", "ab"], [], D["two"]).children("ab", np.array([2]))) == ["abc"] and not SampleState(["ab"], [], D["two"]).children("ab", np.array([1]))
    rng = random.Random(12)
    strings = spark.createDataFrame([(i, "".join(rng.choices("abc", k=9))) for i in range(40)], "sid long, s string")
    asked = spark.createDataFrame([(i, "".join(rng.choices("abc", k=9)), 1 + i % 2) for i in range(10)], "qid long, q string, k int")
    whole = builder.grow(SampleState([r.s for r in strings.orderBy("sid").collect()], [(r.q, r.k) for r in asked.orderBy("qid").collect()], GramDictionary(2)))
    assert builder.build(strings, asked, 2).trace[["level", "ord", "g", "accepted"]].to_dict("records") == [{x: row[x] for x in ("level", "ord", "g", "accepted")} for row in whole]
    assert builder.build(strings, asked, 12, 0.5).trace.empty


def test_list_sizes_come_from_the_cut(spark):
    """A cached index sizes its lists without a row for each gram and string; sizes and largest multiplicities are those of the postings."""
    rng = random.Random(33)
    texts = ["".join(rng.choices("abé", k=rng.randrange(0, 30))) for _ in range(200)] + ["aaaaaaaa"]
    strings = spark.createDataFrame(list(enumerate(texts)), "sid long, s string").repartition(3)
    for dictionary in (D["two"], GramDictionary(2, ["aba", "abab", "bbb", "bé"])):
        made = index.build(strings, dictionary).cached()
        assert sorted(made.lists.collect()) == sorted(index.list_sizes(made.postings).collect())
        made.dropped()
    assert index.cut_sizes(strings.where("sid < 0"), dictionary).isEmpty()


def test_measures(spark):
    toy = c.toy(spark)
    made = index.build(toy, D["two"])
    asked = spark.createDataFrame([(1, "bingon", 1, 1), (2, "b", 2, 1)], "qid long, q string, k int, source_sid long")
    rows = {r.qid: (r.candidates, r.answers, r.false_positives) for r in metrics.false_positives(made, asked).collect()}
    assert rows == {1: (4, 1, 3), 2: (6, 0, 6)}  # of the five that share enough grams one is too long
    assert metrics.index_size(made).first().entries == 30 and metrics.dict_profile(D["bin"]) == {3: 2}
    assert metrics.avg_query_time(made, asked) > 0 and metrics.qps(0.005) == 200 and metrics.query_cost(made, asked) > 0
    slack = metrics.loss_slack(toy, asked.where("qid = 1"), D["two"]).first()
    assert slack.lost <= slack.loss
    assert cost.calibrate(made, asked).alpha > 0
    exact, near = ({r.len: r.grams for r in metrics.gram_profile(toy, (2, 3), approx).collect()} for approx in (False, True))
    assert exact == near and exact[2] == len({t[i : i + 2] for t in c.TOY for i in range(len(t) - 1)})
    strata = builder.sample_by_length(c.names(spark, SF), {1: 1.0}, 10)
    assert strata.count() > 0 and strata.where("length(s) < 10 or length(s) >= 20").isEmpty()


def test_streams(spark, tmp_path):
    from fuzzygram.streaming import stream

    made = index.build(c.toy(spark), D["ing"])
    t0 = "2024-01-01 00:00:00"
    rows = spark.sql(f"SELECT id AS event_id, timestamp'{t0}' + make_interval(0,0,0,0,0,id) AS ts, id % 2 AS user_id, CASE WHEN id < 4 THEN 'bingon' ELSE 'bitting' END AS q, 1 AS k FROM range(6)")
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    got = []
    q = stream.answer(stream.query_stream(spark, str(tmp_path / "in")), made, lambda df, n: got.extend(tuple(r) for r in df.collect()), str(tmp_path / "c1"))
    q.processAllAvailable()
    q.stop()
    assert {(e, s) for e, s, _ in got} == {(e, 1 if e < 4 else 4) for e in range(6)}
    unique = []
    q = stream.dedup(stream.query_stream(spark, str(tmp_path / "in"))).writeStream.foreachBatch(lambda df, n: unique.extend(df.collect())).option("checkpointLocation", str(tmp_path / "c2")).start()
    q.processAllAvailable()
    q.stop()
    assert len(unique) == 4
    late = spark.sql("SELECT 99 AS event_id, timestamp'2023-12-31 20:00:00' AS ts, 1 AS user_id, 'late' AS q, 1 AS k UNION ALL SELECT 100, timestamp'2024-01-01 02:00:00', 1, 'next', 1").selectExpr("cast(event_id as long)", "ts", "cast(user_id as long)", "q", "k")
    q = stream.rate_metrics(stream.query_stream(spark, str(tmp_path / "in"))).writeStream.format("memory").queryName("rates").outputMode("append").option("checkpointLocation", str(tmp_path / "c3")).start()
    q.processAllAvailable()
    late.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q.processAllAvailable()
    late.where("event_id = 99").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    q.processAllAvailable()
    q.stop()
    assert spark.sql("SELECT sum(n) AS n FROM rates").first().n == 6  # the late row is dropped, the last window is still open
    q = stream.refresh_dictionary(stream.query_stream(spark, str(tmp_path / "in"), 10), c.names(spark, SF), 3, str(tmp_path / "d"), str(tmp_path / "c4"), 2, ratio=0.1, max_len=4)
    q.processAllAvailable()
    q.stop()
    assert stream.load_version(spark, str(tmp_path / "d"), 0).q_min == 3


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    names = c.names(spark, SF)
    native = plan(adaptive.decompose_rows(names, D["bin"].to_df(spark), 2, 3))
    assert "Python" not in native and "Arrow" not in native
    asked = workload.make(names, 20)
    scan = plan(query.scan_select(names, asked))
    assert "NestedLoop" not in scan and "Cartesian" not in scan
    pruned = plan(c.sentences(spark, SF))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in pruned
    select = plan(query.select(index.build(names, D["bin"]), asked))
    assert "NestedLoop" not in select and "Cartesian" not in select


def test_driver_contract(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


@pytest.mark.parametrize("name", ["agg_cube_workload", "agg_pivot_workload", "case_split_workload", "damage_left", "damage_vectors", "dict_lengths", "loss_dp", "loss_matrix", "loss_topk", "share_bound_fixed", "workload_gen"])
def test_queries_read_the_given_table_themselves(spark, name, monkeypatch):
    """Also where other queries of the application have kept what they need."""
    from fuzzygram.plans import queries

    queries.asked_of(spark, SF, "names", queries.N), queries.frequent_of(spark, SF, "names")
    read, table = [], c.table
    monkeypatch.setattr(c, "table", lambda spark, sf, name: read.append(name) or table(spark, sf, name))
    rows = queries.QUERIES[name](spark, SF)
    assert "documents" in read
    assert name == "dict_lengths" or any("documents.parquet" in f for f in rows.inputFiles())


def test_a_tried_gram_does_not_cut_queries_anew(monkeypatch):
    """Thresholds and grams of tried and added grams come from what each query keeps of its places, and are those of the whole dictionary."""
    rng = random.Random(21)
    texts = ["".join(rng.choices("aab", k=rng.randrange(1, 14))) for _ in range(60)]
    asked = [(t, i % 4) for i, t in enumerate(texts[:20])] + [("", 1), ("a", 2)]
    profile = GramDictionary.profile
    for evaluator in ("estimate", "brute", "exact_candidates"):
        state, calls = SampleState(texts, asked, GramDictionary(2)), []
        monkeypatch.setattr(GramDictionary, "profile", lambda self, s, k: calls.append(s) or profile(self, s, k))
        trace = builder.grow(state, evaluator=evaluator, max_len=6)
        monkeypatch.undo()
        assert not calls and any(r["accepted"] for r in trace)
        for i, (cut, (q, k)) in enumerate(zip(state.cuts, asked, strict=True)):
            grams, _, _, _, loss = state.dictionary.profile(q, k)
            starts, threshold = cut.bounds(cut.longest, cut.low, cut.high)
            assert cut.plan(cut.longest, starts, threshold) == ([g for _, g in grams], len(grams) - min(loss[k], len(grams)), [p for p, _ in grams])
            assert state.plans[i][0] == [g for _, g in grams] and state.entries_read[i] == sum(len(state.lists.get(g, ())) for _, g in grams)


def test_growth_starts_from_the_lists_it_has(monkeypatch):
    """Lists of all substrings are those of the strings, short and empty ones too, and one builder finds them once."""
    texts = ["", "a", "abab", "b" * 5, "", "zażółć", "ab"]
    calls, occurrences = [], SampleState.occurrences
    monkeypatch.setattr(SampleState, "occurrences", lambda self, n: calls.append(n) or occurrences(self, n))
    state = SampleState(texts, [("abab", 1)], GramDictionary(2))
    assert {g: state.entries(g) for g in state.lists} == {g: {(i, a + 1) for i, t in enumerate(texts) for a in range(len(t) - 1) if t[a : a + 2] == g} for t in texts for g in map("".join, itertools.pairwise(t))}
    builder.grow(state)
    assert calls == [2] and occurrences(state, 7) == {} == SampleState([], [], GramDictionary(2)).lists


def test_cached_lists_have_their_true_size(spark, tmp_path):
    """Lists are many times as large as the files of strings that compress well; Spark must know that before it plans a join."""
    spark.range(3000).selectExpr("id AS sid", "repeat('abcdefgh', 8) AS s").write.parquet(str(tmp_path / "s"))
    strings = spark.read.parquet(str(tmp_path / "s"))
    size = lambda df: int(str(df.select("*")._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    made = index.build(strings, GramDictionary(3))
    rows, before = made.postings.count(), size(made.postings)
    kept = made.cached()
    assert rows == 3000 * 62 and before < rows < size(kept.postings)
    kept.dropped()
