"""Indexes that answer one workload, and what makes them quick: each agrees with the plain form."""

import random

import pytest

from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.functions.vector import Batch
from fuzzygram.operators import freq_builder, index, metrics, query
from fuzzygram.plans import experiments as x
from fuzzygram.sources import collections as c

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def lab(spark):
    return x.Lab(spark, SF, "sentences", w2=40)


def rows(df):
    return sorted(map(str, df.collect()))


def test_an_asked_index_answers_as_the_whole_one(lab):
    dictionary = lab.frequent()
    whole, asked = index.build(lab.strings, dictionary), index.build_asked(lab.strings, dictionary, lab.w2)
    assert rows(asked.lists.select("gram", "n", "most")) == rows(whole.lists.select("gram", "n", "most")) == rows(index.cut_sizes(lab.strings, dictionary))
    assert rows(asked.strings) == rows(whole.strings.select(*asked.strings.columns))
    assert asked.postings.exceptAll(whole.postings).isEmpty() and 5 * asked.postings.count() < whole.postings.count()
    want = rows(query.select(whole, lab.w2))
    assert want and all(rows(query.select(asked, lab.w2, merge=m)) == want for m in query.MERGES)


def test_costs_of_several_workloads_come_together(lab, monkeypatch):
    made, other = index.build_asked(lab.strings, lab.frequent(), lab.w2), lab.fixed_k(2)
    both = [rows(found) for found in metrics.workload_costs(made, [lab.w2, other])]
    monkeypatch.setattr(metrics, "SPARSE", 1 << 40)
    assert both == [rows(metrics.workload_cost(made, queries)) for queries in (lab.w2, other)]


def test_list_merges_count_near_entries_alike(lab):
    whole = index.build(lab.strings, lab.frequent())
    asked = query.profile_queries(lab.w2, whole)
    want = rows(query.candidates(whole, asked, near=True))
    assert all(rows(query.candidates(whole, asked, m, near=True)) == want for m in ("heap", "split", "prefix"))


def test_sizes_are_put_together_and_given_away(monkeypatch):
    monkeypatch.setattr(index.Sizes, "PIECES", 8)
    sizes, dictionary, out = index.Sizes(), GramDictionary(2, ["abc"]), {}
    for texts in (["abcabc", "bcd"], ["abcd", "xyzuvw", "é\x00é\x00é"], ["", "a"]):
        for table in (sizes.add(Batch(texts, dictionary)), sizes.taken() if texts[-1] == "a" else None):
            for r in table.to_pylist() if table is not None else ():
                n, most = out.get(r["gram"], (0, 0))
                out[r["gram"]] = n + r["n"], max(most, r["most"])
    assert out["abc"] == (3, 2) and out["é\x00"] == (2, 2) and out["bc"] == (1, 1)


def test_packed_windows_find_what_the_dictionary_finds():
    r = random.Random(3)
    for t in range(200):
        letters = "ab" if t % 2 else "abcdé😀\x00"[: r.choice([4, 5, 6, 7])]
        q = r.choice([1, 2, 3])
        dictionary = GramDictionary(q, ["".join(r.choice(letters) for _ in range(r.randint(q + 1, q + 10))) for _ in range(r.choice([0, 2, 20]))])
        texts = ["".join(r.choice(letters) for _ in range(r.choice([0, 1, 3, 9, 30]))) for _ in range(5)]
        batch = Batch(texts, dictionary)
        found = batch.gram_column().to_pylist()
        assert [[(g["pos"], g["gram"]) for g in own] for own in found] == [dictionary.decompose(s) for s in texts]
        for sides in ("both", "left"):
            damage, reach = (batch.by_string(v).to_pylist() for v in batch.damage(sides))
            assert list(zip(damage, reach, strict=True)) == [tuple(map(list, dictionary.damage(s, sides=sides))) for s in texts]


def test_windows_are_counted_as_substrings(spark):
    texts = ["abcabcab", "ab", "", "éabc", "ab\x00cd", "abc"]
    want = {}
    for s in texts:
        for i in range(len(s) - 2):
            want[s[i : i + 4]] = want.get(s[i : i + 4], 0) + 1
    found = freq_builder.windows(spark.createDataFrame(list(enumerate([*texts, None])), "sid long, s string"), 3, 4)
    assert {r.w: r.n for r in found.collect()} == want


def test_a_collection_from_one_row_group_is_dealt_out(spark):
    assert len(c.kept(spark, SF, "names").inputFiles()) > 1
