"""Five-word similarity of the pipeline's near-duplicate stage against all pairs."""

import random

import pytest

pytest.importorskip("xxhash")

import corpus_pipeline  # noqa: E402
from fuzzygram.llm import common  # noqa: E402
from fuzzygram.llm import op10_simhash_dedup as op10  # noqa: E402
from fuzzygram.llm import shingles  # noqa: E402


def plain_set(text):
    words = (text or "").lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def plain_kept(texts):
    sets, root = {d: plain_set(t) for d, t in texts.items()}, {}

    def find(x):
        while root.get(x, x) != x:
            x = root[x]
        return x

    for a in sorted(sets):
        for b in sorted(sets):
            both = len(sets[a] & sets[b])
            if a < b and (sets[a] == sets[b] or both and both >= 0.8 * len(sets[a] | sets[b])):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {d for d in sets if find(d) == d}


@pytest.fixture(scope="module")
def copies():
    rng = random.Random(4)
    word = lambda: "".join(rng.choices("abcdefgh", k=5))
    texts, k = {900: None, 901: " ", 902: "one two", 903: "One  two", 904: "one three"}, 0
    for size in (30, 120, 400, 120):
        base = [word() for _ in range(size)]
        for _ in range(16):
            words = base[:]
            for _ in range(rng.randrange(1 + size // 30)):
                words[rng.randrange(size)] = word()
            texts[k] = " ".join(words)
            k += 1
    return texts


def test_members_that_miss_the_centre_are_still_linked(spark):
    """A chain of texts under one key, each like its neighbours only: whatever the centre, no link is lost."""
    base = [f"w{k}" for k in range(400)]
    texts = {d: " ".join([*base[d * 18 :], *(f"v{d}x{k}" for k in range(d * 18))]) for d in range(9)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()} == plain_kept(texts)


def test_blocks_in_memory_equal_all_pairs():
    import numpy as np

    rng = random.Random(9)
    base = [rng.randrange(1 << 60) for _ in range(90)]
    sets = [np.unique(np.array([x if rng.random() < rng.choice([0.85, 0.95]) else rng.randrange(1 << 60) for x in base], np.uint64)) for _ in range(40)]
    labels = np.array([k % 7 if k < 12 else k for k in range(40)])
    want = {(i, labels[j]) for i in range(40) for j in range(40) if labels[i] != labels[j] and shingles.likeness(sets[i], sets[j]) >= shingles.SIMILAR}
    got = shingles.block_links(labels, sets)
    largest = np.bincount(np.unique(labels, return_inverse=True)[1]).argmax()
    rest = {i for i in range(40) if np.unique(labels, return_inverse=True)[1][i] != largest}
    assert {(i, labels[j]) for i, j in got} == {w for w in want if w[0] in rest} and len(got) > 20
    assert all(shingles.likeness(sets[i], sets[j]) >= shingles.SIMILAR for i, j in got)


@pytest.mark.parametrize("block,few", [(4096, 1_000_000), (2, 0)])
def test_stage_keeps_one_of_similar_texts(spark, copies, block, few, monkeypatch):
    """Blocks within a task and beyond it, by broadcasts and by shuffles alone."""
    monkeypatch.setattr(shingles, "BLOCK_SETS", block)
    monkeypatch.setattr(common, "FEW", few)
    monkeypatch.setattr(op10, "FEW", few)
    docs = spark.createDataFrame(list(copies.items()), "doc_id long, text string").repartition(3)
    want = plain_kept(copies)
    kept = {r.doc_id for r in corpus_pipeline.near_duplicates(spark, docs, "").collect()}
    assert kept == want
    prints = {d: op10.fingerprint(t) for d, t in copies.items()}
    assert any(d not in want and all((prints[d] ^ prints[e]).bit_count() > 3 for e in copies if e != d) for d in copies)


def test_similarity_edges(spark, no_docs):
    assert corpus_pipeline.near_duplicates(spark, no_docs, "").count() == 0
    docs = spark.createDataFrame([(1, "a b c d", "x"), (1, "a b c d", "x"), (7, "A B c  d", "y"), (3, "z", None), (None, "z", "q"), (None, "n n n", "q"), (None, "n n n", "q")], "doc_id long, text string, component_id string")
    kept = corpus_pipeline.near_duplicates(spark, docs, "")
    assert kept.columns == docs.columns and sorted((r.doc_id or -1, r.text) for r in kept.collect()) == [(-1, "n n n"), (1, "a b c d"), (3, "z")]
