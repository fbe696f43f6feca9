"""Decontamination against the rule itself, applied to the surroundings of every window: what is reported is right, and retrieval finds nearly all of it."""

import random

import numpy as np
from pyspark.sql import functions as F

from fuzzygram.llm import op9_decontaminate as op9


def by_rule(words, items):
    found = set()
    for item, own in items.items():
        size = len(own)
        scale = next((s for s in op9.SCALES if s >= size), op9.SCALES[-1])
        masks, answer = op9._masks(own), own[-op9.ANSWER :]
        for a in range(0, len(words), max(1, scale // 4)):
            region = words[max(0, a - size // 2) : min(len(words), a + scale) + size // 2]
            share = op9.common_length(masks, size, region) / size
            answered = op9.common_length(op9._masks(answer), len(answer), region) / len(answer)
            if share >= (1.0 if size < op9.WHOLE else op9.SHARE) or share >= op9.PARAPHRASE and size >= op9.WHOLE and answered >= op9.ANSWERED:
                found.add(item)
    return found


def test_paraphrases_of_the_rule_are_found(spark):
    rng = random.Random(21)
    known = ["".join(rng.choices("abcdefghij", k=rng.randrange(2, 7))) for _ in range(400)]
    words = lambda n: [known[min(int(rng.expovariate(0.02)), 399)] for _ in range(n)]
    fresh = lambda: "".join(rng.choices("klmnop", k=9))
    items = {k: words(n) for k, n in enumerate([7, 15, 20, 33, 47, 59, 64])}
    docs = {}
    for k, own in items.items():
        for keep in (0.55, 0.62, 0.7, 0.8):
            for new in (fresh, lambda: words(1)[0]):
                copy = own[:]
                for i in rng.sample(range(max(1, len(own) - 8)), min(max(1, len(own) - 8), int(len(own) * (1 - keep)))):
                    copy[i] = new()
                docs[len(docs)] = words(rng.randrange(60)) + copy + words(rng.randrange(60))
    docs |= {len(docs) + k: words(rng.randrange(200)) for k in range(40)}
    hashed = {k: op9.word_hashes(" ".join(own)).tolist() for k, own in items.items()}
    want = {d: by_rule(op9.word_hashes(" ".join(t)).tolist(), hashed) for d, t in docs.items()}
    bench = spark.createDataFrame([(k, " ".join(own)) for k, own in items.items()], "item_id long, text string")
    found = op9.find_leaks(spark.createDataFrame([(d, " ".join(t)) for d, t in docs.items()], "doc_id long, text string"), bench)
    got = {r.doc_id: {x["item"] for x in r.leaks} for r in found.collect()}
    assert all(got[d] <= items_of for d, items_of in want.items())
    hits = sum(len(got[d]) for d in want) / sum(map(len, want.values()))
    print(f"recall {hits:.3f} of {sum(map(len, want.values()))}")
    assert hits >= 0.95
    assert sum(map(len, want.values())) > 30 and np.mean([not w for w in want.values()]) > 0.2


def test_paraphrases_of_the_given_benchmark_are_found(spark):
    """Items of the given tables with their heaviest words replaced by new ones, down to the rule's least share, in the midst of other texts."""
    sf = "/root/testdata/sf0.01"
    rng = random.Random(5)
    fresh = lambda: "".join(rng.choices("klmnop", k=9))
    items = {r.item_id: r.text.split() for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    base = [r.text.split() for r in spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").limit(300).collect()]
    docs, planted = {}, {}
    for item, own in items.items():
        for keep in (0.62, 0.7, 0.8):
            for heavy in (False, True):
                copy = own[:]
                spots = range(len(own) - 8)
                drop = min(len(spots), int(len(own) * (1 - keep)))
                for i in sorted(spots, key=lambda i: -len(own[i]))[:drop] if heavy else rng.sample(spots, drop):
                    copy[i] = fresh()
                text = rng.choice(base)
                at = rng.randrange(len(text) + 1)
                planted[len(docs)], docs[len(docs)] = item, " ".join(text[:at] + copy + text[at:])
    corpus = spark.read.parquet(f"{sf}/documents.parquet").select((F.col("doc_id") + 100_000).alias("doc_id"), "text").union(spark.createDataFrame(list(docs.items()), "doc_id long, text string"))
    found = op9.find_leaks(corpus, spark.read.parquet(f"{sf}/benchmark.parquet")).where("doc_id < 100000")
    got = {r.doc_id: {x["item"] for x in r.leaks} for r in found.collect()}
    share = np.mean([item in got[d] for d, item in planted.items()])
    print(f"recall {share:.3f} of {len(planted)}")
    assert share >= 0.9


def test_the_space_comes_from_all_passages_and_no_choice_of_documents(spark, monkeypatch):
    seen, made = [], op9.latent_space
    monkeypatch.setattr(op9, "latent_space", lambda spark, known, windows, weights: seen.append((len(known), list(windows))) or made(spark, known, windows, weights))
    bench = spark.createDataFrame([(k, f"one two three four five six seven item{k} eight nine") for k in range(5)], "item_id long, text string")
    docs = spark.createDataFrame([(k, f"text{k} of some words item{k}") for k in range(50)], "doc_id long, text string")
    assert op9.find_leaks(docs, bench).where("size(leaks) > 0").isEmpty()
    assert seen == [(5, [])]
