"""Operators 7 and 10 against brute force."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("xxhash")

from fuzzygram.llm import op7_piecewise_hash as op7  # noqa: E402
from fuzzygram.llm import op10_simhash_dedup as op10  # noqa: E402
from fuzzygram.llm.components import connected_components  # noqa: E402


def plain_fingerprint(text):
    import re

    import xxhash

    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = re.findall(r"[^\x20\x09-\x0D]+", low)
    shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
    hashes = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0


def plain_components(prints):
    root = list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 3:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(len(prints))]


def test_fingerprint_equals_its_definition(odd_texts):
    for t in [*odd_texts, None, "A b C d", "x y", "One"]:
        assert op10.fingerprint(t) == plain_fingerprint(t), t


def test_components_of_documents(spark, odd_docs, no_docs):
    rows = sorted(op10.near_duplicates(odd_docs).collect(), key=lambda r: (r.doc_id is None, r.doc_id or 0))
    assert len(rows) == odd_docs.count()
    prints = [int(r.fingerprint, 16) for r in rows]
    texts = {r.doc_id: r.text for r in odd_docs.collect()}
    assert all(p == plain_fingerprint(texts[r.doc_id]) for p, r in zip(prints, rows, strict=True))
    assert [r.component_id for r in rows] == [rows[k].doc_id for k in plain_components(prints)]
    assert op10.near_duplicates(no_docs).count() == 0


@pytest.fixture(scope="module")
def clustered():
    rng = random.Random(11)
    prints = {0, (1 << 64) - 1}
    for _ in range(40):
        centre = rng.getrandbits(64)
        for _ in range(rng.randrange(1, 25)):
            x = centre
            for _ in range(rng.randrange(9)):
                x ^= 1 << rng.randrange(64)
            prints.add(x)
    return sorted(prints)


@pytest.mark.parametrize("group", [4096, 5])
def test_balls_find_every_link(spark, clustered, group, monkeypatch):
    monkeypatch.setattr(op10, "GROUP", group)
    distinct = spark.createDataFrame([(op10.signed(x),) for x in clustered], "fp long")
    half = op10.half_balls(distinct).toPandas().sort_values(["value", "fp"])
    import pyarrow as pa

    batches = pa.Table.from_pandas(half, preserve_index=False).to_batches(max_chunksize=97)
    found = [e for b in op10.collisions(iter(batches)) for e in zip(b.column("a").to_pylist(), b.column("b").to_pylist(), strict=True)]
    hot = sorted({a for a, b in found if a == b})
    assert bool(hot) == (group == 5)
    edges = [e for e in found if e[0] != e[1]]
    if hot:
        edges += [tuple(r) for r in op10.whole_balls(spark.createDataFrame([(h,) for h in hot], "fp long")).collect()]
    stars = connected_components(spark.createDataFrame(edges, "a long, b long"))
    root = {r.node: r.root for r in stars.collect()}
    want = plain_components(clustered)
    same = lambda xs: [[i for i, y in enumerate(xs) if y == x] for x in sorted(set(xs), key=xs.index)]
    assert same([root.get(op10.signed(x), op10.signed(x)) for x in clustered]) == same(want)


def test_one_of_each_group_stays(spark):
    docs = spark.createDataFrame([(1, "a b c d", "x"), (1, "a b c d", "x"), (7, "A B c  d", "y"), (3, "z", None), (None, "z", "q"), (None, "n n n", "q"), (None, "n n n", "q")], "doc_id long, text string, component_id string")
    kept = op10.keep_one(docs)
    assert kept.columns == docs.columns
    assert sorted((r.doc_id or -1, r.text) for r in kept.collect()) == [(-1, "n n n"), (1, "a b c d"), (3, "z")]


@pytest.mark.parametrize("by_words", [False, True])
def test_rows_that_share_an_id_and_are_not_alike_stay(spark, by_words):
    docs = spark.createDataFrame([(1, "a b c d e f"), (1, "completely different words stand here now"), (2, "a b c d e f"), (None, "neither of them at all"), (None, "a b c d e f")], "doc_id long, text string")
    kept = op10.keep_one(docs, by_words=by_words).collect()
    assert sorted((r.doc_id or -1, r.text) for r in kept) == [(-1, "neither of them at all"), (1, "a b c d e f"), (1, "completely different words stand here now")]


def plain_piecewise(text):
    data = text.encode()
    n, mix = len(data), 0x9E3779B97F4A7C15
    letters = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"

    def signature(block):
        out, start = "", 0
        for i in range(n):
            window = data[max(0, i - 6) : i + 1].rjust(7, b"\0")
            rolled = (int.from_bytes(window, "little") * mix & (1 << 64) - 1) >> 32
            if i == n - 1 or (rolled % block == block - 1 and len(out) < 63):
                h = sum((b + 1) * pow(op7._BASE, k, 1 << 64) for k, b in enumerate(data[start : i + 1])) % (1 << 64)
                h = (h ^ h >> 29) * mix % (1 << 64)
                out += letters[h >> 58]
                start = i + 1
        return out

    block = 4
    while block * 64 < n:
        block *= 2
    own = signature(block)
    while len(own) < 32 and block > 4:
        block //= 2
        own = signature(block)
    return f"{block}:{own}:{signature(2 * block)}"


def test_piecewise_equals_a_loop_over_bytes(odd_texts):
    rng = random.Random(2)
    more = ["".join(rng.choice("abcdefgh é") for _ in range(n)) for n in (1, 5, 7, 8, 9, 63, 64, 65, 300, 2000)]
    for t in [*odd_texts, *more]:
        assert op7.piecewise(t) == plain_piecewise(t), t


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def plain_likeness(a, b):
    if a == b:
        return 1.0
    (m, p1, p2), (n, q1, q2) = a.split(":"), b.split(":")
    near = lambda x, y: 1 - distance(x, y) / max(len(x), len(y)) if x or y else 0.0
    m, n = int(m), int(n)
    return max(near(p1, q1), near(p2, q2)) if m == n else near(p1, q2) if m == 2 * n else near(p2, q1) if 2 * m == n else 0.0


@pytest.mark.parametrize("partitions", [1, 60])
def test_successors_and_likeness(spark, odd_docs, no_docs, partitions):
    found = op7.with_successor(odd_docs.repartition(partitions))
    rows = found.withColumn("near_edited", op7.likeness(F.col("fingerprint"), F.col("edited_fingerprint"))).withColumn("near_next", op7.likeness(F.col("fingerprint"), F.col("next_fingerprint"))).collect()
    docs = sorted(((-1 if r.doc_id is None else r.doc_id, r.text or "") for r in odd_docs.collect()))
    want = []
    for k, (d, t) in enumerate(docs):
        after = docs[(k + 1) % len(docs)][1]
        edited = t[: len(t) - len(t) // 2] + after[: len(t) // 2]
        f, e, n = (op7.piecewise(x) for x in (t, edited, after))
        want.append((d, len(t), hashlib.sha256(edited.encode()).hexdigest(), f, e, round(plain_likeness(f, e), 9), round(plain_likeness(f, n), 9)))
    got = [(-1 if r.doc_id is None else r.doc_id, r.n_chars, r.edited_sha256, r.fingerprint, r.edited_fingerprint, round(r.near_edited, 9), round(r.near_next, 9)) for r in rows]
    assert sorted(got) == sorted(want)
    assert op7.with_successor(no_docs).count() == 0
    alone = op7.with_successor(spark.createDataFrame([(4, "abcd", 1)], "doc_id long, text string, id int")).first()
    assert alone.edited_sha256 == hashlib.sha256(b"abab").hexdigest()


def test_near_texts_score_higher():
    rng = np.random.default_rng(0)
    text = " ".join(f"w{x}" for x in rng.integers(0, 500, 600))
    other = " ".join(f"w{x}" for x in rng.integers(0, 500, 600))
    assert plain_likeness(op7.piecewise(text), op7.piecewise(text.replace("w7 ", "q "))) > 0.8
    assert plain_likeness(op7.piecewise(text), op7.piecewise(other)) < 0.3
