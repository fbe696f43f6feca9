"""Operators 1, 3, 5, 6, 9 and the pipeline: held-out accuracy, brute force and edge cases."""

import math
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("zstandard")

from fuzzygram.llm import op1_quality as op1  # noqa: E402
from fuzzygram.llm import op3_language as op3  # noqa: E402
from fuzzygram.llm import op5_url_templates as op5  # noqa: E402
from fuzzygram.llm import op6_license_scan as op6  # noqa: E402
from fuzzygram.llm import op9_decontaminate as op9  # noqa: E402
from fuzzygram.llm import common  # noqa: E402
from fuzzygram.llm.common import held_out  # noqa: E402
from fuzzygram.llm.hashing import blocks, tokens  # noqa: E402

SF = "/root/testdata/sf0.001"
SF_MORE = "/root/testdata/sf0.01"


def test_held_out_rule(spark):
    import zlib

    rows = spark.range(300).select("id", held_out(F.col("id")).alias("h")).collect()
    assert all(r.h == (zlib.crc32(str(r.id).encode()) % 4 == 2) for r in rows)
    assert spark.sql("select cast(null as bigint) as id").select(held_out(F.col("id")).alias("h")).first().h is False


def test_ordered_partitions(spark):
    rows = [(k % 97 * (1 if k % 3 else 0) or None, f"t{k}") for k in range(500)]  # a third without id
    got = common.in_order(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), "doc_id", "text")
    parts = [[r.id for r in p] for p in got.rdd.glom().collect()]
    flat = [-1 if d is None else d for p in parts for d in p]
    assert flat == sorted(-1 if d is None else d for d, _ in rows) and sum(map(bool, parts)) > 2
    assert sum(None in p for p in parts) > 1  # rows without id don't gather in one task
    assert common.in_order(spark.createDataFrame([], "doc_id long, text string"), "doc_id", "text").count() == 0


def test_shared_folder_and_cleanup(spark):
    made = common.stage_table(spark, spark.range(5), "t")
    kept = common.fresh_path(spark, "kept")
    spark.range(3).write.parquet(kept)
    path = made.inputFiles()[0].rsplit("/", 1)[0]
    assert common.cleanup(spark, keep=(kept,)) >= 1 and spark.read.parquet(kept).count() == 3
    with pytest.raises(Exception):
        spark.read.parquet(path).count()

    class Far:
        class sparkContext:
            master = "spark://far:7077"

        class conf:
            get = staticmethod(lambda key, default=None: default)

    with pytest.raises(RuntimeError):
        common.shared_dir(Far)


def test_token_hashes_depend_on_the_token_alone():
    text = b"ab cd!! ab \xc3\xa9x cd !!"
    s, e, h = tokens(text, marks=True)
    words = [text[a:b] for a, b in zip(s, e, strict=True)]
    assert words == [b"ab", b"cd", b"!!", b"ab", b"\xc3\xa9x", b"cd", b"!!"]
    assert all((h[i] == h[j]) == (words[i] == words[j]) for i in range(7) for j in range(7))
    assert not len(tokens(b"", True)[0]) and not len(tokens(b" \n", True)[0])


def test_blocks_hold_every_text(monkeypatch):
    from fuzzygram.llm import hashing

    monkeypatch.setattr(hashing, "BLOCK", 40)
    texts = [b"aa bb", b"", b"x" * 100, b"q w e r t y " * 20, b"z"]
    joined = [b""] * 5
    for data, rows, offsets in blocks(texts):
        for row, a, b in zip(rows, offsets, [*(offsets[1:] - 1), len(data)], strict=True):
            joined[row] += data[a:b]
    assert joined == texts


def test_quality_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"{SF_MORE}/{t}.parquet") for t in ("documents", "labels"))
    weights = op1.train(docs, labels)
    scored = op1.score_documents(docs, weights).join(labels, "doc_id").where(held_out(F.col("doc_id"))).collect()
    assert np.mean([(r.score >= op1.ACCEPT) == bool(r.quality) for r in scored]) > 0.95
    good, bad = ([r.score for r in scored if r.quality == q] for q in (1, 0))
    assert np.mean([g > b for g in good for b in bad]) > 0.98


def plain_features(text):
    """The classifier's features from their definition, as a count by name."""
    from collections import Counter

    found = re.findall(rb"[0-9A-Za-z\x80-\xff]+|[^0-9A-Za-z\x80-\xff\x20\x09-\x0d]+", text)

    def shape(t):
        if not re.match(rb"[0-9A-Za-z\x80-\xff]", t):
            return t
        ups = sum(65 <= c < 91 for c in t)
        case = 0 if not ups else 3 if ups == len(t) > 1 else 1 if 65 <= t[0] < 91 else 2
        return case, any(48 <= c < 58 for c in t), min(len(t) // 5, 3)

    shapes = [None, None, *map(shape, found)]
    out = Counter()
    for k, t in enumerate(found):
        before = found[k - 1] if k else None
        out.update([("word", t), ("pair", before, t), ("shape", shapes[k + 2]), ("shapes", shapes[k], shapes[k + 1], shapes[k + 2]), ("same", t == before)])
    return out


def plain_quality(texts, labels, asked):
    """Follow-the-regularised-leader over dictionaries, then scores; nothing is hashed."""
    good = (sum(labels) + 1.0) / (len(labels) + 2.0)
    z, n = {"bias": -math.log(good / (1 - good)) * (op1.BETA / op1.ALPHA + op1.L2)}, {}

    def weight(f):
        zi, l1 = z.get(f, 0.0), 0.0 if f == "bias" else op1.L1
        return 0.0 if abs(zi) <= l1 else -(zi - math.copysign(l1, zi)) / ((op1.BETA + math.sqrt(n.get(f, 0.0))) / op1.ALPHA + op1.L2)

    def row(text):
        counts = plain_features(text)
        total = sum(counts.values())
        return {**{f: op1.SCALE * 5 * c / total for f, c in counts.items()}, "bias": 1.0}

    def chance(x):
        return 1 / (1 + math.exp(-max(-35, min(35, sum(v * weight(f) for f, v in x.items())))))

    rows, order = [row(t) for t in texts], np.random.default_rng(1)
    for _ in range(op1.EPOCHS):
        for k in order.permutation(len(rows)):
            p = chance(rows[k])
            steps = [(f, (p - labels[k]) * v, weight(f)) for f, v in rows[k].items()]
            for f, g, w in steps:
                z[f] = z.get(f, 0.0) + g - (math.sqrt(n.get(f, 0.0) + g * g) - math.sqrt(n.get(f, 0.0))) / op1.ALPHA * w
                n[f] = n.get(f, 0.0) + g * g
    return [chance(row(t)) for t in asked]


def test_quality_equals_plain_training(monkeypatch):
    monkeypatch.setattr(op1, "BITS", 26)  # next to no collisions
    rng = random.Random(12)
    good = [" ".join(rng.choices(["Alpha", "beta", "gamma,", "delta.", "the"], k=rng.randrange(3, 30))).encode() for _ in range(30)]
    bad = [" ".join(rng.choices(["BUY", "x9", "!!!", "$$", "é", "beta"], k=rng.randrange(3, 30))).encode() for _ in range(30)]
    texts, labels = good + bad, [1] * 30 + [0] * 30
    asked = [*good[:5], *bad[:5], b"Alpha !!! x9", b"zzz"]
    weights = op1.fit([op1.fit_row(t) for t in texts], labels)
    assert np.allclose(op1.score(asked, weights), plain_quality(texts, labels, asked), atol=1e-4)


def test_quality_sample_is_bounded(spark):
    docs = spark.createDataFrame([(k, "word " * 50) for k in range(40)] + [(1, "longer " * 90)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(40)], "doc_id long, quality int")
    seen = []
    fit = op1.fit
    try:
        op1.fit = lambda rows, marks: seen.append(len(rows)) or fit(rows, marks)
        small = op1.train(docs, labels, sample_bytes=1000)
        assert len(small) == (1 << op1.BITS) + 1
    finally:
        op1.fit = fit


def test_quality_edges(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(3, 1), (6, 0), (6, 1), (None, 1), (9, None)], "doc_id long, quality int")
    weights = op1.train(odd_docs, labels)
    rows = op1.score_documents(odd_docs, weights).collect()
    assert len(rows) == odd_docs.count() and all(0 <= r.score <= 1 for r in rows)
    none = op1.train(no_docs, labels.where("false"))
    assert op1.score([b"", b"a b"], none).tolist() == [0.5, 0.5] and op1.score_documents(no_docs, none).count() == 0


def test_quality_of_long_texts_is_that_of_their_parts(monkeypatch):
    from fuzzygram.llm import hashing

    text = b"Alpha beta gamma!! delta. " * 30
    weights = np.random.default_rng(1).normal(size=(1 << op1.BITS) + 1).astype(np.float32)
    whole = op1.score([text, b"x"], weights)
    monkeypatch.setattr(hashing, "BLOCK", 101)
    assert np.allclose(op1.score([text, b"x"], weights), whole, atol=2e-2)


def test_language_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{SF_MORE}/documents.parquet")
    rows = op3.identify(docs, op3.learn(docs), keep=("doc_id", "lang")).where(held_out(F.col("doc_id"))).collect()
    assert np.mean([r.lang == r.lang_pred for r in rows]) > 0.97
    assert np.mean([r.rejected for r in rows]) < 0.02


def test_language_equals_plain_compression(spark):
    import zstandard

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    learned = op3.learn(docs)
    rows = {r.doc_id: r for r in op3.identify(docs, learned).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert len(learned) > 1
    for d, text in list(texts.items())[:120]:
        data = op3.letters(text)
        if len(data) < op3.SHORT:
            continue  # short texts have a second, finer look
        sizes = {}
        for lang, content in learned:
            plain = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            sizes[lang] = sum(len(zstandard.ZstdCompressor(level=op3.LEVEL, dict_data=plain, write_checksum=False, write_content_size=False, write_dict_id=False).compress(data[k : k + op3.PIECE])) for k in range(0, len(data), op3.PIECE))
        best, second = sorted(sizes.values())[:2]
        assert sizes[rows[d].lang_pred] == best and rows[d].rejected == ((second - best) / second < op3.MARGIN)


def test_language_edges(spark, odd_docs, no_docs):
    learned = [("aa", b"the cat sat on the mat with the hat " * 20), ("bb", b"der hund und die katze sind im haus " * 20)]
    docs = odd_docs.union(spark.createDataFrame([(9001, "12 34 !! ½ ²", "x"), (9002, "der hund und die katze", "x")], odd_docs.schema))
    rows = {r.doc_id: r for r in op3.identify(docs, learned).collect()}
    assert (rows[5000].lang_pred, rows[5000].score, rows[5000].rejected) == ("und", 0.0, True)
    assert rows[9001].lang_pred == "und" and rows[9002].lang_pred == "bb" and not rows[9002].rejected
    empty = op3.learn(no_docs)
    assert empty == [] and op3.CompressionClassifier(empty).predict("abc") == ("und", 0.0, True)
    assert op3.identify(no_docs, learned).count() == 0


def test_url_rules_and_parts(spark):
    urls = {
        "https://WWW.Example.com/en/1?x": ("www.example.com", "/en/1", "www.example.com/en/", "allow"),
        "http://a.example.com/en/": ("a.example.com", "/en/", "example.com/en/", "block"),
        "x://b.net/es/#f": ("b.net", "/es/", "net/es/", "block"),
        "x://anet/fr/": ("anet", "/fr/", None, "allow"),
        "https://q.com": ("q.com", "", None, "allow"),
        "https://q.com/": ("q.com", "/", "com/", "allow"),
        "no scheme/a": ("", "", None, "allow"),
        "a://b://c/d?e": ("b:", "//c/d", None, "allow"),
        "": ("", "", None, "allow"),
        None: ("", "", None, "allow"),
    }
    pages = spark.createDataFrame([(i, u, "x") for i, u in enumerate(urls)], "page_id long, url string, host string")
    labels = spark.createDataFrame([], "key long, good int")
    rows = {r.page_id: r for r in op5.judge_urls(pages, labels).collect()}
    for i, (host, path, rule, verdict) in enumerate(urls.values()):
        assert (rows[i].host, rows[i].path, rows[i].rule, rows[i].verdict) == (host, path, rule, verdict), i
    assert op5.judge_urls(pages.where("false"), labels).count() == 0


def test_url_tree_blocks_impure_templates(spark):
    rng = random.Random(1)
    rows = [(k, f"http://h.org/good/{''.join(rng.choices('abcdefgh', k=9))}/{k}") for k in range(200)] + [(k, f"http://h.org/bad/{''.join(rng.choices('abcdefgh', k=9))}/{k}") for k in range(200, 400)]
    labels = spark.createDataFrame([(k, int(k < 200)) for k in range(0, 400, 3)], "key long, good int")
    found = op5.judge_urls(spark.createDataFrame(rows, "page_id long, url string"), labels).collect()
    assert all(r.verdict == ("allow" if r.page_id < 200 else "block") for r in found)
    assert {r.template for r in found} == {"h.org/good/*/{n}", "h.org/bad/*/{n}"}


def test_url_tree_keeps_deep_and_rare_branches_apart(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choices("abcdefgh", k=9))
    rows = [(k, f"http://d.org/a/b/c/d/e/{'good' if k < 100 else 'bad'}/{word()}/{k}") for k in range(200)]
    # Forty sections, one of them bad: each is a rare child of its parent.
    rows += [(k, f"http://s.org/sec{'abcdefghij'[k % 10]}{'klmn'[k // 10 % 4]}/{word()}/{k}") for k in range(1000, 1400)]
    bad = {k for k in range(100, 200)} | {k for k in range(1000, 1400) if k % 40 == 7}
    labels = spark.createDataFrame([(k, int(k not in bad)) for k, _ in rows], "key long, good int")
    found = op5.judge_urls(spark.createDataFrame(rows, "page_id long, url string"), labels).collect()
    assert {r.page_id for r in found if r.verdict == "block"} == bad
    assert len({r.template for r in found if r.host == "s.org"}) == 2


def test_licences_and_inheritance(spark):
    mit = "Released under the MIT License."
    wrapped = "\n".join(re.findall(r".{1,60}(?:\s|$)", op6.MIT))
    deep = "/".join(f"d{i}" for i in range(20))
    files = [
        (1, "a/LICENSE", mit), (2, "a/b/c/x.py", "print"), (3, "a/b/y.py", f"code\n{mit}\nmore code and more code words"), (4, "z/q.py", None), (5, "a/b/LICENSE", "Licensed under the Apache License, Version 2.0"),
        (6, "a/w.py", ""), (7, "top.py", "x"), (8, "a/bb/x.py", "no license here at all, the word license alone means little"), (9, "a/b/y.py", f"code\n{mit}\nmore code and more code words"),
        (10, f"{deep}/LICENSE", wrapped), (11, f"{deep}/src/x.py", "y"), (12, f"{deep.rsplit('/', 4)[0]}/other/x.py", "y"),
        (13, "t/one.c", "/* SPDX-License-Identifier: Apache-2.0 */ int x;"), (14, "t/two.c", "// SPDX-License-Identifier: MIT\nint y;"), (15, "t/three.c", "// SPDX-License-Identifier: Own-1.0\nint y;"),
        (16, "m/COPYING", f"Copyright (c) 2020 Somebody\n\n{wrapped}"), (17, "m/a.c", "z"), (None, "n/x.c", mit), (18, None, mit), (19, None, "q"), (20, "p/h.c", "\n".join([" * " + x for x in re.findall(r".{1,50}(?:\s|$)", op6.MPL_NOTICE)])),
        (21, "u/one", mit), (21, "u/two", "another file with the same id"),
    ]
    rows = {(r.file, r.path): r for r in op6.scan_licences(spark.createDataFrame(files, "file long, path string, text string")).collect()}
    want = {
        1: ("mit", "own"), 2: ("apache-2.0", "inherited"), 3: ("mit", "own"), 4: (None, "none"), 5: ("apache-2.0", "own"), 6: ("mit", "inherited"), 7: (None, "none"), 8: ("mit", "inherited"), 9: ("mit", "own"),
        10: ("mit", "own"), 11: ("mit", "inherited"), 12: (None, "none"), 13: ("apache-2.0", "own"), 14: ("mit", "own"), 15: (None, "none"), 16: ("mit", "own"), 17: ("mit", "inherited"), 18: ("mit", "own"), 19: (None, "none"), 20: ("mpl-2.0", "own"),
    }
    assert {k: (r.licence, r.origin) for (k, _), r in rows.items() if k in want} == want
    assert (rows[None, "n/x.c"].licence, rows[21, "u/one"].origin, rows[21, "u/two"].origin) == ("mit", "own", "inherited")
    assert rows[2, "a/b/c/x.py"].directory == "a/b" and rows[8, "a/bb/x.py"].directory == "a" and rows[11, f"{deep}/src/x.py"].directory == deep
    assert op6.scan_licences(spark.createDataFrame([], "file long, path string, text string")).count() == 0


def plain_windows(text):
    """Every window's best template by the definition of the cosine, without any retrieval."""
    weights, idf, foreign = op6.template_weights()
    words, out = op6._words(text), set()
    for scale in sorted({s for _, _, s, _ in weights}):
        for at in range(0, len(words), op6.step_of(scale)):
            own = words[at : at + scale]
            terms = op6._terms(own)
            bag = {t: (1 + math.log(terms.count(t))) * idf.get(t, foreign) for t in set(terms)}
            norm = math.sqrt(sum(x * x for x in bag.values()))
            for name, kind, s, template in weights:
                cosine = sum(x * template.get(t, 0.0) for t, x in bag.items()) / norm
                if s == scale and cosine >= (op6.EXACT if kind == "tag" else op6.LEAST_COSINE):
                    out.add((at, len(own), name, kind, round(cosine, 6)))
    return out


def test_windows_equal_their_definition(spark):
    rng = random.Random(2)
    filler = lambda n: " ".join(rng.choice(["code", "of", "the", "license", "value", "software", "permission", "under"]) for _ in range(n))
    texts = [f"{filler(7)} {x} {filler(9)}" for x in ("Licensed under the Apache License, Version 2.0", op6.MIT, op6.MPL_NOTICE, "SPDX-License-Identifier: GPL-3.0-or-later", "released under our MIT License", op6.GNU_NOTICE.format(name=op6.GNU[1][1], version=3))]
    df = spark.createDataFrame([(str(k), t) for k, t in enumerate(texts)], "key string, text string").select("key", op6.text_words(F.col("text")).alias("words"))
    got: dict[str, set] = {}
    for r in op6.window_scores(df).collect():
        got.setdefault(r.key, set()).add((r["at"], r["size"], r.licence, r.kind, round(r.cosine, 6)))
    assert all(got.get(str(k), set()) == plain_windows(t) for k, t in enumerate(texts)) and len(got) == len(texts)


def plain_lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        last = 0
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], last + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_subsequence_length():
    rng = random.Random(5)
    for _ in range(300):
        a, b = ([rng.randrange(6) for _ in range(rng.randrange(1, 30))] for _ in range(2))
        assert op9.common_length(op9._masks(a), len(a), b) == plain_lcs(a, b)


def test_randomised_svd_finds_the_leading_space(spark):
    rng = np.random.default_rng(3)
    matrix = rng.normal(size=(30, 8)) @ rng.normal(size=(8, 200)) + 1e-6 * rng.normal(size=(30, 200))
    rows = [(int(j % 3), int(i), int(j), float(matrix[i, j])) for i in range(30) for j in range(200)]
    columns, values, vectors = op9.randomised_svd(spark.createDataFrame(rows, "part int, row int, bucket int, w double"), 30, 8)
    right = vectors[np.argsort(columns)]
    assert sorted(columns.tolist()) == list(range(200)) and np.allclose(values, np.linalg.svd(matrix)[1][:8], rtol=1e-4)
    assert np.allclose(right.T @ right, np.eye(8), atol=1e-4) and np.allclose(matrix @ right @ right.T, matrix, atol=1e-3)


def test_latent_space_is_truncated(spark):
    rng = random.Random(6)
    text = lambda n: " ".join("".join(rng.choices("abcdefghij", k=rng.randrange(2, 9))) for _ in range(n))
    bench = spark.createDataFrame([(k, text(40)) for k in range(100)], "item_id long, text string")
    known = op9.passages(bench).collect()
    made = op9.latent_space(spark, known, [text(60) for _ in range(50)], np.ones(1 << op9.BITS, np.float32))
    assert made["vectors"].shape[1] == min(op9.RANK, 62) < len(known)
    detector = op9.Detector(made)
    # Candidates of the latent space aren't those of plain vectors: the rank is below the passages.
    plain = np.zeros((100, 1 << op9.BITS), np.float32)
    for k, words in enumerate(made["words"]):
        np.add.at(plain[k], op9.bucket(np.array(words, np.uint64)), 1)
    plain /= np.linalg.norm(plain, axis=1, keepdims=True)
    _, rows, latent, _ = detector.scales[0]
    assert not np.allclose(latent @ latent.T, plain[rows] @ plain[rows].T, atol=0.05)


def test_leaks_are_found_and_clean_texts_are_not(spark, no_docs):
    rng = random.Random(9)
    word = lambda: "".join(rng.choices("abcdefghij", k=rng.randrange(2, 9)))
    common = [word() for _ in range(40)]
    text = lambda n: " ".join(rng.choice(common) if rng.random() < 0.5 else word() for _ in range(n))
    items = [(k, text(n)) for k, n in enumerate([15, 17, 24, 30, 40, 59, 59, 90, 200, 5])] + [(90, ""), (91, None)]
    part = items[8][1].split()[21:85]  # the middle of a long item
    docs, leaked = [], {}
    for k, (item, t) in enumerate(items[:9]):
        words = t.split()
        docs.append((100 + k, f"{text(50)}\n{t.upper()} {text(70)}"))
        leaked[100 + k] = item
        for gap in range(4, len(words), 7):  # one word in seven is another one
            words[gap] = word()
        docs.append((200 + k, f"{text(33)}. {' '.join(words)}, {text(20)}"))
        leaked[200 + k] = item
    docs += [(k, text(rng.randrange(1, 400))) for k in range(60)] + [(400, None), (401, ""), (402, items[0][1])]
    docs.append((403, f"{text(30)} {' '.join(part)} {text(30)}"))
    leaked[402], leaked[403] = 0, 8
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = op9.find_leaks(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()
    assert len(found) == len(docs)
    assert {r.doc_id: x["item"] for r in found for x in r.leaks} == leaked
    assert op9.find_leaks(no_docs, bench).count() == 0
    assert all(not r.leaks for r in op9.find_leaks(spark.createDataFrame(docs[:5], "doc_id long, text string"), bench.where("item_id >= 90")).collect())


def test_pipeline_equals_its_stages_by_brute_force(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    weights = op1.train(docs, labels)
    kept = [d for d, r in rows.items() if op1.score([r.text.encode()], weights)[0] >= op1.ACCEPT]
    left = docs.where(F.col("doc_id").isin(kept))
    classifier = op3.CompressionClassifier(op3.learn(left))
    kept = [d for d in kept if not classifier.predict(rows[d].text)[2]]
    shingles = {d: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} for d in kept if (w := rows[d].text.lower().split()) is not None}
    root: dict[int, int] = {}

    def find(x):
        while root.get(x, x) != x:
            x = root[x]
        return x

    for a in kept:
        for b in kept:
            if a < b and len(shingles[a] & shingles[b]) >= 0.8 * len(shingles[a] | shingles[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    kept = [d for d in kept if find(d) == d]
    left = docs.where(F.col("doc_id").isin(kept))
    words = lambda t: re.findall(r"[0-9a-z\x80-\U0010ffff]+", t.lower())
    bench = [words(r.text) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    copied = {d for d in kept for b in bench if f" {' '.join(b)} " in f" {' '.join(words(rows[d].text))} "}
    out = corpus_pipeline.run(spark, SF)
    assert {r.doc_id for r in out.collect()} == set(kept) - copied
    # Other columns stay, whatever their names.
    clash = docs.withColumns({c: F.lit(7) for c in ("score", "leaks", "rejected", "lang_pred", "component_id", "key")})
    for _, stage in corpus_pipeline.STAGES[:-1]:
        made = stage(spark, clash.limit(60), SF)
        assert made.columns == clash.columns and {r.leaks for r in made.collect()} <= {7}
    assert [s[0] for s in corpus_pipeline.STAGES] == ["quality", "language", "near_duplicates", "decontamination", "token_ids"]


def test_stages_at_their_edges(spark, odd_docs, no_docs):
    """Nulls in every column, empty and long texts, repeated rows, no rows at all: every stage returns rows of its input, and the last its digests."""
    import corpus_pipeline

    docs = odd_docs.select("doc_id", "text", F.lit(None).cast("string").alias("lang"), F.lit(None).cast("string").alias("source"), F.lit(None).cast("long").alias("n_chars"))
    docs = docs.union(spark.createDataFrame([(7001, "long " * 60_000, "en", "s", 5), (7002, "x" * 200_000, None, None, None)], docs.schema))
    for given in (docs, no_docs):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            made = stage(spark, given, SF)
            assert made.columns == given.columns and made.exceptAll(given).isEmpty(), name
        last = corpus_pipeline.STAGES[-1][1](spark, given, SF)
        assert last.count() == given.count() and last.where("n_tokens is null or ids_sha256 is null").isEmpty()
    kept = corpus_pipeline.near_duplicates(spark, docs, SF)
    assert kept.where("doc_id in (0, 3)").count() == 1 and kept.where("doc_id is null").count() == 1  # blank texts, one of them three times
