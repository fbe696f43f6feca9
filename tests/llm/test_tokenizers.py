"""Operators 2, 4 and 8 against the libraries that define their results."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest

_tokenizer_assets = pytest.importorskip("fuzzygram._tokenizer_assets")

from fuzzygram.llm import common  # noqa: E402
from fuzzygram.llm import op2_wavelet_store as op2  # noqa: E402
from fuzzygram.llm import op4_token_counts as op4  # noqa: E402
from fuzzygram.llm import op8_bpe_codec as op8  # noqa: E402
from fuzzygram.llm.chunks import safe_pieces  # noqa: E402

BPE = _tokenizer_assets.path("byte_bpe_50k.json")
PIECE = _tokenizer_assets.path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BPE)


def library_ids(library, text):
    return library.encode(text or "", add_special_tokens=False).ids


def test_pieces_join_to_the_text(odd_texts):
    assert all(" ".join([safe_pieces(t)[0], *safe_pieces(t)[1]]) == t for t in odd_texts)


def test_counts_at_every_prefix_equal_the_library(odd_texts):
    import sentencepiece

    model, own = sentencepiece.SentencePieceProcessor(model_file=PIECE), op4.PrefixCounter(PIECE)
    for t in odd_texts:
        assert own.count(t) == len(model.encode(t)), t
    for t in [t for t in odd_texts if len(t) < 60]:
        counts = own.text_counts(t)
        assert counts == [len(model.encode(t[:i])) for i in range(len(t) + 1)], t
        assert own.longest_prefix(t, 3) == max(i for i, n in enumerate(counts) if n <= 3)


def test_long_words_need_memory_in_proportion():
    import resource
    import sentencepiece

    model, own = sentencepiece.SentencePieceProcessor(model_file=PIECE), op4.PrefixCounter(PIECE)
    rng = random.Random(1)
    text = "".join(rng.choices("abcdefghijklmnopqrstuvwxyz0123456789+/é", k=1_000_000))
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    assert own.count(text) == len(model.encode(text))
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 200_000  # kB
    assert all(len(w) <= op4.KEPT for w in own._words) and all(len(w) <= op4.KEPT for w in own._prefixes)


def test_caches_keep_no_long_pieces(library):
    own = op8.ByteBpe(BPE)
    text = f"a {'q' * 5000} b {'z' * 60} c"
    assert own.encode(text) == library_ids(library, text) and max(map(len, own._pieces._kept)) <= own._pieces.LONGEST


def test_count_tokens_rows(spark, odd_docs, no_docs):
    rows = op4.count_tokens(odd_docs, PIECE, limit=10, budget=5).collect()
    assert len(rows) == odd_docs.count() and Counter(r.doc_id for r in rows)[3] == 3
    null = next(r for r in rows if r.doc_id == 5000)
    assert (null.n_bytes, null.n_tokens, null.over_limit, null.fit_chars) == (0, 0, False, 0)
    assert op4.count_tokens(no_docs, PIECE).count() == 0


def test_transducer_accepts_exactly_its_words():
    rng = random.Random(3)
    words = {"".join(rng.choice("abcé ") for _ in range(rng.randrange(1, 9))).encode() for _ in range(3000)}
    entries = {w: [rng.randrange(70000) for _ in range(rng.randrange(4))] for w in words}
    fst = op8.Transducer(op8.Transducer.compile(entries.items()))
    assert [fst.ordinal(w) for w in sorted(words)] == list(range(len(words)))
    assert all(fst.ids(w) == ids for w, ids in entries.items())
    assert all(fst.ids(w + b"z") is None and (w[:-1] in words or fst.ids(w[:-1]) is None) for w in words)
    assert fst.states < sum(map(len, words)) / 3  # suffixes are shared
    empty = op8.Transducer(op8.Transducer.compile([]))
    assert empty.ids(b"a") is None and empty.ids(b"") is None


def test_long_words_merge_alike():
    own = op8.ByteBpe(BPE)
    rng = random.Random(4)
    for n in (2, 9, 63, 64):
        word = "".join(rng.choice("theand") for _ in range(n))
        assert own.merge(word) == own._merge_long([own._alphabet[b] for b in word.encode()])


def test_words_merge_alike_together():
    own = op8.ByteBpe(BPE)
    rng = random.Random(8)
    words = [rng.choice(["", " "]) + "".join(rng.choice("theandiosrlé'日") for _ in range(rng.randrange(0, 30))) for _ in range(6000)]
    assert own.merge_many(words) == [own.merge(w) for w in words]


def test_codec_equals_the_library(spark, odd_docs, odd_texts, no_docs, library):
    lexicon = op8.build_lexicon(odd_docs, BPE, top=50)
    rows = op8.codec_digests(odd_docs, BPE, lexicon).collect()
    text_of = {r.doc_id: r.text for r in odd_docs.collect()}
    assert len(rows) == odd_docs.count()
    for r in rows:
        ids = library_ids(library, text_of[r.doc_id])
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), text_of[r.doc_id]
        assert r.decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    plain = op8.encode_documents(odd_docs, BPE, lexicon).where("doc_id = 30").first()
    assert plain.ids == library_ids(library, text_of[30])
    assert op8.codec_digests(no_docs, BPE, op8.build_lexicon(no_docs, BPE)).count() == 0


def test_digests_part_by_part(odd_texts, monkeypatch):
    own = op8.ByteBpe(BPE)
    whole = own.digests(odd_texts)
    monkeypatch.setattr(op8.ByteBpe, "TOGETHER", 64)
    assert own.digests(odd_texts) == whole


def test_wavelet_matrix_answers():
    rng = np.random.default_rng(5)
    ids = np.concatenate([rng.integers(0, 50257, 3000), rng.integers(0, 5, 2500)]).astype(np.uint16)
    own = op2.WaveletMatrix(op2.WaveletMatrix.build([4, None, 9], [3000, 0, 2500], ids))
    assert not own._open  # nothing is inflated before it is asked for
    assert (own.ids() == ids).all() and own.doc_ids == [4, None, 9] and own.starts.tolist() == [0, 3000, 3000, 5500]
    for i in rng.integers(0, len(ids), 60):
        assert own.access(int(i)) == ids[i]
    for symbol in [0, 1, 4, int(ids[7]), 49999, 70000]:
        where = np.flatnonzero(ids == symbol)
        assert own.count(symbol) == len(where) and own.count(symbol, 100, 4000) == ((where >= 100) & (where < 4000)).sum()
        assert own.occurrences(symbol)[:40] == where[:40].tolist() or len(where) > 40
        assert own.select(symbol, len(where)) == -1 and (not len(where) or own.select(symbol, len(where) - 1) == where[-1])


def test_wavelet_planes_in_strips(monkeypatch):
    monkeypatch.setattr(op2, "STRIP", 128)
    monkeypatch.setattr(op2, "OPEN", 3)
    ids = np.random.default_rng(6).integers(0, 300, 5000).astype(np.uint16)
    own = op2.WaveletMatrix(op2.WaveletMatrix.build([1], [5000], ids))
    assert (own.ids() == ids).all() and [own.access(i) for i in range(0, 5000, 97)] == ids[::97].tolist() and len(own._open) <= 3
    for symbol in (0, 17, 299):
        assert own.occurrences(symbol) == np.flatnonzero(ids == symbol).tolist() and own.count(symbol, 1024, 2048) == (ids[1024:2048] == symbol).sum()


def test_wavelet_files_hold_every_document(spark, odd_docs, no_docs, library, tmp_path):
    path = op2.write_shards(odd_docs, BPE, str(tmp_path / "w"), shard_bytes=2000)
    assert spark.read.parquet(path).count() > 3
    files = spark.read.parquet(path).collect()
    assert len({(r.part, r.shard) for r in files}) == len(files)
    rows = sorted(op2.read_shards(spark, path).collect(), key=lambda r: r.start)
    docs = [(-1 if r.doc_id is None else r.doc_id, library_ids(library, r.text) + [0]) for r in odd_docs.collect()]
    docs.sort(key=lambda x: x[0])
    assert [-1 if r.doc_id is None else r.doc_id for r in rows] == [d for d, _ in docs]
    at = 0
    for r, (_, ids) in zip(rows, docs, strict=True):
        assert (r.start, r.n_tokens) == (at, len(ids)) and r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        at += len(ids)
    assert op2.read_shards(spark, op2.write_shards(no_docs, BPE, str(tmp_path / "none"))).count() == 0


def test_release_shrinks_the_heaps(spark):
    """A full collection wherever tasks run; with a local master that is this virtual machine."""
    beans = spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    full = lambda: sum(b.getCollectionCount() for b in beans if "Old" in b.getName() or "MarkSweep" in b.getName())
    before = full()
    common.release(spark)
    assert full() > before


def test_piece_cache_marks_distinct_pieces():
    """Marking looks at a batch's distinct pieces, keeps those of the last batches, and changes no result."""
    from fuzzygram.llm.chunks import PieceEncoder

    calls = []
    own = PieceEncoder(lambda pieces: calls.append(len(pieces)) or [p.encode() for p in pieces], 12)
    texts = [" ".join(["a", *["bb", "cc", "dd" * 40] * 50, f"n{i}"]) for i in range(30)]
    assert [own.encode([t])[0] for t in texts] == [t.encode() for t in texts]
    assert {"bb", "cc"} <= set(own._kept) and len(own._kept) <= 12 + 2 * PieceEncoder.MARKING and max(calls[1:]) == 3
    own = PieceEncoder(lambda pieces: [p.encode() for p in pieces], 12)
    own._tidy({"x", "y" * 100})
    assert "x" in own._marked and "y" * 100 not in own._marked
