"""BPE encoding and decoding through a minimal acyclic transducer of frequent words.

The corpus' most frequent pre-tokens (counted over all documents by Spark) are compiled into a minimal automaton whose arcs
carry ordinal increments: the sum along an accepting path is the word's rank in sorted order, which indexes its ids. Suffixes
are shared, the arrays are laid out flat and memory-mapped by every Python worker from a nameless file of its own, which a worker that starts elsewhere writes anew. Words that the lexicon lacks are merged exactly.

Defined results: null text counts as empty; an empty text has no ids and decodes to an empty text; the strings of added tokens inside a text become
their ids, as the library does; a single word of any length is merged in n log n; repeated rows give repeated rows.
"""

from __future__ import annotations

import codecs
import hashlib
import heapq
import json
import mmap
import re
import struct
import tempfile
from array import array
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .chunks import PieceEncoder
from .common import collector_paused, map_texts, shared_value, slices, stage_table, table

#: Words in the compiled lexicon, and cached pieces in a worker process (either bounds memory only; results don't depend on them).
LEXICON_WORDS = 40_000
PIECE_CACHE, WORD_CACHE = 600_000, 100_000
#: Cached pieces where a worker must leave room for other stages, and bytes of text that are encoded together there.
SMALL_CACHE, SMALL_BYTES = 100_000, 2 << 20
#: Bytes of text that are encoded together; longest piece that the counts for the lexicon look at (its words have 48 characters at most).
TEXT_BYTES, LONGEST_PIECE = 3 << 20, 64

# Fixed value: the characters that the tokenizers library takes for white space in its split pattern.
WHITE = r"\t\n\x0b\x0c\r \x85\xa0  -     　"
# Fixed value: the byte-level split pattern, with the white space spelt out.
SPLIT = rf"'s|'t|'re|'ve|'m|'ll|'d| ?\p{{L}}+| ?\p{{N}}+| ?[^{WHITE}\p{{L}}\p{{N}}]+|[{WHITE}]+(?![^{WHITE}])|[{WHITE}]+"


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte in a byte-level vocabulary: printable Latin-1 for itself, the rest from U+0100 on."""
    keep = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = iter(range(0x100, 0x200))
    return [chr(b) if b in set(keep) else chr(next(rest)) for b in range(256)]


class Transducer:
    """A minimal acyclic automaton over bytes with ordinal outputs and an id sequence for each accepted word."""

    MAGIC = b"FSTLEX01"

    @classmethod
    def compile(cls, entries: Iterable[tuple[bytes, list[int]]]) -> bytes:
        """Serialised automaton of (word, ids); words may come in any order and must differ."""
        ordered = sorted(entries)
        register: dict[tuple, int] = {}
        states: list[tuple[bool, list[tuple[int, int]]]] = []  # frozen: final, arcs
        path: list[list] = [[False, []]]  # open states along the last word: final, arcs

        def freeze(depth: int) -> None:
            while len(path) > depth + 1:
                final, arcs = path.pop()
                key = (final, tuple(arcs))
                if key not in register:
                    register[key] = len(states)
                    states.append((final, arcs))
                path[-1][1][-1] = (path[-1][1][-1][0], register[key])

        last = b""
        for word, _ in ordered:
            same = next((i for i, (a, b) in enumerate(zip(last, word, strict=False)) if a != b), min(len(last), len(word)))
            freeze(same)
            for b in word[same:]:
                path[-1][1].append((b, -1))
                path.append([False, []])
            path[-1][0] = True
            last = word
        freeze(0)
        states.append((path[0][0], path[0][1]))
        below = [0] * len(states)  # words accepted from a state; children are frozen before their parents
        first, labels, targets, outputs = [0], bytearray(), [], []
        for k, (final, arcs) in enumerate(states):
            seen = int(final)
            for label, target in arcs:
                labels.append(label)
                targets.append(target)
                outputs.append(seen)
                seen += below[target]
            below[k] = seen
            first.append(len(labels))
        ids = [i for _, own in ordered for i in own]
        parts = [
            np.array([f for f, _ in states], np.uint8).tobytes(), bytes(labels), np.array(first, np.uint32).tobytes(), np.array(targets, np.uint32).tobytes(), np.array(outputs, np.uint32).tobytes(),
            np.array([0, *np.cumsum([len(own) for _, own in ordered])], np.uint32).tobytes(), np.array(ids, np.uint32).tobytes(),
        ]
        head = cls.MAGIC + struct.pack("<7Q", *map(len, parts))
        return head + b"".join(p + b"\0" * (-len(p) % 4) for p in parts)

    def __init__(self, blob: bytes):
        """Open a compiled automaton; it is written to a nameless local file and memory-mapped, so pages are loaded as they are used."""
        with tempfile.TemporaryFile() as f:
            f.write(blob)
            f.flush()
            self._map = mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ)
        if self._map[:8] != self.MAGIC:
            raise ValueError("not a transducer file")
        sizes, at, views = struct.unpack("<7Q", self._map[8:64]), 64, []
        for n in sizes:
            views.append((at, n))
            at += n + -n % 4
        view = memoryview(self._map)
        self._final = view[views[0][0] : views[0][0] + views[0][1]]
        self._labels = views[1][0]
        self._first, self._target, self._output, self._offset, self._ids = (view[a : a + n].cast("I") for a, n in views[2:])
        self.states, self.arcs, self.root = sizes[0], sizes[1], sizes[0] - 1

    def ordinal(self, word: bytes) -> int:
        """Rank of an accepted word, or -1."""
        state, total, base, find, first = self.root, 0, self._labels, self._map.find, self._first
        for b in word:
            arc = find(b.to_bytes(), base + first[state], base + first[state + 1]) - base
            if arc < 0:
                return -1
            total += self._output[arc]
            state = self._target[arc]
        return total if self._final[state] else -1

    def ids(self, word: bytes) -> list[int] | None:
        """The ids of a word, or None if the lexicon lacks it."""
        k = self.ordinal(word)
        return None if k < 0 else self._ids[self._offset[k] : self._offset[k + 1]].tolist()


class ByteTable:
    """Byte strings by id, joined for whole arrays of ids at once."""

    def __init__(self, strings: dict[int, bytes]):
        size = max(strings) + 1
        ordered = [strings.get(i, b"") for i in range(size)]
        self._length = np.array([len(x) for x in ordered])
        self._start = np.cumsum(self._length) - self._length
        self._flat = np.frombuffer(b"".join(ordered), np.uint8)

    def join(self, ids: np.ndarray) -> tuple[bytes, np.ndarray]:
        """(the strings one after the other, the place where each id's string begins and the end)."""
        n = self._length[ids]
        ends = np.concatenate([[0], np.cumsum(n)])
        spot = np.repeat(self._start[ids] - ends[:-1], n) + np.arange(ends[-1])
        return self._flat[spot].tobytes(), ends


class ByteBpe:
    """A byte-level BPE read from a tokenizers file: exact encoding of any text, exact decoding of any ids."""

    def __init__(self, path: str, lexicon: bytes | None = None, pieces: int = PIECE_CACHE):
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self._alphabet = byte_alphabet()
        back = {c: b for b, c in enumerate(self._alphabet)}
        self._vocab: dict[str, int] = model["vocab"]
        pairs = (m if isinstance(m, list) else m.split(" ") for m in model["merges"])
        self._rank = {(a, b): k for k, (a, b) in enumerate(pairs)}
        self._none = len(self._rank)
        byte_vocab = self._vocab
        self._byte_ids = np.array([byte_vocab[c] for c in self._alphabet])
        keys = np.array([byte_vocab[a] << 20 | byte_vocab[b] for a, b in self._rank])
        order = np.argsort(keys)
        self._pair_keys, self._pair_ranks = keys[order], np.fromiter(self._rank.values(), np.int64, len(keys))[order]
        self._made = np.array([byte_vocab[a + b] for a, b in self._rank])
        self.bytes_of = {i: bytes(map(back.__getitem__, t)) for t, i in self._vocab.items()}
        self._added = {a["content"]: a["id"] for a in spec["added_tokens"]}
        self.bytes_of.update((i, t.encode()) for t, i in self._added.items())
        self._added_cut = re.compile("(" + "|".join(map(re.escape, sorted(self._added, key=len, reverse=True))) + ")") if self._added else None
        self._bytes = ByteTable(self.bytes_of)
        self._decimals = ByteTable({i: b"%d," % i for i in self.bytes_of})
        self._words = regex.compile(SPLIT).findall
        self._lexicon = Transducer(lexicon) if lexicon else None
        self._seen: dict[str, list[int]] = {}
        self._pieces = PieceEncoder(self._many, pieces)

    def merge(self, word: str) -> list[int]:
        """Ids of one pre-token by merging the best-ranked pair, leftmost first, until none is left."""
        parts = [self._alphabet[b] for b in word.encode()]
        return self._merge_long(parts) if len(parts) > 64 else [self._vocab[p] for p in self._merged(parts)]

    def _merged(self, parts: list[str]) -> list[str]:
        get, none = self._rank.get, self._none
        ranks = [get(pair, none) for pair in zip(parts, parts[1:], strict=False)]
        while ranks:
            best = min(ranks)
            if best == none:
                break
            i = ranks.index(best)
            parts[i] += parts[i + 1]
            del parts[i + 1], ranks[i]
            if i:
                ranks[i - 1] = get((parts[i - 1], parts[i]), none)
            if i < len(ranks):
                ranks[i] = get((parts[i], parts[i + 1]), none)
        return parts

    def _merge_long(self, parts: list) -> list[int]:
        """The same by a heap of pairs, in n log n."""
        after, before = [*range(1, len(parts)), -1], [*range(-1, len(parts) - 1)]
        rank = self._rank
        heap = [(r, i, parts[i] + parts[i + 1]) for i in range(len(parts) - 1) if (r := rank.get((parts[i], parts[i + 1]))) is not None]
        heapq.heapify(heap)
        while heap:
            _, i, made = heapq.heappop(heap)
            j = after[i] if parts[i] is not None else -1
            if j < 0 or parts[i] + parts[j] != made:
                continue
            parts[i], parts[j], after[i] = made, None, after[j]
            if after[j] >= 0:
                before[after[j]] = i
                if (r := rank.get((made, parts[after[j]]))) is not None:
                    heapq.heappush(heap, (r, i, made + parts[after[j]]))
            if (h := before[i]) >= 0 and (r := rank.get((parts[h], made))) is not None:
                heapq.heappush(heap, (r, h, parts[h] + made))
        return [self._vocab[p] for p in parts if p is not None]

    def merge_many(self, words: list[str]) -> list[list[int]]:
        """The ids of many pre-tokens: each round merges the best pair of every word at once, in arrays of words of about one length."""
        out: list[list[int]] = [[]] * len(words)
        raw = [w.encode() for w in words]
        groups: dict[int, list[int]] = {}
        for k, r in enumerate(raw):
            groups.setdefault(next((n for n in self.WIDTHS if len(r) <= n), 0), []).append(k)
        for width, members in groups.items():
            if not width or len(members) < 8:
                for k in members:
                    out[k] = self.merge(words[k])
                continue
            tokens = np.full((len(members), width + 1), -1, np.int64)
            sizes = np.array([len(raw[k]) for k in members])
            tokens[np.arange(width + 1) < sizes[:, None]] = self._byte_ids[np.frombuffer(b"".join([raw[k] for k in members]), np.uint8)]
            done = self._merge_rows(tokens)
            flat, cuts = done[done >= 0].tolist(), np.concatenate([[0], np.cumsum((done >= 0).sum(axis=1))]).tolist()
            for k, x, y in zip(members, cuts, cuts[1:], strict=False):
                out[k] = flat[x:y]
        return out

    #: Byte lengths of the arrays that words are merged in; longer words are merged one by one.
    WIDTHS = (10, 16, 32)

    def _pair_rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Merge ranks of pairs of ids; the number of merges where a pair doesn't merge."""
        key = np.where(right < 0, -1, left << 20 | right)
        spot = np.minimum(np.searchsorted(self._pair_keys, key), len(self._pair_keys) - 1)
        return np.where(self._pair_keys[spot] == key, self._pair_ranks[spot], self._none)

    def _merge_rows(self, tokens: np.ndarray) -> np.ndarray:
        """Rows of ids, -1 at their ends, with all merges done; every row has at least one -1."""
        ranks = self._pair_rank(tokens[:, :-1], tokens[:, 1:])
        done, place = tokens.copy(), np.arange(tokens.shape[1])
        rows = np.arange(len(tokens))
        while True:
            at = ranks.argmin(axis=1)
            own = np.arange(len(rows))
            best = ranks[own, at]
            live = best < self._none
            if not live.all():
                done[rows[~live]] = tokens[~live]
                if not live.any():
                    return done
                tokens, ranks, rows, at, best = tokens[live], ranks[live], rows[live], at[live], best[live]
                own = np.arange(len(rows))
            later = place > at[:, None]
            tokens = np.where(later, np.concatenate([tokens[:, 1:], np.full((len(rows), 1), -1)], axis=1), tokens)
            tokens[own, at] = self._made[best]
            ranks = np.where(later[:, :-1], np.concatenate([ranks[:, 1:], np.full((len(rows), 1), self._none)], axis=1), ranks)
            ranks[own, at] = self._pair_rank(tokens[own, at], tokens[own, at + 1])
            before = at > 0
            ranks[own[before], at[before] - 1] = self._pair_rank(tokens[own[before], at[before] - 1], tokens[own[before], at[before]])

    def _split(self, piece: str) -> list[str | int]:
        """Words and added tokens' ids of a piece."""
        body = piece[1:] if piece[:1] == " " else piece
        if body.isalpha():  # one run of letters is one word
            return [piece]
        if body[:-1].isalpha() and body[-1] in ".,;:!?":
            return [piece[:-1], piece[-1]]
        if "<" not in piece or not self._added_cut:
            return self._words(piece)
        out: list[str | int] = []
        for k, part in enumerate(self._added_cut.split(piece)):
            out += [self._added[part]] if k % 2 else self._words(part)
        return out

    def _many(self, pieces: list[str]) -> list[bytes]:
        """Ids of pieces as bytes: words met lately, then the lexicon, then merging all others together."""
        cut = [self._split(p) for p in pieces]
        if len(self._seen) > WORD_CACHE:
            self._seen.clear()
        seen = self._seen
        fresh = list({w for words in cut for w in words if w.__class__ is str and w not in seen})
        look = self._lexicon.ids if self._lexicon else lambda _: None
        found = [look(w.encode()) for w in fresh]
        rest = [w for w, ids in zip(fresh, found, strict=True) if ids is None]
        merged = iter(self.merge_many(rest))
        batch = {w: next(merged) if ids is None else ids for w, ids in zip(fresh, found, strict=True)}
        out = []
        for words in cut:
            if len(words) == 1 and words[0].__class__ is str:
                w = words[0]
                out.append(array("I", batch[w] if w in batch else seen[w]).tobytes())
                continue
            ids: list[int] = []
            for w in words:
                if w.__class__ is int:
                    ids.append(w)
                else:
                    own = batch.get(w)
                    if own is None:
                        own = seen[w]
                    elif len(w) < 64:
                        seen[w] = own  # words beside marks recur in other pieces
                    ids += own
            out.append(array("I", ids).tobytes())
        return out

    def encode_many(self, texts: list[str]) -> list[list[int]]:
        """Ids of whole texts."""
        return [memoryview(x).cast("I").tolist() for x in self._pieces.encode(texts)]

    def encode(self, text: str) -> list[int]:
        """Ids of a whole text."""
        return self.encode_many([text])[0]

    def decode(self, ids: Iterable[int]) -> str:
        """Text of ids, added tokens included."""
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")

    #: Bytes of ids whose strings are put together in one go; more are hashed part by part.
    TOGETHER = 1 << 20

    def _digest(self, coded: bytes) -> tuple[int, str, str]:
        written, decoded = hashlib.sha256(), hashlib.sha256()
        decoder = codecs.getincrementaldecoder("utf-8")("replace")
        ids = np.frombuffer(coded, np.uint32)
        for k in range(0, len(ids), max(1, self.TOGETHER // 4)):
            part = ids[k : k + max(1, self.TOGETHER // 4)].astype(np.int64)
            last = k + len(part) == len(ids)
            written.update(self._decimals.join(part)[0][: -1 if last else None])
            decoded.update(decoder.decode(self._bytes.join(part)[0], last).encode())
        return len(ids), written.hexdigest(), decoded.hexdigest()

    def digests(self, texts: list[str]) -> tuple[list[int], list[str], list[str]]:
        """For whole texts: number of ids, sha256 of the decimal ids joined by commas, sha256 of the text decoded from the ids."""
        out: tuple[list, list, list] = ([], [], [])
        group: list[bytes] = []
        size = 0
        for coded in [*self._pieces.encode(texts), None]:
            if group and (coded is None or size + len(coded) > self.TOGETHER):
                for mine, found in zip(out, self._digest_group(group) if size <= self.TOGETHER else zip(*map(self._digest, group), strict=True), strict=True):
                    mine += found
                group, size = [], 0
            if coded is not None:
                group.append(coded)
                size += len(coded)
        return out

    def _digest_group(self, coded: list[bytes]) -> tuple[list[int], list[str], list[str]]:
        ids = np.frombuffer(b"".join(coded), np.uint32).astype(np.int64)
        cuts = np.concatenate([[0], np.cumsum([len(x) // 4 for x in coded])])
        sha = lambda x: hashlib.sha256(x).hexdigest()
        written, at = self._decimals.join(ids)
        spans = at[cuts].tolist()
        decimal = [sha(written[a : max(a, b - 1)]) for a, b in zip(spans, spans[1:], strict=False)]
        decoded, at = self._bytes.join(ids)
        spans = at[cuts].tolist()
        return np.diff(cuts).tolist(), decimal, [sha(decoded[a:b].decode("utf-8", "replace").encode()) for a, b in zip(spans, spans[1:], strict=False)]


def frequent_words(docs: DataFrame, top: int = LEXICON_WORDS, text_col: str = "text") -> list[str]:
    """The most frequent words, at most ``top``: letter runs after a space or at a text's start, with the space that belongs to them.

    Every whole text is counted, by lossy counting: tasks send partial counts but for pieces that a table of some 300 000 held once, so a count is low by one for
    each such table at most. Which words are compiled changes no result. A histogram of counts (eight
    steps a doubling) tells how rare a word may be, so the driver receives no more words than it keeps.
    """

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()

        def flushed() -> pa.RecordBatch:
            often = [(w, n) for w, n in seen.items() if n > 1]
            seen.clear()
            return pa.RecordBatch.from_arrays([pa.array([w for w, _ in often], pa.string()), pa.array([n for _, n in often], pa.int64())], names=["piece", "n"])

        for batch in batches:
            for text in batch.column("text").to_pylist():
                seen.update(p for p in (text or "").split(" ") if len(p) <= LONGEST_PIECE)
                if len(seen) > 300_000:
                    yield flushed()
        yield flushed()

    pieces = map_texts(docs.select(F.col(text_col).alias("text")), count, "piece string, n long").groupBy("piece").agg(F.sum("n").alias("n"))
    words = pieces.select(F.concat(F.lit(" "), F.regexp_extract("piece", r"^\p{L}+", 0)).alias("word"), "n").groupBy("word").agg(F.sum("n").alias("n"))
    counted = words.where("n > 1 and length(word) between 2 and 48")
    kept = stage_table(docs.sparkSession, counted.select("word", F.floor(8 * F.log2("n")).cast("int").alias("step")), "words")
    least, held = 1 << 20, 0
    for row in sorted(kept.groupBy("step").count().collect(), reverse=True):  # a few hundred steps at most
        held += row["count"]
        if held > top:
            break
        least = row.step
    return sorted(r.word for r in kept.where(F.col("step") >= least).select("word").collect())


def build_lexicon(docs: DataFrame, path: str, top: int = LEXICON_WORDS, text_col: str = "text") -> bytes:
    """Compile the frequent words of a corpus with their ids."""
    bpe = ByteBpe(path)
    return Transducer.compile((w.encode(), bpe.merge(w)) for w in frequent_words(docs, top, text_col))


_CODECS: dict[tuple[str, int, int], ByteBpe] = {}


def codec(path: str, lexicon, pieces: int = PIECE_CACHE) -> ByteBpe:
    """The codec of this process; ``lexicon`` is a broadcast of the compiled words."""
    key = (path, lexicon.id if hasattr(lexicon, "id") else id(lexicon), pieces)
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = ByteBpe(path, lexicon.value, pieces)
    return _CODECS[key]


def forget_codecs() -> None:
    """Drop this process' codec. A function of the module: the functions that Spark ships carry copies of the module's variables, and clearing a copy frees nothing."""
    _CODECS.clear()


def encode_documents(docs: DataFrame, path: str, lexicon: bytes, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document: (id, ids array<int>)."""
    shared = shared_value(docs.sparkSession, lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, shared)
        for batch in slices(batches, "text", TEXT_BYTES):
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(own.encode_many([t or "" for t in batch.column("text").to_pylist()]), pa.list_(pa.int32()))], names=[id_col, "ids"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_texts(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"`{id_col}` {kind}, ids array<int>")


def codec_digests(docs: DataFrame, path: str, lexicon: bytes, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = (), stay: bool = True) -> DataFrame:
    """Encode, then decode those ids: (id, n_tokens, ids_sha256, decoded_sha256), and the named other columns as they were.

    Without ``stay`` caches are small and a task drops its codec at its end, which costs time and frees the worker's memory for other stages.
    """
    shared = shared_value(docs.sparkSession, lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = codec(path, shared, PIECE_CACHE if stay else SMALL_CACHE)
        for batch in slices(batches, "text", TEXT_BYTES if stay else SMALL_BYTES):
            with collector_paused():
                n, ids_sha, text_sha = own.digests([t or "" for t in batch.column("text").to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column(k) for k in ("id", *(f"keep{i}" for i in range(len(keep))))] + [pa.array(n, pa.int64()), pa.array(ids_sha), pa.array(text_sha)], names=[id_col, *keep, "n_tokens", "ids_sha256", "decoded_sha256"])
        del own
        if not stay:
            forget_codecs()

    fields = [f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in (id_col, *keep)]
    picked = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), *(F.col(c).alias(f"keep{i}") for i, c in enumerate(keep)))
    return map_texts(picked, run, ", ".join([*fields, "n_tokens long", "ids_sha256 string", "decoded_sha256 string"]))


def op8_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Encode and decode every whole text of ``documents``."""
    from fuzzygram import _tokenizer_assets

    docs, path = table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json")
    return codec_digests(docs, path, build_lexicon(docs, path)).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")
