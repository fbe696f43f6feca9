"""Token-id output as wavelet matrices, one compressed file row per shard of consecutive documents.

A shard's ids are stored as one bit-plane for each binary digit, most significant first; after each plane the sequence is
stably parted by that digit. Each plane carries a directory of ones before every block, so access, counting and occurrence lookup
are a few rank or select steps for each plane, answered from the one compressed file without unpacking the ids.

Container: Parquet files whose rows are (part, shard, tokens, blob); Spark's committed writer makes them safe against lost executors and
usable in any store. A shard is bounded by ``SHARD_BYTES`` plus one document.

Defined results: null text counts as empty; a document has at least its end id; rows without id come first; rows that share an id, or have none, keep the order in which the
table holds them and fill as many shards as they need; repeated rows are stored repeatedly; an empty table gives no shard.
"""

from __future__ import annotations

import json
import os
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .chunks import PieceEncoder
from .common import collector_paused, fresh_path, in_order, map_texts, slices, table

#: Characters of text that a shard is cut at, and bytes that are encoded together.
SHARD_BYTES, TEXT_BYTES = 4 << 20, 3 << 20
PIECE_CACHE = 500_000
BLOCK = 512  # bits between two entries of a rank directory
#: Bytes of a plane that are compressed together (a multiple of the block), and strips that a reader keeps inflated.
STRIP, OPEN = 1 << 15, 256


class WaveletMatrix:
    """Succinct sequence of non-negative integers with access, rank, select and whole decoding.

    Planes are compressed in strips, so a rank or select step inflates one strip of a plane, not the plane.
    """

    MAGIC = b"WAVELET2"

    @classmethod
    def build(cls, doc_ids: list[int | None], lengths: list[int], ids: np.ndarray) -> bytes:
        """Serialise the concatenated ids of some documents."""
        pack = zstandard.ZstdCompressor(level=1).compress
        levels = max(1, int(ids.max()).bit_length() if len(ids) else 1)
        parts = [pack(np.array([d or 0 for d in doc_ids], np.int64).tobytes()), pack(np.array([d is None for d in doc_ids], np.uint8).tobytes()), pack(np.array(lengths, np.int64).tobytes())]
        row = ids
        for digit in range(levels - 1, -1, -1):
            ones = (row & row.dtype.type(1 << digit)) != 0
            packed = np.packbits(ones, bitorder="little")
            whole = np.zeros(-(-len(row) // BLOCK) * (BLOCK // 64), np.uint64)
            whole.view(np.uint8)[: len(packed)] = packed
            blocks = np.bitwise_count(whole).reshape(-1, BLOCK // 64).sum(axis=1, dtype=np.uint32)
            if digit:
                row = np.concatenate([row.compress(~ones), row.compress(ones)])  # far faster than indexing by a mask
            parts += [pack(packed[k : k + STRIP].tobytes()) for k in range(0, len(packed), STRIP)] + [pack(blocks.tobytes())]
        head = cls.MAGIC + struct.pack("<QII", len(ids), len(doc_ids), levels) + struct.pack(f"<{len(parts)}Q", *map(len, parts))
        return head + b"".join(parts)

    def __init__(self, blob: bytes):
        if blob[:8] != self.MAGIC:
            raise ValueError("not a wavelet file")
        self.n, self.n_docs, self.levels = struct.unpack_from("<QII", blob, 8)
        self._strips = -(-self.n // (8 * STRIP))
        sizes = struct.unpack_from(f"<{3 + (self._strips + 1) * self.levels}Q", blob, 24)
        self._blob, at, self._parts = blob, 24 + 8 * len(sizes), []
        for s in sizes:
            self._parts.append((at, s))
            at += s
        self._unpack = zstandard.ZstdDecompressor().decompress
        self._open: dict[int, np.ndarray] = {}
        self._before: dict[int, np.ndarray] = {}
        missing = self._part(1, np.uint8)
        self.doc_ids = [None if m else int(d) for d, m in zip(self._part(0, np.int64), missing, strict=True)]
        self.lengths = self._part(2, np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)])

    def _part(self, k: int, kind) -> np.ndarray:
        a, s = self._parts[k]
        return np.frombuffer(self._unpack(self._blob[a : a + s]), kind)

    def _block(self, level: int, block: int) -> np.ndarray:
        """The bytes of one block of a plane, from the strip that holds them."""
        strip, at = divmod(block * BLOCK // 8, STRIP)
        k = 3 + level * (self._strips + 1) + strip
        if k not in self._open:
            if len(self._open) >= OPEN:
                self._open.clear()
            self._open[k] = self._part(k, np.uint8)
        return self._open[k][at : at + BLOCK // 8]

    def _directory(self, level: int) -> np.ndarray:
        """Ones of a plane before each block, and in all."""
        if level not in self._before:
            self._before[level] = np.concatenate([[0], np.cumsum(self._part(2 + (level + 1) * (self._strips + 1), np.uint32), dtype=np.int64)])
        return self._before[level]

    def _ones(self, level: int, i: int) -> int:
        """Ones of a plane before position i."""
        block, rest = divmod(i, BLOCK)
        before = int(self._directory(level)[block])
        return before + int(np.unpackbits(self._block(level, block)[: (rest + 7) // 8], bitorder="little")[:rest].sum()) if rest else before

    def _bit(self, level: int, i: int) -> int:
        block, rest = divmod(i, BLOCK)
        return int(self._block(level, block)[rest >> 3] >> (rest & 7)) & 1

    def _zeros(self, level: int) -> int:
        return self.n - int(self._directory(level)[-1])

    def access(self, i: int) -> int:
        """The id at position i."""
        out = 0
        for level in range(self.levels):
            bit = self._bit(level, i)
            ones = self._ones(level, i)
            i = self._zeros(level) + ones if bit else i - ones
            out = out << 1 | bit
        return out

    def _range(self, symbol: int, lo: int, hi: int) -> tuple[int, int]:
        if symbol >> self.levels:
            return 0, 0
        for level in range(self.levels):
            a, b = self._ones(level, lo), self._ones(level, hi)
            if symbol >> (self.levels - 1 - level) & 1:
                lo, hi = self._zeros(level) + a, self._zeros(level) + b
            else:
                lo, hi = lo - a, hi - b
        return lo, hi

    def count(self, symbol: int, lo: int = 0, hi: int | None = None) -> int:
        """Occurrences of an id within positions [lo, hi)."""
        a, b = self._range(symbol, lo, self.n if hi is None else hi)
        return b - a

    def _select_bit(self, level: int, bit: int, k: int) -> int:
        before = self._directory(level)
        ahead = lambda b: int(before[b]) if bit else min(b * BLOCK, self.n) - int(before[b])
        low, high = 0, len(before) - 1  # the last block with at most k such bits before it, by bisection
        while high - low > 1:
            mid = (low + high) // 2
            low, high = (mid, high) if ahead(mid) <= k else (low, mid)
        bits = np.unpackbits(self._block(level, low), bitorder="little")[: self.n - low * BLOCK]
        return low * BLOCK + int(np.flatnonzero(bits == bit)[k - ahead(low)])

    def select(self, symbol: int, k: int) -> int:
        """Position of occurrence k (from 0) of an id; -1 if there are not so many."""
        lo, hi = self._range(symbol, 0, self.n)
        if not 0 <= k < hi - lo:
            return -1
        at = lo + k
        for level in range(self.levels - 1, -1, -1):
            bit = symbol >> (self.levels - 1 - level) & 1
            at = self._select_bit(level, bit, at - self._zeros(level) if bit else at)
        return at

    def occurrences(self, symbol: int) -> list[int]:
        """All positions of an id, ascending."""
        return [self.select(symbol, k) for k in range(self.count(symbol))]

    def ids(self) -> np.ndarray:
        """The whole sequence, from the last plane back to the first."""
        row = np.zeros(self.n, np.uint32 if self.levels > 16 else np.uint16)
        for level in range(self.levels - 1, -1, -1):
            first = 3 + level * (self._strips + 1)
            packed = np.concatenate([np.zeros(0, np.uint8), *(self._part(first + k, np.uint8) for k in range(self._strips))])
            ones = np.unpackbits(packed, bitorder="little", count=self.n).view(bool)
            at = np.flatnonzero(~ones)
            above = np.empty_like(row)
            above[at] = row[: len(at)]
            above[np.flatnonzero(ones)] = row[len(at) :] | row.dtype.type(1 << (self.levels - 1 - level))
            row = above
        return row


class LibraryEncoder:
    """The tokenizers library behind a cache of pieces that encode independently."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self._own = Tokenizer.from_file(path)
        self._own.no_truncation()
        self._own.no_padding()
        wide = self._own.get_vocab_size() > 1 << 16
        self.kind = np.uint32 if wide else np.uint16
        spec = json.loads(self._own.to_str())
        # Bytes of the text that each id stands for, where the file says that ids cover the text byte by byte.
        plain = spec.get("normalizer") is None and (spec.get("pre_tokenizer") or {}).get("type") == "ByteLevel" and not spec["pre_tokenizer"].get("add_prefix_space")
        self._bytes = None
        if plain and not spec["model"].get("unk_token"):
            self._bytes = np.zeros(self._own.get_vocab_size(), np.int64)
            for token, i in self._own.get_vocab().items():
                self._bytes[i] = len(token)
            for a in spec["added_tokens"]:
                self._bytes[a["id"]] = len(a["content"].encode())
                plain = plain and not (a["lstrip"] or a["rstrip"] or a["single_word"] or a["normalized"])
            self._bytes = self._bytes if plain else None
        self._pieces = PieceEncoder(self._many, PIECE_CACHE)

    def _many(self, pieces: list[str]) -> list[bytes]:
        """Pieces through the library, thousands in one call where that encodes them alike: those from a space before a character to a character."""
        joint = [k for k, p in enumerate(pieces) if self._bytes is not None and len(p) > 1 and p[0] == " " and not p[1].isspace() and not p[-1].isspace()]
        out: list[bytes] = [b""] * len(pieces)
        if joint:
            chosen = pieces if len(joint) == len(pieces) else [pieces[k] for k in joint]
            whole = "".join(chosen)
            sizes = map(len, chosen) if whole.isascii() else (len(p.encode()) for p in chosen)
            ids = np.array(self._own.encode_batch_fast([whole], add_special_tokens=False)[0].ids, np.int64)
            ends = np.searchsorted(np.cumsum(self._bytes[ids]), np.cumsum(np.fromiter(sizes, np.int64, len(chosen)))) + 1
            data, width = ids.astype(self.kind).tobytes(), self.kind().itemsize
            for k, a, b in zip(joint, [0, *ends.tolist()], ends.tolist(), strict=False):
                out[k] = data[a * width : b * width]
        own = set(joint)
        rest = [k for k in range(len(pieces)) if k not in own]
        for k, e in zip(rest, self._own.encode_batch_fast([pieces[k] for k in rest], add_special_tokens=False), strict=True):
            out[k] = np.array(e.ids, self.kind).tobytes()
        return out

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts, without added special tokens, as ``kind``."""
        return self._pieces.encode(texts)


_ENCODERS: dict[str, LibraryEncoder] = {}


def encoder(path: str) -> LibraryEncoder:
    """The encoder of this process."""
    if path not in _ENCODERS:
        _ENCODERS[path] = LibraryEncoder(path)
    return _ENCODERS[path]


def write_shards(docs: DataFrame, tokenizer_path: str, out_path: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", shard_bytes: int = SHARD_BYTES) -> str:
    """Encode all documents and write their shards under ``out_path``; documents ascend by id within shards, over the shards of a file, and over the files.

    One shuffle brings the texts into ranges of ids. A task encodes its range as a stream and closes a shard whenever ``shard_bytes`` of text are in it, so it holds one shard at a time.
    """
    from pyspark import TaskContext

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, part = encoder(tokenizer_path), TaskContext.get().partitionId()
        end = own.kind(end_id).tobytes()
        shard, size, keys, held = 0, 0, [], []

        def closed() -> pa.RecordBatch:
            width = own.kind().itemsize
            blob = WaveletMatrix.build(keys, [len(x) // width for x in held], np.frombuffer(b"".join(held), own.kind))
            return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([shard], pa.int32()), pa.array([sum(map(len, held)) // width], pa.int64()), pa.array([blob], pa.binary())], names=["part", "shard", "n_tokens", "blob"])

        for batch in slices(batches, "text", TEXT_BYTES):
            texts = [t or "" for t in batch.column("text").to_pylist()]
            with collector_paused():
                ids = own.encode(texts)
            for d, t, x in zip(batch.column("id").to_pylist(), texts, ids, strict=True):
                if held and size >= shard_bytes:
                    yield closed()
                    shard, size, keys, held = shard + 1, 0, [], []
                keys.append(d)
                held.append(x + end)
                size += len(t)
        if held:
            yield closed()

    map_texts(in_order(docs, id_col, text_col), build, "part int, shard int, n_tokens long, blob binary").write.option("compression", "uncompressed").parquet(out_path)
    return out_path


def read_shards(spark: SparkSession, path: str) -> DataFrame:
    """Documents of written shards: (doc_id, start, n_tokens, ids_crc32), decoded from the files."""
    files = spark.read.schema("part int, shard int, n_tokens long, blob binary").parquet(path)
    # One small row a shard: the ids before it in its file, and those of all files before that. The blobs aren't read for it and never move.
    sizes = files.select("part", "shard", "n_tokens")
    inside = sizes.withColumn("inner", F.sum("n_tokens").over(Window.partitionBy("part").orderBy("shard")) - F.col("n_tokens"))
    whole = sizes.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    outer = whole.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("outer"))  # a row a file, 200 000 at most
    before = inside.join(outer, "part").select("part", "shard", (F.col("inner") + F.col("outer")).alias("base"))

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, shard, blob in zip(batch.column("part").to_pylist(), batch.column("shard").to_pylist(), batch.column("blob"), strict=True):
                own = WaveletMatrix(blob.as_py())
                ids = memoryview(own.ids().astype("<u4")).cast("B")
                crc = [zlib.crc32(ids[4 * a : 4 * b]) for a, b in zip(own.starts[:-1].tolist(), own.starts[1:].tolist(), strict=True)]
                n = len(own.doc_ids)
                yield pa.RecordBatch.from_arrays([pa.array([part] * n, pa.int32()), pa.array([shard] * n, pa.int32()), pa.array(own.doc_ids, pa.int64()), pa.array(own.starts[:-1], pa.int64()), pa.array(own.lengths, pa.int64()), pa.array(crc, pa.int64())], names=["part", "shard", "doc_id", "inner", "n_tokens", "ids_crc32"])

    found = map_texts(files.select("part", "shard", "blob"), unpack, "part int, shard int, doc_id long, inner long, n_tokens long, ids_crc32 long")
    return found.join(before, ["part", "shard"]).select("doc_id", (F.col("inner") + F.col("base")).alias("start"), "n_tokens", "ids_crc32")


def op2_wavelet_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write ``documents`` as wavelet files in doc_id order and read every document's ids back."""
    from fuzzygram import _tokenizer_assets

    path = write_shards(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), fresh_path(spark, "wavelet"))
    return read_shards(spark, path)
