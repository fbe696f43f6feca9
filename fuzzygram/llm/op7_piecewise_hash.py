"""Document fingerprints by context-triggered piecewise hashing.

A hash of the last seven bytes, rolled over the text, ends a chunk wherever its low bits are all ones; each chunk gives one of 64
characters. A fingerprint is ``block:signature:signature at twice the block``, with the block chosen so that a signature has about
32 to 64 characters. Fingerprints compare by edit distance at equal blocks, or across one doubling.

Boundaries for all block sizes come from one hash array, chunk hashes from one running sum of a polynomial hash: no loop over bytes.

Defined results: null counts as empty; the empty text has fingerprint ``4::``; texts are ordered by id (rows without id first), rows of one id as the table holds them;
the document after the last is the first; a lone document follows itself; repeated rows give repeated rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import in_order, map_texts, slices, stage_table, table

WINDOW = 7
LEAST_BLOCK = 4
LENGTH = 64
ALPHABET = np.frombuffer(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", np.uint8)
#: Bytes of text that are held as Python strings at once.
TEXT_BYTES = 4 << 20
_MIX = np.uint64(0x9E3779B97F4A7C15)
_BASE = 0x2545F4914F6CDD1D  # odd, so it has an inverse modulo 2^64
_POWERS = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse, kept for this process up to 4 M entries."""
    if len(_POWERS[0]) < n:
        size = max(n, min(1 << 22, 2 * len(_POWERS[0])), 1 << 16)
        fresh = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            fresh.append(np.multiply.accumulate(steps))
        if size > 1 << 22:
            return fresh[0], fresh[1]
        _POWERS[:] = fresh
    return _POWERS[0], _POWERS[1]


def piecewise(text: str | bytes | None) -> str:
    """The fingerprint of a whole text."""
    data = text if isinstance(text, bytes) else (text or "").encode("utf-8", "surrogatepass")
    n = len(data)
    if not n:
        return f"{LEAST_BLOCK}::"
    padded = np.zeros(n + WINDOW, np.uint8)
    padded[WINDOW:] = np.frombuffer(data, np.uint8)
    # Eight bytes from every position on; the last seven of the text up to position i are bytes 1 to 7 of the word at i.
    words = np.empty(n, np.uint64)
    for shift in range(8):
        part = padded[shift : shift + (n - shift + 7) // 8 * 8 if shift else None]
        usable = len(part) // 8
        own = np.frombuffer(part[: usable * 8].tobytes(), "<u8")
        rows = len(range(shift, n, 8))
        words[shift::8][: min(rows, usable)] = own[:rows]
        if usable < rows:
            for i in range(shift + usable * 8, n, 8):
                words[i] = int.from_bytes(padded[i : i + 8].tobytes().ljust(8, b"\0"), "little")
    rolled = ((words >> np.uint64(8)) * _MIX) >> np.uint64(32)
    power, inverse = _powers(n + 1)
    sums = np.cumsum((padded[WINDOW:].astype(np.uint64) + np.uint64(1)) * power[:n])

    def signature(block: int) -> bytes:
        ends = np.flatnonzero((rolled & np.uint64(block - 1)) == np.uint64(block - 1)) + 1
        if not len(ends) or ends[-1] != n:
            ends = np.append(ends, n)
        if len(ends) > LENGTH:
            ends = np.append(ends[: LENGTH - 1], n)
        starts = np.concatenate([[0], ends[:-1]])
        before = np.where(starts > 0, sums[starts - 1], np.uint64(0))
        h = (sums[ends - 1] - before) * inverse[starts]
        h = (h ^ (h >> np.uint64(29))) * _MIX
        return ALPHABET[(h >> np.uint64(58)).astype(np.int64)].tobytes()

    block = LEAST_BLOCK
    while block * LENGTH < n:
        block *= 2
    own = signature(block)
    while len(own) < LENGTH // 2 and block > LEAST_BLOCK:
        block //= 2
        own = signature(block)
    return f"{block}:{own.decode()}:{signature(2 * block).decode()}"


def likeness(a: Column, b: Column) -> Column:
    """Likeness of two fingerprint columns from 0 to 1: one less the edit distance over the longer signature, at compatible blocks."""

    def near(x: Column, y: Column) -> Column:
        longer = F.greatest(F.length(x), F.length(y))
        return F.when(longer == 0, F.lit(0.0)).otherwise(1.0 - F.levenshtein(x, y) / longer)

    p, q = F.split(a, ":"), F.split(b, ":")
    m, n = p[0].cast("long"), q[0].cast("long")
    return (
        F.when(a == b, F.lit(1.0))
        .when(m == n, F.greatest(near(p[1], q[1]), near(p[2], q[2])))
        .when(m == 2 * n, near(p[1], q[2]))
        .when(2 * m == n, near(p[2], q[1]))
        .otherwise(F.lit(0.0))
    )


def fingerprint_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array([piecewise(t) for t in batch.column("text").to_pylist()])], names=[id_col, "fingerprint"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_texts(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), run, f"`{id_col}` {kind}, fingerprint string")


ROWS = "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, next_fingerprint string"


def _with_next(key, text: str, own: str, after: str, after_fp: str) -> tuple:
    """A result row from a text and the one after it."""
    half = len(text) // 2
    edited = (text[: len(text) - half] + after[:half]).encode("utf-8", "surrogatepass")
    return key, len(text), hashlib.sha256(edited).hexdigest(), own, piecewise(edited), after_fp


def with_successor(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text, of its edited text and of the next text by id, by one shuffle into ordered ranges.

    A range is one stream. Its first and last text have no neighbour there; they are written beside the results (two rows a range) and the last text of a range meets the
    first one of the next range that has any by a join.
    """
    from pyspark import TaskContext

    spark = docs.sparkSession
    kinds = [pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.string(), pa.string()]
    names = ["part", "edge", *(c.split()[0] for c in ROWS.split(", ")), "text"]

    def rows(out: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * 9, kinds, strict=True)], names=names)

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, waiting = TaskContext.get().partitionId(), None
        for batch in slices(batches, "text", TEXT_BYTES):
            out: list[tuple] = []
            for d, text in zip(batch.column("id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                text = text or ""
                own = piecewise(text)
                if waiting is None:
                    out.append((part, "first", None, None, None, own, None, None, text))
                else:
                    out.append((part, None, *_with_next(*waiting, text, own), None))
                waiting = (d, text, own)
            yield rows(out)
        if waiting is not None:
            yield rows([(part, "last", waiting[0], None, None, waiting[2], None, None, waiting[1])])

    walked = stage_table(spark, map_texts(in_order(docs, id_col, text_col), walk, f"part int, edge string, {ROWS}, text string"), "walked")
    first = walked.where("edge = 'first'").select("part", F.col("text").alias("after"), F.col("fingerprint").alias("after_fp"))
    # One number a range, 200 000 at most; the range after the last is the first.
    ends = first.select("part").withColumn("next", F.coalesce(F.lead("part").over(Window.orderBy("part")), F.min("part").over(Window.partitionBy())))
    last = walked.where("edge = 'last'").select("part", "id", "text", F.col("fingerprint").alias("own")).join(ends, "part")
    met = last.select("id", "text", "own", F.col("next").alias("part")).join(first, "part").select("id", "text", "own", "after", "after_fp")

    def join_ends(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", TEXT_BYTES):
            out = [_with_next(*r) for r in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * 6, kinds[2:8], strict=True)], names=names[2:8])

    inner = walked.where("edge is null").select(*names[2:8])
    return inner.union(map_texts(met, join_ends, ROWS)).withColumnRenamed("id", id_col)


def op7_piecewise_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of every whole text of ``documents`` and of its edited text, with their likeness and that to the next document."""
    found = with_successor(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("next_fingerprint")).alias("near_next"))
