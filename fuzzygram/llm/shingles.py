"""Texts whose sets of five-word shingles have a Jaccard similarity of ``SIMILAR`` or more.

1. Every whole text becomes the sorted hashes of its distinct shingles, a hash of that set, and ``BANDS`` keys of ``ROWS`` minimum hashes each. Texts with equal sets are one from then on.
2. Sets that share a key are candidates: a pair at exactly 0.8 shares none with a probability below 5e-8, a nearer pair with a lower one.
3. Candidates are verified by their exact similarity; verified pairs are the edges of the groups.

All sets of a key are first compared with the one of them that shares most with others. Components of the links found so far tell which sets belong together; keys that hold one component are
done. Keys that are left and share sets form blocks. A block of at most ``BLOCK_SETS`` sets with ``BLOCK_SHINGLES`` shingles goes to one task, which looks at all its pairs of different components in
memory and sends out a link for each set and component. In larger blocks, what is outside a key's largest component is compared with members of it, one a key and round, for
``STARS`` rounds or until a round links nothing; then the pairs of different components that are left under a key are compared. So no pair under a key is left out but those that links already
join, and copies never expand into all their pairs; only many unlike sets under one key of an overlarge block would.

Defined results: upper and lower case of ASCII letters and kinds of white space don't count; a text of less than five words is one shingle; null and blank texts are one group.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import if_few, map_texts, slices, stage_table
from .components import connected_components

SEED = 43
WORDS = 5
SIMILAR = 0.8
BANDS, ROWS = 32, 4
STARS = 6
#: What one task compares in memory.
BLOCK_SETS, BLOCK_SHINGLES = 4096, 6_000_000
_MULTIPLIERS = np.random.default_rng(5).integers(1 << 62, 1 << 63, BANDS * ROWS).astype(np.uint64) * np.uint64(2) + np.uint64(1)
_FLIPS = np.random.default_rng(6).integers(0, 1 << 63, BANDS * ROWS).astype(np.uint64)


def shingle_set(text: str | None) -> np.ndarray:
    """Sorted distinct hashes of a text's shingles."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if len(words) < WORDS:
        return np.array([xxh64_intdigest(b" ".join(words), SEED)] if words else [], np.uint64)
    found, step = [], 1 << 16
    for k in range(0, len(words) - WORDS + 1, step):
        part = words[k : k + step + WORDS - 1]
        joined = map(b"%b %b %b %b %b".__mod__, zip(*(part[i:] for i in range(WORDS)), strict=False))
        found.append(np.unique(np.fromiter(map(xxh64_intdigest, joined, repeat(SEED)), np.uint64, len(part) - WORDS + 1)))
    return np.unique(np.concatenate(found))


def set_hash(own: np.ndarray) -> int:
    """One signed number for a set; 0 for the empty one."""
    from xxhash import xxh64_intdigest

    return int(np.array(xxh64_intdigest(own.astype("<u8").tobytes(), SEED), np.uint64).view(np.int64)) if len(own) else 0


def band_keys(own: np.ndarray) -> np.ndarray:
    """The set's key in every band."""
    least = np.full(BANDS * ROWS, ~np.uint64(0))
    for k in range(0, len(own), 2048):
        np.minimum(least, ((own[k : k + 2048, None] ^ _FLIPS) * _MULTIPLIERS).min(axis=0), out=least)
    keys = np.arange(BANDS, dtype=np.uint64)
    for row in least.reshape(BANDS, ROWS).T:
        keys = (keys ^ row) * np.uint64(0x9E3779B97F4A7C15)
        keys ^= keys >> np.uint64(29)
    return keys.view(np.int64)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    """Jaccard similarity of two sorted sets."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    at = np.minimum(np.searchsorted(b, a), len(b) - 1)
    both = int((b[at] == a).sum())
    return both / (len(a) + len(b) - both)


def sketches(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, th, fp, n, keys, own): a hash of every text, hash and size of its set, its keys, and the set itself."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices([batch], "text", 1 << 20):
                sets = [shingle_set(t) for t in part.column("text").to_pylist()]
                columns = [pa.array([set_hash(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([band_keys(s) for s in sets], pa.list_(pa.int64())), pa.array([s.astype("<u8").tobytes() for s in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays([part.column("id"), part.column("th"), *columns], names=["id", "th", "fp", "n", "keys", "own"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_texts(docs.select(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col)).alias("th"), F.col(text_col).alias("text")), run, f"id {kind}, th long, fp long, n long, keys array<long>, own binary")


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        own_a, own_b = (batch.column(c).to_pylist() for c in ("own_a", "own_b"))
        near = [likeness(np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")) >= SIMILAR for x, y in zip(own_a, own_b, strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], names=["a", "b"]).filter(pa.array(near, pa.bool_()))


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """Those of the distinct pairs (a, b) that are similar enough; ``sets`` has (fp, own)."""
    left, right = (sets.select(F.col("fp").alias(c), F.col("own").alias(f"own_{c}")) for c in ("a", "b"))
    return map_texts(pairs.join(left, "a").join(right, "b").select("a", "b", "own_a", "own_b"), _verified, "a long, b long")


def _fitting(x, y):
    """Whether the sizes of two sets allow the similarity."""
    return F.least(x, y) >= F.greatest(x, y) * F.lit(SIMILAR) - F.lit(1e-6)


def _pairs(rows: DataFrame) -> DataFrame:
    """(a, b), a > b, of the sets that share a key and aren't known to belong together; ``rows`` has (key, fp, n, label)."""
    x, y = rows.alias("x"), rows.alias("y")
    met = x.join(y, "key").where((F.col("x.fp") > F.col("y.fp")) & (F.col("x.label") != F.col("y.label")))
    return met.where(_fitting(F.col("x.n"), F.col("y.n"))).select(F.col("x.fp").alias("a"), F.col("y.fp").alias("b")).distinct()


def _against(rows: DataFrame, centre: DataFrame) -> DataFrame:
    """(a, b): the sets of each key next to the key's centre (key, b, m, own), where their labels differ and their sizes fit."""
    met = rows.join(centre, "key").where((F.col("label") != F.col("own")) & _fitting(F.col("n"), F.col("m")))
    return met.select(F.greatest("fp", "b").alias("a"), F.least("fp", "b").alias("b")).distinct()


def _first_star(rows: DataFrame) -> DataFrame:
    """Pairs with the set that shares most with others, of those under each key: mostly the text that the others are copies of. ``rows`` has (key, fp, n, members)."""
    weight = rows.groupBy("fp").agg(F.sum("members").alias("weight"))
    known = rows.join(weight, "fp").withColumn("label", F.col("fp"))
    centre = known.groupBy("key").agg(F.min(F.struct(-F.col("weight"), "fp", "n")).alias("c")).select("key", F.col("c.fp").alias("b"), F.col("c.n").alias("m"), F.col("c.fp").alias("own"))
    return _against(known, centre)


def _next_star(rows: DataFrame, step: int) -> DataFrame:
    """Pairs of each key's sets outside its largest component with one set of that component, another one for each key and step."""
    sizes = rows.groupBy("key", "label").agg(F.count("*").alias("size"))
    largest = sizes.groupBy("key").agg(F.max(F.struct("size", "label")).alias("l")).select("key", F.col("l.label").alias("label"))
    centre = rows.join(largest, ["key", "label"]).groupBy("key").agg(F.min(F.struct(F.xxhash64("key", "fp", F.lit(step)), "fp", "n", "label")).alias("c"))
    return _against(rows, centre.select("key", F.col("c.fp").alias("b"), F.col("c.n").alias("m"), F.col("c.label").alias("own")))


def block_links(labels: np.ndarray, sets: list[np.ndarray]) -> list[tuple[int, int]]:
    """Pairs of places of similar sets with different labels, one for each set outside the largest label and label that it meets; all such pairs are looked at, in matrix products over strips of shingles."""
    size = np.array([len(x) for x in sets])
    names, number = np.unique(labels, return_inverse=True)
    rest = np.flatnonzero(number != np.bincount(number).argmax())
    shingles, at, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    owner, shared = np.repeat(np.arange(len(sets)), size), times[at] > 1
    column = (np.cumsum(times > 1) - 1)[at[shared]]
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[shared][order]
    both = np.zeros((len(rest), len(sets)), np.float32)
    for low in range(0, int(column[-1]) + 1 if len(column) else 0, 4096):
        a, b = np.searchsorted(column, [low, low + 4096])
        part = np.zeros((len(sets), 4096), np.float32)
        part[owner[a:b], column[a:b] - low] = 1
        both += part[rest] @ part.T
    out = []
    for k, row in zip(rest.tolist(), both.astype(np.int64), strict=True):
        hits = np.flatnonzero((row / (size[k] + size - row) >= SIMILAR) & (number != number[k]))
        out += [(k, int(hits[i])) for i in np.unique(number[hits], return_index=True)[1]]
    return out


def _block_edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) of rows (block, fp, label, own) that come block by block."""
    held: list[tuple] = []

    def closed() -> pa.RecordBatch:
        links = block_links(np.array([h[2] for h in held]), [np.frombuffer(h[3], "<u8") for h in held])
        edges = {(max(held[i][1], held[j][1]), min(held[i][1], held[j][1])) for i, j in links}
        return pa.RecordBatch.from_arrays([pa.array([e[0] for e in edges], pa.int64()), pa.array([e[1] for e in edges], pa.int64())], names=["a", "b"])

    for batch in batches:
        for row in zip(*(batch.column(c).to_pylist() for c in ("block", "fp", "label", "own")), strict=True):
            if held and row[0] != held[0][0]:
                yield closed()
                held = []
            held.append(row)
    if held:
        yield closed()


def similar_sets(sketched: DataFrame) -> DataFrame:
    """Verified edges (a, b) among the sets of ``sketched``, which is kept in the shared folder."""
    spark = sketched.sparkSession
    distinct = stage_table(spark, sketched.select("fp", "n", "keys").where("n > 0").dropDuplicates(["fp"]), "sets")
    keyed = distinct.select(F.explode("keys").alias("key"), "fp", "n")
    # Sets alone under their keys go first; what is left is small beside the input.
    counted = stage_table(spark, keyed.groupBy("key").agg(F.count("*").alias("members")).where("members > 1"), "keys")
    rows = stage_table(spark, keyed.join(if_few(counted), "key"), "members")
    touched = stage_table(spark, rows.select("fp").distinct(), "touched")
    sets = stage_table(spark, sketched.select("fp", "own").join(if_few(touched), "fp", "left_semi").dropDuplicates(["fp"]), "own")
    edges = stage_table(spark, verified(_first_star(rows), sets), "similar")
    open_rows = _open(rows, edges)
    if open_rows.isEmpty():
        return edges
    # Keys that share sets form blocks; a block that fits a task is compared there, whole.
    linked = connected_components(open_rows.select(F.xxhash64("key", F.lit("key")).alias("a"), F.col("fp").alias("b")))
    members = open_rows.select("fp", "n", "label").distinct().join(linked.withColumnRenamed("node", "fp"), "fp", "left").select(F.coalesce("root", "fp").alias("block"), "fp", "n", "label")
    members = stage_table(spark, members, "blocks")
    sizes = members.groupBy("block").agg(F.count("*").alias("sets"), F.sum("n").alias("shingles"))
    fitting = stage_table(spark, sizes.where((F.col("sets") <= BLOCK_SETS) & (F.col("shingles") <= BLOCK_SHINGLES)).select("block"), "fitting")
    whole = stage_table(spark, members.join(if_few(fitting), "block"), "whole")
    shipped = sets.join(whole.select("block", "fp", "label"), "fp").select("block", "fp", "label", "own").repartition("block").sortWithinPartitions("block")
    edges = edges.union(stage_table(spark, map_texts(shipped, _block_edges, "a long, b long"), "similar"))
    rows = open_rows.drop("label").join(whole.select("fp"), "fp", "left_anti")
    for step in range(STARS + 1):
        open_rows = _open(rows, edges)
        if open_rows.isEmpty():
            return edges
        found = stage_table(spark, verified(_next_star(open_rows, step) if step < STARS else _pairs(open_rows), sets), "similar")
        edges = edges.union(found)
        if step < STARS and found.isEmpty():  # nothing more to join: the pairs that are left are compared
            return edges.union(stage_table(spark, verified(_pairs(open_rows), sets), "similar"))
    return edges


def _open(rows: DataFrame, edges: DataFrame) -> DataFrame:
    """The rows (key, fp, n, members) with the ``label`` of their component, of those keys whose sets don't all belong together by now."""
    labels = connected_components(edges).select(F.col("node").alias("fp"), "root")
    named = rows.join(labels, "fp", "left").select("key", "fp", "n", "members", F.coalesce("root", "fp").alias("label"))
    parted = named.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("key")
    return stage_table(rows.sparkSession, named.join(parted, "key"), "open")
