"""Quality classifier: hashed word n-gram logistic regression, trained with follow-the-regularised-leader updates.

A token is a run of word characters or a run of marks. Features are hashed: each token, each pair of neighbours, the token's shape (case, digits,
length class, or the mark itself), runs of three shapes, and whether a token repeats the one before it. A document's value of a feature is its share
of the document's tokens, so the score is a sparse dot product that doesn't depend on length.

Training reads at most ``SAMPLE`` labelled documents with ``SAMPLE_BYTES`` of text (those with the smallest hash of their id), in one task that sends back the weights;
everything else covers all rows. Rows whose crc32(id as text) modulo 4 is 2 are held out.

Defined results: null counts as empty; an empty text scores the bias alone; a label table with repeated rows takes a document's smallest label;
without labels, or with labels of one kind, every score is the smoothed share of good labels; of several texts with one labelled id the longest is learned; repeated
rows give repeated rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import held_out, map_texts, shared_value, slices, table
from .hashing import CLASS, MARK, blocks, mixed, tokens

#: Most labelled documents that the fit reads, and bytes of their texts (the document that would pass the latter ends the sample); hashed dimensions; passes over the sample.
SAMPLE, SAMPLE_BYTES = 6_000, 32 << 20
BITS = 18
EPOCHS = 4
#: A document is accepted from this score on.
ACCEPT = 0.7
SCALE = 12.0
#: Bytes of text that are scored together.
TEXT_BYTES = 2 << 20
ALPHA, BETA, L1, L2 = 0.6, 1.0, 0.02, 0.05
_SALT = [np.uint64(x) for x in (0x9AE16A3B2F90404F, 0xC3A5C85C97CB3127, 0xB492B66FBE98F273, 0x9DDFEA08EB382D69, 0xC949C7DEFEB4D1E1)]
_UPPER = np.zeros(256, np.uint8)
_UPPER[0x41:0x5B] = 1
_DIGIT = np.zeros(256, np.uint8)
_DIGIT[0x30:0x3A] = 1


def features(texts: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(rows, dimension, tokens) for blocks of texts: the text and the hashed dimension of every feature occurrence, and each text's tokens in the block."""
    shift = np.uint64(64 - BITS)
    last_row, last_h, last_shape = -1, np.uint64(0), [np.uint64(0)] * 2
    for data, rows, offsets in blocks(texts):
        starts, ends, h = tokens(data, marks=True)
        if not len(h):
            continue
        row = rows[np.searchsorted(offsets, starts, side="right") - 1]
        raw = np.frombuffer(data, np.uint8)
        size = (ends - starts).astype(np.uint64)
        upper = np.concatenate([[0], np.cumsum(_UPPER[raw], dtype=np.int64)])
        digits = np.concatenate([[0], np.cumsum(_DIGIT[raw], dtype=np.int64)])
        ups, nums = upper[ends] - upper[starts], digits[ends] - digits[starts]
        case = np.where(ups == 0, 0, np.where((ups == ends - starts) & (size > 1), 3, np.where(_UPPER[raw[starts]] == 1, 1, 2)))
        shape = (case * 8 + (nums > 0) * 4).astype(np.uint64) + np.minimum(size // np.uint64(5), np.uint64(3))
        shape = np.where(CLASS[raw[starts]] == MARK, h, mixed(shape + np.uint64(1)))
        # The tokens before the block's first belong to it if a long text goes on.
        go_on = row[0] == last_row
        prev_h = np.concatenate([[last_h if go_on else np.uint64(0)], h[:-1]])
        s1 = np.concatenate([[last_shape[1] if go_on else np.uint64(0)], shape[:-1]])
        s2 = np.concatenate([[last_shape[0] if go_on else np.uint64(0)], [last_shape[1] if go_on else np.uint64(0)], shape[:-2]])[: len(h)]
        fresh = np.concatenate([[not go_on], row[1:] != row[:-1]])
        fresh2 = np.concatenate([[not go_on], fresh[:-1]]) | fresh
        prev_h[fresh], s1[fresh], s2[fresh2] = 0, 0, 0
        same = h == prev_h
        parts = [
            mixed(h ^ _SALT[0]), mixed(h * np.uint64(3) + (prev_h ^ _SALT[1])), mixed(shape ^ _SALT[2]),
            mixed(shape * np.uint64(5) + mixed(s1 * np.uint64(7) + (s2 ^ _SALT[3]))), np.where(same, _SALT[4], ~_SALT[4]),
        ]
        last_row, last_h = int(row[-1]), h[-1]
        last_shape = [shape[-2] if len(shape) > 1 else s1[-1], shape[-1]]
        yield row, np.stack([(p >> shift).astype(np.int64) for p in parts]), np.bincount(row, minlength=len(texts))


def fit_row(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """A document as sparse features, the bias last: (dimensions, values)."""
    size = 1 << BITS
    dims = [d.ravel() for _, d, _ in features([text])]
    dims = np.concatenate(dims) if dims else np.zeros(0, np.int64)
    index, count = np.unique(dims, return_counts=True)
    return np.append(index, size).astype(np.int32), np.append(SCALE * 5 * count / max(1, len(dims)), 1.0).astype(np.float32)


def fit(documents: list[tuple[np.ndarray, np.ndarray]], labels: list[int]) -> np.ndarray:
    """Weights (the bias last) by per-coordinate follow-the-regularised-leader updates, one document at a time."""
    size = 1 << BITS
    share = (sum(labels) + 1.0) / (len(labels) + 2.0)
    w = np.zeros(size + 1)
    w[size] = np.log(share / (1 - share))
    if len(set(labels)) < 2:
        return w.astype(np.float32)
    z, n = np.zeros(size + 1), np.zeros(size + 1)
    z[size] = -w[size] * (BETA / ALPHA + L2)  # start from the share of good labels
    order = np.random.default_rng(1)
    for _ in range(EPOCHS):
        for k in order.permutation(len(documents)):
            (index, x), label = documents[k], labels[k]
            zi, ni = z[index], n[index]
            l1 = np.where(index == size, 0.0, L1)
            wi = np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((BETA + np.sqrt(ni)) / ALPHA + L2))
            p = 1 / (1 + np.exp(-np.clip(wi @ x, -35, 35)))
            g = (p - label) * x
            z[index] = zi + g - (np.sqrt(ni + g * g) - np.sqrt(ni)) / ALPHA * wi
            n[index] = ni + g * g
    l1 = np.full(size + 1, L1)
    l1[size] = 0
    return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((BETA + np.sqrt(n)) / ALPHA + L2)).astype(np.float32)


def score(texts: list[bytes], weights: np.ndarray) -> np.ndarray:
    """Probability that each text is good."""
    total, seen = np.zeros(len(texts)), np.zeros(len(texts))
    flat = weights[:-1]
    for row, dims, count in features(texts):
        total += np.bincount(row, weights=flat[dims].sum(axis=0, dtype=np.float64), minlength=len(texts))
        seen += count
    return 1 / (1 + np.exp(-np.clip(weights[-1] + SCALE * total / np.maximum(seen, 1), -35, 35)))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, sample_bytes: int = SAMPLE_BYTES, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> np.ndarray:
    """Fit on at most ``sample`` labelled documents with ``sample_bytes`` of text that aren't held out; one task trains, the driver receives the weights."""
    spark = docs.sparkSession
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull() & ~held_out(F.col(id_col)))
    known = known.groupBy(F.col(id_col).cast("long").alias("key")).agg(F.min(label_col).cast("int").alias("label"))
    texts = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).alias("text")).where("key is not null")
    # The smallest hashes of labelled documents; the id and the size, not the text, are what is sorted.
    sized = texts.select("key", F.coalesce(F.octet_length("text"), F.lit(0)).alias("n")).join(known, "key").groupBy("key", "label").agg(F.max("n").alias("n"))
    chosen, held = [], 0
    for r in sized.orderBy(F.xxhash64("key"), "key").limit(sample).collect():
        held += r.n
        if chosen and held > sample_bytes:
            break
        chosen.append((r.key, r.label))
    pairs = spark.createDataFrame(chosen, "key long, label int")
    # Of several texts with one id the longest, then the first in order, is learned.
    picked = texts.join(F.broadcast(pairs), "key").groupBy("key", "label").agg(F.max(F.struct(F.octet_length("text").alias("n"), "text")).alias("t")).select("key", "label", "t.text")  # at most ``sample`` rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = []
        for b in batches:
            rows += zip(b.column("key").to_pylist(), (fit_row((t or "").encode("utf-8", "surrogatepass")) for t in b.column("text").to_pylist()), b.column("label").to_pylist(), strict=True)
        rows.sort(key=lambda r: r[0])
        yield pa.RecordBatch.from_pydict({"w": [fit([x for _, x, _ in rows], [y for _, _, y in rows]).tobytes()]})

    found = map_texts(picked.repartition(1), run, "w binary").collect() if chosen else []
    return np.frombuffer(found[0].w, np.float32) if found else fit([], [])


def score_documents(docs: DataFrame, weights: np.ndarray, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), name: str = "score") -> DataFrame:
    """The kept columns and each whole text's score."""
    shared = shared_value(docs.sparkSession, weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", TEXT_BYTES):
            values = score([(t or "").encode("utf-8", "surrogatepass") for t in batch.column("text").to_pylist()], shared.value)
            yield pa.RecordBatch.from_arrays([*(batch.column(f"keep{i}") for i in range(len(keep))), pa.array(values, pa.float64())], names=[*keep, name])

    fields = [f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep]
    return map_texts(docs.select(F.col(text_col).alias("text"), *(F.col(c).alias(f"keep{i}") for i, c in enumerate(keep))), run, ", ".join([*fields, f"`{name}` double"]))


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality score of every whole text of ``documents``."""
    docs = table(spark, sf_dir, "documents")
    scored = score_documents(docs, train(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= ACCEPT).cast("int").alias("predicted"))
