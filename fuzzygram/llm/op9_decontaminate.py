"""Benchmark decontamination by latent semantic retrieval.

1. Document frequencies of hashed words over all documents give inverse-frequency weights; words in more than ``COMMON`` of the documents weigh nothing.
2. Benchmark passages are taken in groups of at most ``GROUP``. All passages of a group are the rows of a
   TF-IDF matrix. Its leading right singular vectors come from a distributed randomised SVD: the entries are dealt by word into tasks; each
   task multiplies its columns with a random sign matrix, then, in each power step, with the orthonormal basis of the sum so far; the driver adds the products, which have a row for each passage,
   and does the small factorisations. The rank is ``RANK`` at most and five eighths of the passages, so the space is a truncated one.
3. Every whole document is read as overlapping word windows at the passages' scales. A window's vector is the sum of its words' latent vectors; passages whose cosine with
   it reaches ``LEAST_COSINE`` in the latent space are candidates. Words that the space doesn't know, such as those put in to paraphrase, don't count.
4. Candidates are decided by exact checks on the surroundings of the window: enough of its words are the passage's, their longest common subsequence, and whether the passage's
   answer (its last words unless a column gives it) is there too.

Retrieval can miss; the tests measure its recall against the rule of step 4 applied to all windows. Benchmarks beyond one group are scanned group by group.

Defined results: null and empty documents are clean; empty passages match nothing; passages under ``WHOLE`` words must be there entirely; items longer than a passage are cut into
overlapping ones; repeated rows give repeated rows; without a benchmark every document is clean.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import map_texts, shared_value, slices, stage_table, table
from .hashing import blocks, mixed, tokens

BITS = 20
#: Passages that are searched in one reading of the documents; the weight of other texts that a space may be fitted on beside them.
GROUP, WINDOW_WEIGHT = 2048, 0.25
RANK, LEAST_RANK, OVERSAMPLED, POWER = 64, 16, 16, 2
COMMON = 0.2
PASSAGE, OVERLAP = 64, 48  # words; longer items are cut into passages of this size that share so many with the next
SCALES = (8, 16, 24, 36, 54, 80)
WHOLE = 8
ANSWER = 8
LEAST_COSINE = 0.5
#: A leak: this share of the passage in order, or the lower one with this share of the answer.
SHARE, PARAPHRASE, ANSWERED = 0.8, 0.6, 0.75
TEXT_BYTES = 1 << 18


def word_hashes(text: str | None) -> np.ndarray:
    """Hashes of a text's lower-case words."""
    found = [tokens(data, marks=False)[2] for data, _, _ in blocks([(text or "").lower().encode("utf-8", "surrogatepass")])]
    return np.concatenate(found) if found else np.zeros(0, np.uint64)


def batch_hashes(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """(rows, hashes) of the words of many texts, in order."""
    rows, found = [np.zeros(0, np.int64)], [np.zeros(0, np.uint64)]
    for data, row, offsets in blocks([(t or "").lower().encode("utf-8", "surrogatepass") for t in texts]):
        starts, _, h = tokens(data, marks=False)
        rows.append(row[np.searchsorted(offsets, starts, side="right") - 1])
        found.append(h)
    return np.concatenate(rows), np.concatenate(found)


def bucket(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - BITS)).astype(np.int64)


def document_frequencies(docs: DataFrame, text_col: str = "text") -> np.ndarray:
    """Documents that hold each hashed word, over all documents; the last entry is the number of documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((1 << BITS) + 1, np.int64)
        for batch in slices(batches, "text", 2 * TEXT_BYTES):
            rows, h = batch_hashes(batch.column("text").to_pylist())
            keys = np.unique(rows << BITS | bucket(h))
            seen[:-1] += np.bincount(keys & ((1 << BITS) - 1), minlength=1 << BITS)
            seen[-1] += batch.num_rows
        held = np.flatnonzero(seen)
        for k in range(0, len(held), 1 << 16):
            part = held[k : k + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(seen[part], pa.int64())], names=["bucket", "n"])

    counted = map_texts(docs.select(F.col(text_col).alias("text")), run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()  # 2^20 rows at most
    out = np.zeros((1 << BITS) + 1, np.int64)
    out[counted.column("bucket").to_numpy()] = counted.column("n").to_numpy()
    return out


def inverse_weights(frequencies: np.ndarray) -> np.ndarray:
    """Inverse-frequency weight of each hashed word; 0 for common ones, if there are documents enough to tell."""
    n = max(1, int(frequencies[-1]))
    weights = np.log((n + 1) / (frequencies[:-1] + 1)) + 0.05
    if n >= 1000:
        weights[frequencies[:-1] > COMMON * n] = 0.0
    return weights.astype(np.float32)


def randomised_svd(entries: DataFrame, n: int, rank: int, power: int = POWER) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(columns, singular values, right singular vectors as rows of ``columns``) of the leading subspace of the matrix with the given entries (part, row, bucket, w) and ``n`` rows.

    ``part`` deals columns into tasks. The driver holds matrices of ``n`` rows and the vectors of the columns that occur.
    """
    spark = entries.sparkSession
    width = min(rank + OVERSAMPLED, n)

    def columns(pdf: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        own, at = np.unique(pdf.bucket.to_numpy(), return_inverse=True)
        return own, at, pdf.row.to_numpy(), pdf.w.to_numpy()

    def spread(rows: np.ndarray, at: np.ndarray, w: np.ndarray, dense: np.ndarray, size: int) -> np.ndarray:
        """Sum of ``w`` times rows of ``dense`` by target row, in sorted runs."""
        order = np.argsort(rows, kind="stable")
        starts = np.flatnonzero(np.concatenate([[True], np.diff(rows[order]) > 0])) if len(order) else np.zeros(0, np.int64)
        out = np.zeros((size, dense.shape[1]))
        if len(order):
            out[rows[order][starts]] = np.add.reduceat(dense[at[order]] * w[order][:, None], starts, axis=0)
        return out

    def added(task) -> np.ndarray:
        return sum((np.frombuffer(r.y, np.float64).reshape(n, width) for r in entries.groupBy("part").applyInPandas(task, "y binary").toLocalIterator()), np.zeros((n, width)))

    def sketch(pdf: pd.DataFrame) -> pd.DataFrame:
        own, at, rows, w = columns(pdf)
        words = mixed(own.astype(np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15) + np.arange(-(-width // 64), dtype=np.uint64) + np.uint64(1))
        signs = np.unpackbits(words.view(np.uint8), axis=1, bitorder="little")[:, :width] * 2.0 - 1.0
        return pd.DataFrame({"y": [spread(rows, at, w, signs, n).tobytes()]})

    def step(basis):
        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            own, at, rows, w = columns(pdf)
            return pd.DataFrame({"y": [spread(rows, at, w, spread(at, rows, w, basis.value, len(own)), n).tobytes()]})

        return run

    def project(basis):
        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            own, at, rows, w = columns(pdf)
            return pd.DataFrame({"columns": [own.astype(np.int64).tobytes()], "b": [spread(at, rows, w, basis.value, len(own)).astype(np.float32).tobytes()]})

        return run

    y = added(sketch)
    for _ in range(power):
        y = added(step(shared_value(spark, np.linalg.qr(y)[0])))
    found = entries.groupBy("part").applyInPandas(project(shared_value(spark, np.linalg.qr(y)[0])), "columns binary, b binary").collect()
    own = np.concatenate([np.zeros(0, np.int64), *(np.frombuffer(r.columns, np.int64) for r in found)])
    b = np.concatenate([np.zeros((0, width), np.float32), *(np.frombuffer(r.b, np.float32).reshape(-1, width) for r in found)])
    squares, turn = np.linalg.eigh(b.T.astype(np.float64) @ b)
    values, turn = np.sqrt(np.maximum(squares[::-1], 0)), turn[:, ::-1]
    held = min(rank, int((values > 1e-6 * max(values.max(initial=0), 1e-30)).sum()))
    return own, values[:held], (b @ (turn[:, :held] / values[:held]).astype(np.float32)).astype(np.float32)


def passages(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", answer_col: str | None = None) -> DataFrame:
    """(item, part, hashes, answer): the words of every passage as signed hashes, those of its answer with them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for item, text, answer in zip(*(batch.column(c).to_pylist() for c in ("item", "text", "answer")), strict=True):
                words = word_hashes(text).view(np.int64)
                last = max(0, len(words) - PASSAGE)
                for part, k in enumerate(sorted({*range(0, last, PASSAGE - OVERLAP), last}) if len(words) else ()):
                    own = words[k : k + PASSAGE]
                    given = own[-ANSWER:] if answer is None else word_hashes(answer).view(np.int64)
                    out.append((item, part, own.tolist(), given.tolist()))
            kinds = [pa.int64(), pa.int32(), pa.list_(pa.int64()), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], t) for i, t in enumerate(kinds)], names=["item", "part", "hashes", "answer"])

    given = F.lit(None).cast("string") if answer_col is None else F.col(answer_col)
    return map_texts(benchmark.select(F.col(id_col).cast("long").alias("item"), F.col(text_col).alias("text"), given.alias("answer")), run, "item long, part int, hashes array<long>, answer array<long>")


def latent_space(spark: SparkSession, known: list, windows: list[str], weights: np.ndarray) -> dict:
    """The words' latent vectors, and the passages as they are searched and checked. The space is that of the passages, and of ``windows`` (other texts) if there are any."""
    own = [np.array(r.hashes, np.int64).view(np.uint64) for r in known]
    rank = min(RANK, max(LEAST_RANK, 5 * len(own) // 8))
    rows = [*((h, 1.0) for h in own), *((word_hashes(t), WINDOW_WEIGHT) for t in windows)]
    frames = []
    for k, (h, share) in enumerate(rows):
        b, tf = np.unique(bucket(h), return_counts=True)
        x = tf * weights[b].astype(np.float64)
        norm = np.linalg.norm(x)
        frames.append(pd.DataFrame({"row": k, "bucket": b.astype(np.int32), "w": x * (share / norm if norm else 0.0)}))
    frame = pd.concat([pd.DataFrame({"row": np.zeros(0, np.int64), "bucket": np.zeros(0, np.int32), "w": np.zeros(0)}), *frames])
    frame = frame[frame.w > 0]
    parts = min(16, 1 + len(frame) // 40_000)
    frame = frame.assign(part=(frame.bucket % parts).astype(np.int32))[["part", "row", "bucket", "w"]]
    entries = stage_table(spark, spark.createDataFrame(pa.Table.from_pandas(frame, preserve_index=False)), "entries") if len(frame) else None
    columns, _, vectors = randomised_svd(entries, len(rows), rank) if len(frame) else (np.zeros(0, np.int64), None, np.zeros((0, 1), np.float32))
    scale = [next((s for s in SCALES if s >= len(h)), SCALES[-1]) for h in own]
    return {"columns": columns, "vectors": vectors * weights[columns][:, None], "weights": weights, "items": [r.item for r in known], "words": [h.tolist() for h in own], "answers": [np.array(r.answer, np.int64).view(np.uint64).tolist() for r in known], "scale": np.array(scale)}


def common_length(masks: dict[int, int], size: int, text: list[int]) -> int:
    """Length of the longest common subsequence of a pattern (as bit masks of its words' places) and a text."""
    full = (1 << size) - 1
    v = full
    for w in text:
        u = v & masks.get(w, 0)
        v = ((v + u) | (v - u)) & full
    return size - v.bit_count()


def _least(size: int, share: float) -> int:
    """The smallest number of ``size`` words that is this share of them."""
    return next(m for m in range(size + 1) if m / size >= share)


def _need(size: int) -> int:
    """Words of a passage that any leak has in order."""
    return size if size < WHOLE else _least(size, PARAPHRASE)


def _masks(words: list[int]) -> dict[int, int]:
    out: dict[int, int] = {}
    for k, w in enumerate(words):
        out[w] = out.get(w, 0) | 1 << k
    return out


class Detector:
    """Finds the passages of a group in word streams."""

    def __init__(self, made: dict):
        order = np.argsort(made["columns"])
        self.vectors = made["vectors"][order]
        self.place = np.full(1 << BITS, -1, np.int32)
        self.place[made["columns"][order]] = np.arange(len(order))
        self.items, self.words = made["items"], made["words"]
        self.masks = [_masks(w) for w in self.words]
        self.answers = [(len(w), _masks(w)) for w in made["answers"]]
        # Which passage has which word: a bit for each pair of a passage and a bucket that any passage has.
        held = [np.unique(bucket(np.array(own, np.uint64))) for own in self.words]
        known = np.unique(np.concatenate([np.zeros(0, np.int64), *held]))
        self.base = len(known) + 1  # the last column is that of all other words
        self.column = np.full(1 << BITS, len(known), np.int32)
        self.column[known] = np.arange(len(known))
        pairs = np.unique(np.concatenate([np.zeros(0, np.int64), *(k * self.base + self.column[own] for k, own in enumerate(held))]))
        self.bits = np.zeros(-(-len(self.words) * self.base // 8) + 1, np.uint8)
        np.bitwise_or.at(self.bits, pairs >> 3, np.left_shift(1, pairs & 7).astype(np.uint8))
        # Words of the corpus' commonest recur in any region, so the others are counted apart: all but as many of the passage's common words must be there.
        self.rare = np.append(made["weights"][known] > 0, False)
        self.rare_least = np.array([_need(len(own)) - int((made["weights"][bucket(np.array(own, np.uint64))] <= 0).sum()) for own in self.words], np.int64)
        self.least = np.array([_need(len(own)) for own in self.words], np.int64)
        self.size = np.array([len(w) for w in self.words], np.int64)
        self.scales = []
        for s in sorted(set(made["scale"].tolist())):
            rows = np.flatnonzero(made["scale"] == s)
            latent = np.zeros((len(rows), self.vectors.shape[1]), np.float32)
            for at, k in enumerate(rows):
                spots = self.place[bucket(np.array(self.words[k], np.uint64))]
                latent[at] = self.vectors[spots[spots >= 0]].sum(axis=0)
            norm = np.linalg.norm(latent, axis=1, keepdims=True)
            blind = norm[:, 0] <= 1e-6  # passages of words without weight: nothing tells them apart but the exact checks
            self.scales.append((s, rows, latent / np.maximum(norm, 1e-6), blind))
        self.spread = np.ascontiguousarray(self.vectors.T)  # sums along words run over neighbouring numbers

    def candidates(self, rows: np.ndarray, h: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(starts, ends, passages) of windows near a passage in the latent space, scale by scale; windows don't cross texts."""
        spots = self.place[bucket(h)]
        inside = np.flatnonzero(spots >= 0)
        first = np.concatenate([[True], rows[1:] != rows[:-1]])
        begin = np.flatnonzero(first)
        text = np.cumsum(first) - 1
        ends = np.concatenate([begin[1:], [len(h)]])[text]
        since = np.arange(len(h)) - begin[text]
        # Running sums of latent vectors over the words that have one.
        count = np.concatenate([[0], np.cumsum(spots >= 0)])
        sums = np.zeros((len(self.spread), len(inside) + 1), np.float32)
        np.cumsum(self.spread.take(spots[inside], axis=1), axis=1, out=sums[:, 1:])
        for scale, own, latent, blind in self.scales:
            starts = np.flatnonzero(since % max(2, scale // 3) == 0)
            stops = np.minimum(starts + scale, ends[starts])
            vector = sums.take(count[stops], axis=1) - sums.take(count[starts], axis=1)
            norm = np.sqrt(np.einsum("ij,ij->j", vector, vector))
            near = latent @ vector >= LEAST_COSINE * np.maximum(norm, 1e-3)
            near[blind] = True
            j, k = np.nonzero(near)
            yield starts[k], stops[k], own[j]

    def _enough(self, columns: np.ndarray, lo: np.ndarray, hi: np.ndarray, passage: np.ndarray) -> np.ndarray:
        """Whether words of the passage stand at enough places of each region; their number is never less than a common subsequence."""
        length = hi - lo
        offset = np.cumsum(length) - length
        flat = np.arange(length.sum()) - np.repeat(offset - lo, length)
        key = np.repeat(passage * self.base, length) + columns[flat]
        hit = self.bits[key >> 3] >> (key & 7).astype(np.uint8) & 1
        enough = np.add.reduceat(hit, offset, dtype=np.int64) >= self.least[passage]
        return enough & (np.add.reduceat(hit & self.rare[columns[flat]], offset, dtype=np.int64) >= self.rare_least[passage])

    def leaks(self, rows: np.ndarray, h: np.ndarray) -> dict[int, dict[int, tuple[float, float]]]:
        """For each text with leaks: its items with (share, share of the answer)."""
        found: dict[int, dict[int, tuple[float, float]]] = {}
        if not len(h) or not self.items:
            return found
        columns = self.column[bucket(h)].astype(np.int64)
        start_of, end_of = np.searchsorted(rows, rows, side="left"), np.searchsorted(rows, rows, side="right")
        for starts, stops, passage in self.candidates(rows, h):
            for k in range(0, len(starts), 20_000):
                a, b, p = starts[k : k + 20_000], stops[k : k + 20_000], passage[k : k + 20_000]
                lo, hi = np.maximum(start_of[a], a - self.size[p] // 2), np.minimum(end_of[a], b + self.size[p] // 2)
                enough = self._enough(columns, lo, hi, p)
                for x, y, j in zip(lo[enough].tolist(), hi[enough].tolist(), p[enough].tolist(), strict=True):
                    self._check(found, int(rows[x]), j, h[x:y].tolist())
        return found

    def _check(self, found: dict, row: int, k: int, region: list[int]) -> None:
        """Note a passage that is in a region by the rule."""
        size, item = len(self.words[k]), self.items[k]
        if found.get(row, {}).get(item, (0.0, 0.0))[0] >= 1.0:
            return
        share = common_length(self.masks[k], size, region) / size
        if share < (1.0 if size < WHOLE else PARAPHRASE):
            return
        size, masks = self.answers[k]
        answered = common_length(masks, size, region) / size if size else 0.0
        if share >= SHARE or answered >= ANSWERED:
            found.setdefault(row, {})[item] = max(found.get(row, {}).get(item, (0.0, 0.0)), (share, answered))


def find_leaks(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), item_col: str = "item_id", item_text_col: str = "text", answer_col: str | None = None) -> DataFrame:
    """The kept columns of every document with ``leaks``: array of (item, share, answered), empty for clean documents.

    Passages are dealt into groups by a hash. The documents are read once for a group; from the second on, what is kept of them is written between the readings, so one group's vectors
    are in a worker at a time.
    """
    spark = docs.sparkSession
    weights = inverse_weights(document_frequencies(docs, text_col))
    known = stage_table(spark, passages(benchmark, item_col, item_text_col, answer_col), "passages")
    count = known.count()
    groups = max(1, -(-count // GROUP))
    dealt = known.withColumn("group", F.pmod(F.xxhash64("item", "part", "hashes"), F.lit(groups)))
    leak = pa.list_(pa.struct([("item", pa.int64()), ("share", pa.float64()), ("answered", pa.float64())]))
    # The text travels once, also where it is kept.
    text_name = f"keep{keep.index(text_col)}" if text_col in keep else "text"
    extra = [] if text_col in keep else [F.col(text_col).alias("text")]
    out = docs.select(*extra, *(F.col(c).alias(f"keep{i}") for i, c in enumerate(keep)))
    kinds = {f"keep{i}": docs.schema[c].dataType.simpleString() for i, c in enumerate(keep)} | {"text": "string"}

    def scan(group: int, source: DataFrame, names: list[str], had: bool) -> DataFrame:
        own = dealt.where(F.col("group") == group).drop("group").orderBy("item", "part", "hashes").collect()  # about ``GROUP`` passages
        shared = shared_value(spark, latent_space(spark, own, [], weights))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            detector = Detector(shared.value)
            for batch in slices(batches, text_name, TEXT_BYTES):
                rows, h = batch_hashes(batch.column(text_name).to_pylist())
                found = detector.leaks(rows, h)
                before = batch.column("leaks").to_pylist() if had else [[]] * batch.num_rows
                leaks = [before[r] + [{"item": i, "share": s, "answered": x} for i, (s, x) in sorted(found.get(r, {}).items())] for r in range(batch.num_rows)]
                yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(leaks, leak)], names=[*names, "leaks"])

        return map_texts(source, run, ", ".join([*(f"{n} {kinds[n]}" for n in names), "leaks array<struct<item:long,share:double,answered:double>>"]))

    inner = [f"keep{i}" for i in range(len(keep))]
    for k in range(groups):
        last = k == groups - 1
        out = scan(k, out, inner if last or text_col in keep else [*inner, "text"], k > 0)
        out = out if last else stage_table(spark, out, "scanned")
    if groups > 1:  # parts of one item may have been in several groups
        best = F.transform(F.array_distinct(F.transform("leaks", lambda x: x["item"])), lambda i: F.array_max(F.transform(F.filter("leaks", lambda x: x["item"] == i), lambda x: F.struct(x["share"].alias("share"), x["answered"].alias("answered"), x["item"].alias("item")))))
        out = out.withColumn("leaks", F.array_sort(F.transform(best, lambda x: F.struct(x["item"].alias("item"), x["share"].alias("share"), x["answered"].alias("answered")))))
    return out.select(*(F.col(n).alias(c) for n, c in zip(inner, keep, strict=True)), "leaks")


def op9_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark passages found in every whole text of ``documents``: the strongest one, and all of them."""
    found = find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    best = F.sort_array(F.transform("leaks", lambda x: F.struct((-x["share"]).alias("less"), x["item"].alias("item"))))
    return found.select("doc_id", (F.size("leaks") > 0).alias("contaminated"), F.get(best, F.lit(0))["item"].alias("item_id"), (-F.get(best, F.lit(0))["less"]).alias("share"), F.array_sort(F.array_distinct(F.transform("leaks", lambda x: x["item"]))).alias("item_ids"))
