"""Language identification by compression: each language has a zstandard raw-content dictionary; a text's language is the one whose dictionary shortens it most.

Texts are reduced to lower-case letters with single spaces, cut into pieces of ``PIECE`` bytes, and every piece of the whole text is compressed with every
dictionary. Texts shorter than ``SHORT`` bytes are compressed in several word rotations, which tells sizes apart below one byte, and close calls among
them once more by the slowest parser with matches from three bytes on. A decision is rejected when the runner-up is nearly as small, if there are at
least ``JUDGED`` bytes of letters; a few words can't show a margin and are not rejected for it.

Learning reads, for each language, at most ``DOCS`` labelled rows (those with the smallest hash of their id), ``TAKE`` bytes of each; predictions cover whole texts.
Rows whose crc32(id as text) modulo 4 is 2 are held out.

Defined results: null texts and texts without a letter are ``und`` with score 0 and are rejected; without any learned language every text is; ties go to the
language with more learned rows, then by name; repeated rows give repeated rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import held_out, map_texts, shared_value, slices, table

#: Bounds of what is learned: rows for each language, bytes of each row.
DOCS, TAKE = 64, 2048
PIECE, SHORT, LEVEL = 2048, 512, 6
ROTATIONS = 8
#: Bytes of text that are held as Python strings at once.
TEXT_BYTES = 2 << 20
#: Least share by which the best size must fall below the next one.
MARGIN = 0.004
JUDGED = 64
SHARPNESS = 60.0
_NOT_LETTERS = re.compile(r"[\W\d_]+").sub


def letters(text: str | None) -> bytes:
    """Lower-case letters of a text, other characters as single spaces."""
    return _NOT_LETTERS(" ", (text or "").lower()).strip().encode("utf-8", "surrogatepass")


class CompressionClassifier:
    """Languages, most learned rows first, with their dictionaries."""

    def __init__(self, learned: list[tuple[str, bytes]]):
        self.languages = [lang for lang, _ in learned]
        self._own, self._fine = [], []
        slow = zstandard.ZstdCompressionParameters(window_log=18, chain_log=18, hash_log=17, search_log=8, min_match=3, target_length=256, strategy=zstandard.STRATEGY_BTULTRA2)
        for _, content in learned:
            dictionary = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
            dictionary.precompute_compress(level=LEVEL)
            self._own.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=dictionary, write_checksum=False, write_content_size=False, write_dict_id=False).compress)
            self._fine.append(zstandard.ZstdCompressor(compression_params=slow, dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)).compress)

    def _sizes(self, data: bytes, fine: bool) -> list[int]:
        if len(data) < SHORT:
            words = data.split()
            steps = sorted({k * len(words) // ROTATIONS for k in range(ROTATIONS)})
            pieces = [b" ".join([*words[k:], *words[:k]]) for k in steps]
        else:
            pieces = [data[k : k + PIECE] for k in range(0, len(data), PIECE)]
        return [sum(len(compress(p)) for p in pieces) for compress in (self._fine if fine else self._own)]

    def predict(self, text: str | None) -> tuple[str, float, bool]:
        """(language, score, rejected)."""
        data = letters(text)
        if not data or not self._own or not any(map(str.isalpha, text)):
            return "und", 0.0, True
        for fine in (False, True):
            sizes = self._sizes(data, fine)
            best = min(range(len(sizes)), key=sizes.__getitem__)
            rest = [s for k, s in enumerate(sizes) if k != best]
            close = bool(rest) and (min(rest) - sizes[best]) / min(rest) < MARGIN
            if not close or len(data) >= SHORT:
                break
        shares = np.exp(-SHARPNESS * (np.array(sizes) / sizes[best] - 1))
        return self.languages[best], float(1 / shares.sum()), close and len(data) >= JUDGED


def learn(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> list[tuple[str, bytes]]:
    """Dictionary contents by language from rows that aren't held out; the driver receives at most ``DOCS`` x ``TAKE`` bytes for each language."""
    known = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where("lang is not null and id is not null").where(~held_out(F.col("id")) & F.col("text").rlike(r"\p{L}"))
    counts = {r.lang: r["count"] for r in known.groupBy("lang").count().collect()}
    # Each task keeps its own smallest hashes of a language before the shuffle.
    order = Window.partitionBy("lang").orderBy(F.xxhash64("id"), "id", "head")
    rows = known.select("id", "lang", F.substring("text", 1, 2 * TAKE).alias("head")).withColumn("k", F.row_number().over(order)).where(F.col("k") <= DOCS).collect()
    contents: dict[str, list[tuple[int, bytes]]] = {}
    for r in rows:
        contents.setdefault(r.lang, []).append((r.k, letters(r.head)[:TAKE]))
    return [(lang, b" ".join(x for _, x in sorted(contents[lang]))) for lang in sorted(contents, key=lambda x: (-counts[x], x))]


def identify(docs: DataFrame, learned: list[tuple[str, bytes]], text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns with (lang_pred, score, rejected)."""
    shared = shared_value(docs.sparkSession, learned)
    own: list[CompressionClassifier] = []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not own:
            own.append(CompressionClassifier(shared.value))
        for batch in slices(batches, "text", TEXT_BYTES):
            found = [own[0].predict(t) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(f"keep{i}") for i in range(len(keep))), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64()), pa.array([f[2] for f in found], pa.bool_())], names=[*keep, "lang_pred", "score", "rejected"])

    fields = [f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep]
    return map_texts(docs.select(F.col(text_col).alias("text"), *(F.col(c).alias(f"keep{i}") for i, c in enumerate(keep))), run, ", ".join([*fields, "lang_pred string, score double, rejected boolean"]))


def op3_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every whole text of ``documents``."""
    docs = table(spark, sf_dir, "documents")
    return identify(docs, learn(docs)).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")
