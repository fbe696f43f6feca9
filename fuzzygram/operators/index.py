"""Inverted gram indexes as tables.

``postings`` is the long form (gram, sid, pos, slen): rows spread over tasks and files, no list is ever one value. ``strings`` holds every string with its
number of grams and its loss vectors, which prune candidates before verification.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzygram.functions import adaptive, bounds, filters
from fuzzygram.functions.dictionary import GramDictionary, TableDictionary
from fuzzygram.functions.grams import fixed_rows
from fuzzygram.functions.vector import Batch, StringSet, rows_of
from fuzzygram.schemas import GRAMS
from fuzzygram.session import staged

#: A gram's postings are spread over so many partitions when an index is written, since frequent grams hold a large share of all rows.
SALTS = 8
#: Workloads above this many queries don't go into closures.
CLOSURE_QUERIES = 20_000
#: What ``build_asked`` writes for a string, and for a list.
FIELDS = {"sid": pa.int64(), "s": pa.string(), "slen": pa.int32(), "bits": pa.int64(), "n_grams": pa.int32(), "loss_topk": pa.list_(pa.int32()), "loss_dp": pa.list_(pa.int32()), "hits": pa.list_(pa.struct([("pos", pa.int32()), ("gram", pa.string())]))}
SIZED = {"gram": pa.string(), "n": pa.int64(), "most": pa.int64()}


@dataclass
class GramIndex:
    """Postings (gram, sid, pos, slen) and strings (sid, s, slen, bits, n_grams, loss_topk, loss_dp) cut with one dictionary, and the lists' sizes (gram, n, most)."""

    dictionary: GramDictionary | TableDictionary
    postings: DataFrame
    strings: DataFrame
    k_max: int
    lists: DataFrame | None = None

    def __post_init__(self) -> None:
        if self.lists is None:
            self.lists = list_sizes(self.postings)

    @property
    def version(self) -> int:
        """Fingerprint of the dictionary; queries cut with another one must not use these lists."""
        if isinstance(self.dictionary, TableDictionary):
            marks = self.dictionary.grams.agg(F.sum(F.xxhash64("gram").cast("decimal(38,0)")), F.count("*")).first()
            return zlib.crc32(json.dumps([self.dictionary.q_min, *map(str, marks)]).encode())
        return zlib.crc32(json.dumps([self.dictionary.q_min, *sorted(self.dictionary.grams)]).encode())

    def cached(self) -> GramIndex:
        """The same index kept by the executors (memory first, then their disks) for several batches of queries; ``save`` it where it is used across sessions."""
        self.postings, self.strings = self.postings.persist(), self.strings.persist()
        self.lists = (list_sizes(self.postings) if isinstance(self.dictionary, TableDictionary) else cut_sizes(self.strings, self.dictionary)).persist()
        self.postings.count()  # until it is filled Spark takes it for as small as the strings' files, and would broadcast it
        return self

    def dropped(self) -> None:
        """Undo ``cached``."""
        for table in (self.postings, self.strings, self.lists):
            table.unpersist()

    def register(self, name: str) -> None:
        """Temporary views ``name_postings``, ``name_strings`` and ``name_lists``."""
        self.postings.createOrReplaceTempView(f"{name}_postings")
        self.strings.createOrReplaceTempView(f"{name}_strings")
        self.lists.createOrReplaceTempView(f"{name}_lists")

    def save(self, path: str, buckets: int = 64) -> None:
        """Write under ``path``; postings are sorted by gram, length and id in files of one hash range each, so a few grams touch a few files."""
        spark = self.postings.sparkSession
        if isinstance(self.dictionary, TableDictionary):
            self.dictionary.grams.withColumn("len", F.length("gram")).write.mode("overwrite").parquet(f"{path}/dictionary")
        else:
            self.dictionary.save(spark, f"{path}/dictionary")
        dealt = self.postings.withColumn("salt", F.pmod(F.xxhash64("sid"), F.lit(SALTS))).repartition(buckets, "gram", "salt").sortWithinPartitions("gram", "slen", "sid").drop("salt")
        dealt.write.mode("overwrite").parquet(f"{path}/postings")
        self.strings.write.mode("overwrite").parquet(f"{path}/strings")
        list_sizes(spark.read.parquet(f"{path}/postings")).write.mode("overwrite").parquet(f"{path}/lists")
        q_max = self.dictionary.q_max if isinstance(self.dictionary, TableDictionary) else 0
        spark.createDataFrame([(self.k_max, self.version, self.dictionary.q_min, q_max)], "k_max int, version long, q_min int, q_max int").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> GramIndex:
        meta = spark.read.parquet(f"{path}/meta").first()
        dictionary = TableDictionary(meta.q_min, meta.q_max, spark.read.parquet(f"{path}/dictionary").select("gram")) if meta.q_max else GramDictionary.load(spark, f"{path}/dictionary")
        found = cls(dictionary, spark.read.parquet(f"{path}/postings"), spark.read.parquet(f"{path}/strings"), meta.k_max, spark.read.parquet(f"{path}/lists"))
        if found.version != meta.version:
            raise ValueError("the dictionary is not the one that the lists were built with")
        return found


def list_sizes(postings: DataFrame) -> DataFrame:
    """(gram, n, most): entries of each list, and most entries of one string on it."""
    return postings.groupBy("gram", "sid").agg(F.count("*").alias("c")).groupBy("gram").agg(F.sum("c").alias("n"), F.max("c").alias("most"))


class Sizes:
    """Sizes of lists, summed over batches of strings of one id each."""

    #: Grams whose sizes are kept as pieces of batches before they are put together.
    PIECES = 1 << 19

    def __init__(self):
        self.parts: list[pa.Table] = []
        self.held = 0

    def add(self, batch: Batch) -> pa.Table | None:
        """Count a batch; a table (gram, n, most) when many are held."""
        starts, size = batch.grams
        if not len(starts):
            return None
        own, key = batch.owner[starts], batch.numbered(starts, size)
        order = np.argsort(key, kind="stable")  # owners ascend within a gram
        key, own = key[order], own[order]
        fresh = np.concatenate([[True], key[1:] != key[:-1]])
        cell = np.flatnonzero(fresh | np.concatenate([[True], own[1:] != own[:-1]]))
        each = np.diff(np.append(cell, len(key)))
        gram = np.flatnonzero(fresh[cell])
        first = order[cell[gram]]
        self.parts.append(pa.table({"gram": batch.texts(starts[first], size[first]), "n": np.add.reduceat(each, gram), "most": np.maximum.reduceat(each, gram)}))
        self.held += len(gram)
        if self.held < self.PIECES:
            return None
        self.parts = [self._summed()]
        self.held = 2 * len(self.parts[0])  # what is put together again and again is given away
        return self.taken() if self.held > self.PIECES else None

    def _summed(self) -> pa.Table:
        return pa.concat_tables(self.parts).group_by("gram").aggregate([("n", "sum"), ("most", "max")]).rename_columns(["gram", "n", "most"])

    def taken(self) -> pa.Table:
        """What was counted since the last call."""
        out = self._summed() if self.parts else pa.table({"gram": pa.array([], pa.string()), "n": pa.array([], pa.int64()), "most": pa.array([], pa.int64())})
        self.parts, self.held = [], 0
        return out


def cut_sizes(strings: DataFrame, dictionary: GramDictionary) -> DataFrame:
    """The same from strings (s) of one id each: a string's entries are counted where it is cut, so what is shuffled is a row a gram and task, not one a gram and string."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sizes = Sizes()
        for rows in batches:
            texts = rows.column(0).to_pylist()
            for a in range(0, len(texts), adaptive.TOGETHER):
                if (full := sizes.add(Batch(texts[a : a + adaptive.TOGETHER], dictionary))) is not None:
                    yield from full.combine_chunks().to_batches()
        yield from sizes.taken().combine_chunks().to_batches()

    return strings.select("s").mapInArrow(run, "gram string, n long, most long").groupBy("gram").agg(F.sum("n").alias("n"), F.max("most").alias("most"))


def build_asked(strings: DataFrame, dictionary: GramDictionary | TableDictionary, queries: DataFrame, k_max: int = 3) -> GramIndex:
    """An index in the shared folder that answers the given queries (q, k) and no others: of each list it keeps the entries of lengths that they ask for, while the lists' sizes count all entries.

    One narrow pass cuts the strings, for lists, sizes and facts. Larger workloads and dictionaries that are tables get the whole index, cached.
    """
    asked = [] if isinstance(dictionary, TableDictionary) else queries.select("q", "k").limit(CLOSURE_QUERIES + 1).collect()
    if isinstance(dictionary, TableDictionary) or len(asked) > CLOSURE_QUERIES:
        return build(strings, dictionary, k_max).cached()
    wanted: dict[str, set[int]] = {}
    for r in asked:
        for _, g in dictionary.decompose(r.q):
            wanted.setdefault(g, set()).update(range(max(0, len(r.q) - r.k), len(r.q) + r.k + 1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, sizes = StringSet(wanted), Sizes()
        span = 1 + max((max(x) for x in wanted.values()), default=0)
        able = {n: np.zeros((len(h), span), bool) for n, (h, _) in known.by_length.items()}
        for n, (_, letters) in known.by_length.items():
            for i, row in enumerate(letters.tolist()):
                able[n][i, list(wanted["".join(map(chr, row))])] = True
        none = pa.nulls

        def counted(table: pa.Table) -> Iterator[pa.RecordBatch]:
            m = len(table)
            yield from pa.table([*(none(m, t) for t in FIELDS.values()), *(table.column(c).cast(t) for c, t in SIZED.items())], names=[*FIELDS, *SIZED]).combine_chunks().to_batches()

        for rows in batches:
            for a in range(0, rows.num_rows, adaptive.TOGETHER):
                part = rows.slice(a, adaptive.TOGETHER)
                batch = Batch(part.column(1).to_pylist(), dictionary)
                starts, size = batch.grams
                length = batch.length[batch.owner[starts]]
                kept = np.zeros(len(starts), bool)
                for n, table in able.items():
                    own = np.flatnonzero((size == n) & (length < span))
                    spot = known.spots(batch.codes, batch.hashed, starts[own], n)
                    kept[own] = (spot >= 0) & table[spot, length[own]]
                damage, reach = batch.damage()
                columns = [part.column(0), part.column(1), pa.array(batch.length.astype(np.int32)), pa.array(batch.bits()), pa.array(batch.counts.astype(np.int32)), rows_of(batch.loss_topk(damage, k_max)), rows_of(batch.loss_dp(damage, reach, k_max)), batch.gram_column(kept)]
                yield pa.RecordBatch.from_arrays([*(c.cast(t) for c, t in zip(columns, FIELDS.values(), strict=True)), *(none(len(batch.strings), t) for t in SIZED.values())], names=[*FIELDS, *SIZED])
                if (full := sizes.add(batch)) is not None:
                    yield from counted(full)
        yield from counted(sizes.taken())

    made = staged(strings.select("sid", "s").mapInArrow(run, f"sid long, s string, slen int, bits long, n_grams int, loss_topk array<int>, loss_dp array<int>, hits {GRAMS}, gram string, n long, most long"), "asked")
    own = made.where("gram is null")
    postings = own.select("sid", "slen", F.explode("hits").alias("g")).select("g.gram", "sid", "g.pos", "slen")
    lists = staged(made.where("gram is not null").groupBy("gram").agg(F.sum("n").alias("n"), F.max("most").alias("most")), "lists")
    return GramIndex(dictionary, postings, own.drop("hits", "gram", "n", "most"), k_max, lists)


def profiled(rows: DataFrame, key: str, text: str, dictionary: GramDictionary | TableDictionary, k_max: int) -> DataFrame:
    """The rows with ``grams`` and both loss vectors of a text; by Arrow batches, or by joins where the dictionary is a table."""
    if isinstance(dictionary, GramDictionary):
        return rows.withColumn("p", adaptive.profile(F.col(text), dictionary, k_max)).select(*rows.columns, "p.grams", "p.loss_topk", "p.loss_dp")
    cut = adaptive.damage_rows(rows.select(F.col(key).alias("sid"), F.col(text).alias("s")), dictionary.grams, dictionary.q_min, dictionary.q_max)
    losses = cut.select(F.col("sid").alias(key), "grams", bounds.loss_topk(F.col("damage"), k_max).alias("loss_topk"), bounds.loss_dp(F.col("damage"), F.col("reach"), k_max).alias("loss_dp"))
    return rows.join(losses, key)


def build(strings: DataFrame, dictionary: GramDictionary | TableDictionary, k_max: int = 3) -> GramIndex:
    """Cut a collection with a dictionary: postings need the grams alone, the loss vectors belong to the strings. Narrow until something groups the postings, unless the dictionary is a table."""
    own = strings.select("sid", "s", F.length("s").alias("slen"))
    if isinstance(dictionary, TableDictionary):
        postings = adaptive.decompose_rows(strings, dictionary.grams, dictionary.q_min, dictionary.q_max).select("gram", "sid", "pos", "slen")
        kept = profiled(own, "sid", "s", dictionary, k_max).select("sid", "s", "slen", filters.char_bits(F.col("s")).alias("bits"), F.size("grams").alias("n_grams"), "loss_topk", "loss_dp")
        return GramIndex(dictionary, postings, kept, k_max)
    postings = own.select("sid", "slen", F.explode(adaptive.decompose(F.col("s"), dictionary)).alias("g")).select(F.col("g.gram").alias("gram"), "sid", F.col("g.pos").alias("pos"), "slen")
    kept = own.withColumn("f", adaptive.facts(F.col("s"), dictionary, k_max)).select("sid", "s", "slen", filters.char_bits(F.col("s")).alias("bits"), "f.n_grams", "f.loss_topk", "f.loss_dp")
    return GramIndex(dictionary, postings, kept, k_max)


def build_fixed(strings: DataFrame, q: int) -> DataFrame:
    """Postings of all grams of one length, by built-in functions."""
    return fixed_rows(strings, q).select("gram", "sid", "pos", "slen")


def compact(postings: DataFrame, block: int = 65536) -> DataFrame:
    """(gram, block, postings): lists as sorted arrays of at most ``block`` consecutive ids' entries."""
    return postings.groupBy("gram", F.floor(F.col("sid") / block).alias("block")).agg(F.sort_array(F.collect_list(F.struct("sid", "pos"))).alias("postings"))


def complete(strings: DataFrame, grams: DataFrame) -> DataFrame:
    """(gram, sid, pos): all occurrences as substrings of the given grams (gram); one pass over places for each gram length."""
    lengths = [r.n for r in grams.select(F.length("gram").alias("n")).distinct().orderBy("n").collect()]
    places = strings.select("sid", "s", F.explode(F.sequence(F.lit(1), F.greatest(F.length("s"), F.lit(1)))).alias("pos"))
    tried = places.select("sid", "pos", F.explode(F.transform(F.filter(F.array(*map(F.lit, lengths)), lambda n: n <= F.length("s") - F.col("pos") + 1), lambda n: F.substring("s", F.col("pos"), n))).alias("gram"))
    return tried.join(grams.select("gram").distinct(), "gram", "left_semi").select("gram", "sid", F.col("pos").cast("int").alias("pos"))


def check_containment(local: DataFrame, complete_lists: DataFrame) -> bool:
    """Whether every local entry is on the complete list of its gram."""
    return local.join(complete_lists, ["gram", "sid", "pos"], "left_anti").isEmpty()
