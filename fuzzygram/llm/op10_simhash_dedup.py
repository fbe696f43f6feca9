"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Fingerprints that differ in at most three bits leave at most two differing bits outside one of three bit blocks. With that block masked out,
either fingerprint lies within one bit (half the radius) of a common value. So every distinct fingerprint emits, for each block, its
masked value and all values one bit away; rows are shuffled on those values, and what collides is verified. Equal fingerprints are one row from the start.

A value's group is read as a sorted stream. Groups up to ``GROUP`` members are verified all against all in memory and send out a
spanning forest only. Members of larger groups go through whole balls instead: each emits its 65 values within one bit and 2 016 at two bits;
all members at one bit and, if there is any such member, those at two bits of a value are within three bits of those at one, so each links to the value's smallest member without
any pair list. That way is exact as well, so no size of group drops a link.

Defined results: null and blank texts have fingerprint zero and are linked like any other; repeated rows share a fingerprint;
a component whose ids are all null has a null component_id.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import shingles
from .common import FEW, map_texts, stage_table, table
from .components import connected_components

SEED = 42
WORDS = 3
RADIUS = 3
#: Members of one colliding value that are verified in memory (4096 x 4096 comparisons, in strips); beyond it whole balls are used.
GROUP = 4096
BLOCKS = ((0, 21), (21, 43), (43, 64))
ALL = (1 << 64) - 1


def fingerprint(text: str | None) -> int:
    """Majority bits of the hashes of a text's word shingles, unsigned."""
    from xxhash import xxh64_intdigest

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    if len(words) < WORDS:
        return xxh64_intdigest(b" ".join(words), SEED)
    ones, n = np.zeros(64, np.int64), len(words) - WORDS + 1
    for k in range(0, n, 1 << 16):
        part = words[k : k + (1 << 16) + WORDS - 1]
        shingles = map(b"%b %b %b".__mod__, zip(part, part[1:], part[2:], strict=False))
        h = np.fromiter(map(xxh64_intdigest, shingles, repeat(SEED)), np.uint64, len(part) - WORDS + 1)
        ones += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, th, fp): a hash of every whole text and its fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("th"), pa.array([signed(fingerprint(t)) for t in batch.column("text").to_pylist()], pa.int64())], names=["id", "th", "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return map_texts(docs.select(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col)).alias("th"), F.col(text_col).alias("text")), run, f"id {kind}, th long, fp long")


def half_balls(distinct: DataFrame) -> DataFrame:
    """(value, fp): for each block, the masked fingerprint and its neighbours at one bit."""
    masks = []
    for lo, hi in BLOCKS:
        keep = ALL ^ (((1 << (hi - lo)) - 1) << lo)
        masks += [(signed(keep), signed(flip)) for flip in [0, *(1 << b for b in range(64) if keep >> b & 1)]]
    literal = F.array(*(F.struct(F.lit(k).cast("long").alias("keep"), F.lit(f).cast("long").alias("flip")) for k, f in masks))
    return distinct.select("fp", F.explode(literal).alias("m")).select(F.col("fp").bitwiseAND(F.col("m.keep")).bitwiseXOR(F.col("m.flip")).alias("value"), "fp")


def forest(members: np.ndarray) -> list[tuple[int, int]]:
    """Spanning edges of the fingerprints within the radius, each verified through a chain of near pairs."""
    members = np.unique(members)
    bits = members.view(np.uint64)  # counting bits of signed numbers would count those of their absolute values
    label = np.arange(len(members))
    for k in range(0, len(members), 256):
        near = np.bitwise_count(bits[k : k + 256, None] ^ bits[None, :]) <= RADIUS
        for row, hits in enumerate(near, k):
            mine = np.unique(label[np.flatnonzero(hits)])
            if len(mine) > 1:
                label[np.isin(label, mine)] = mine[0]
    return [(int(members[i]), int(members[r])) for i, r in enumerate(label) if i != r]


def collisions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges (a, b) of sorted (value, fp) rows; a row with a = b marks a member of a group that is too large for memory."""
    held_value = held_fp = np.zeros(0, np.int64)
    large: int | None = None

    def out(a, b) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    def linked(value: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        cuts = np.concatenate([[0], np.flatnonzero(value[1:] != value[:-1]) + 1, [len(value)]])
        size = np.diff(cuts)
        two = cuts[:-1][size == 2]
        x, y = fp[two], fp[two + 1]
        ok = (x != y) & (np.bitwise_count((x ^ y).view(np.uint64)) <= RADIUS)  # one fingerprint may reach a value through two blocks
        edges = [(x[ok], y[ok])]
        for at, n in zip(cuts[:-1][size > 2], size[size > 2], strict=True):
            if found := forest(fp[at : at + n]):
                edges.append(tuple(np.array(found, np.int64).T))
        a, b = (np.concatenate(e) for e in zip(*edges, strict=True))
        pairs = np.unique(np.stack([np.maximum(a, b), np.minimum(a, b)], axis=1), axis=0)
        return out(pairs[:, 0], pairs[:, 1])

    for batch in batches:
        value, fp = (np.concatenate([h, batch.column(c).to_numpy(zero_copy_only=False)]) for h, c in ((held_value, "value"), (held_fp, "fp")))
        if large is not None:
            n = int(np.searchsorted(value != large, True))
            yield out(fp[:n], fp[:n])
            value, fp = value[n:], fp[n:]
            if len(value):
                large = None
        if not len(value):
            held_value, held_fp = value, fp
            continue
        # The last value's group may go on in the next batch.
        last = int(np.flatnonzero(value != value[-1])[-1]) + 1 if value[0] != value[-1] else 0
        if len(value) - last > GROUP:
            large = int(value[-1])
            yield out(fp[last:], fp[last:])
            held_value = held_fp = np.zeros(0, np.int64)
        else:
            held_value, held_fp = value[last:], fp[last:]
        value, fp = value[:last], fp[:last]
        if last:
            cuts = np.concatenate([[0], np.flatnonzero(value[1:] != value[:-1]) + 1, [last]])
            wide = np.repeat(np.diff(cuts) > GROUP, np.diff(cuts))
            if wide.any():
                yield out(fp[wide], fp[wide])
                value, fp = value[~wide], fp[~wide]
            if len(value):
                yield linked(value, fp)
    if len(held_value):
        yield linked(held_value, held_fp)


def whole_balls(hot: DataFrame) -> DataFrame:
    """Edges (a, b) among the given fingerprints by balls of one and two bits, as stars around each value's smallest member."""
    bits = F.transform(F.sequence(F.lit(0), F.lit(63)), lambda b: F.call_function("shiftleft", F.lit(1).cast("long"), b))
    one = F.concat(F.array(F.lit(0).cast("long")), bits)
    two = F.flatten(F.transform(F.sequence(F.lit(1), F.lit(63)), lambda a: F.transform(F.sequence(F.lit(0), a - 1), lambda b: F.call_function("shiftleft", F.lit(1).cast("long"), a).bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), b)))))
    near = hot.select("fp", F.explode(one).alias("flip"), F.lit(1).alias("near"))
    ring = hot.select("fp", F.explode(two).alias("flip"), F.lit(0).alias("near"))
    rows = near.union(ring).select(F.col("fp").bitwiseXOR(F.col("flip")).alias("value"), "fp", "near")
    centre = rows.groupBy("value").agg(F.min("fp").alias("b"), F.max("near").alias("near"), F.count("*").alias("n")).where("near = 1 and n > 1").select("value", "b")
    return rows.select("value", F.col("fp").alias("a")).join(centre, "value").where("a <> b").select("a", "b")


def near_links(rows: DataFrame) -> DataFrame:
    """Edges (a, b) between the fingerprints of ``rows`` (.., fp) within the radius."""
    spark = rows.sparkSession
    met = half_balls(rows.select("fp").distinct()).repartition("value").sortWithinPartitions("value", "fp").mapInArrow(collisions, "a long, b long")
    found = stage_table(spark, met.distinct(), "collisions")
    hot = found.where("a = b").select(F.col("a").alias("fp")).distinct()
    edges = found.where("a <> b")
    return edges if hot.isEmpty() else edges.union(whole_balls(hot))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, component_id) for every row of ``docs``."""
    rows = stage_table(docs.sparkSession, fingerprints(docs, id_col, text_col), "fingerprints")
    return grouped(rows, near_links(rows), id_col)


def grouped(rows: DataFrame, edges: DataFrame, id_col: str) -> DataFrame:
    """(id, fingerprint, component_id) of the rows (id, fp), by the edges between their fingerprints."""
    distinct = rows.groupBy("fp").agg(F.min("id").alias("least_id"))
    stars = connected_components(edges)
    rooted = distinct.join(stars.withColumnRenamed("node", "fp"), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "least_id")
    linked = rooted.join(stars.select("root").distinct(), "root", "left_semi")
    component = linked.groupBy("root").agg(F.min("least_id").alias("component_id"))
    # Only fingerprints with a neighbour need a look-up; for the rest the fingerprint's own smallest id is the answer.
    named = rooted.join(component, "root", "left").select("fp", F.coalesce("component_id", "least_id").alias("component_id"))
    return rows.join(named, "fp").select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def similar_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, component_id) by the similarity of five-word shingle sets; the fingerprint is the set's hash."""
    sketched = stage_table(docs.sparkSession, shingles.sketches(docs, id_col, text_col), "sketches")
    return grouped(sketched.select("id", "fp"), shingles.similar_sets(sketched), id_col)


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", by_words: bool = False) -> DataFrame:
    """One row of each group of ``docs``: of its rows with the smallest id (those without id last) the one whose text has the smallest hash.

    Groups are those of ``near_duplicates``, or with ``by_words`` those of ``similar_texts``. Rows that share an id and aren't alike stay, each for its own group; of rows that are
    equal in id and text one stays.
    """
    spark = docs.sparkSession
    if by_words:
        rows = stage_table(spark, shingles.sketches(docs, id_col, text_col), "sketches")
        edges = shingles.similar_sets(rows)
    else:
        rows = stage_table(spark, fingerprints(docs, id_col, text_col), "fingerprints")
        edges = near_links(rows)
    best = rows.groupBy("fp").agg(F.min(F.struct(F.col("id").isNull().alias("nameless"), "id", "th")).alias("best"))
    stars = connected_components(edges).withColumnRenamed("node", "fp")
    rooted = best.join(stars, "fp", "left").groupBy(F.coalesce("root", "fp").alias("root")).agg(F.min("best").alias("best"))
    chosen = rooted.select(F.col("best.id").alias("chosen_id"), F.col("best.th").alias("chosen_th")).distinct()
    names = [f"c{i}" for i in range(len(docs.columns))]
    plain, own, text = docs.toDF(*names), names[docs.columns.index(id_col)], names[docs.columns.index(text_col)]
    marked = plain.withColumn("th", F.xxhash64(F.col(text)))
    met = F.col(own).eqNullSafe(F.col("chosen_id")) & (F.col("th") == F.col("chosen_th"))
    # Where no row is repeated and few go, those are sent to the texts; otherwise the texts meet the chosen ones in a shuffle.
    told = rows.groupBy("id", "th").agg(F.count("*").alias("times"))
    same = told["id"].eqNullSafe(F.col("chosen_id")) & (told["th"] == F.col("chosen_th"))
    gone = stage_table(spark, told.join(chosen, same, "left").where("times > 1 or chosen_th is null").select(F.col("id").alias("chosen_id"), F.col("th").alias("chosen_th"), "times"), "gone")
    facts = gone.agg(F.count("*").alias("n"), F.max("times").alias("times")).first()
    if facts.n <= FEW and (facts.times or 1) == 1:
        kept = marked.join(F.broadcast(gone.drop("times")), met, "left_anti")
    else:
        kept = marked.join(chosen, met, "left_semi").dropDuplicates([own, "th"])
    return kept.select(*names).toDF(*docs.columns)


def op10_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every whole text of ``documents``."""
    return near_duplicates(table(spark, sf_dir, "documents"))
