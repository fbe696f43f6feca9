"""Dictionary construction by frequency thresholds: the earlier heuristic that the cost-guided builder is compared with.

All windows of q_max characters are counted in a prefix tree (shorter ones at string ends count as ending at their node). A node seen at most ``threshold`` times
loses all longer extensions. A more frequent node drops children in the visiting order as long as its own endings and what was dropped stay within the
threshold, and goes on with the others.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from fuzzygram.functions.dictionary import GramDictionary, TableDictionary, collected
from fuzzygram.functions.vector import Batch
from fuzzygram.session import staged

#: Strings whose windows are counted together, and windows that are kept before they are put together.
TOGETHER, PIECES = 1 << 13, 1 << 20


def windows(strings: DataFrame, q_min: int, q_max: int) -> DataFrame:
    """(w, n): counted windows of up to q_max characters from every position with q_min characters left; counted in arrays where strings are cut, so a row a window and task is shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for rows in batches:
            texts = [s for s in rows.column(0).to_pylist() if s is not None and len(s) >= q_min]
            for a in range(0, len(texts), TOGETHER):
                own = Batch(texts[a : a + TOGETHER], None)
                places = np.flatnonzero(own.end - np.arange(len(own.codes)) >= q_min)
                sizes = np.minimum(own.end[places] - places, q_max)
                _, first, n = np.unique(own.numbered(places, sizes), return_index=True, return_counts=True)
                parts.append(pa.table({"w": own.texts(places[first], sizes[first]), "n": n}))
                held += len(first)
                if held > PIECES:
                    parts = [pa.concat_tables(parts).group_by("w").aggregate([("n", "sum")]).rename_columns(["w", "n"])]
                    held = 2 * len(parts[0])  # what is put together again and again is given away
                    if held > PIECES:
                        yield from parts[0].combine_chunks().to_batches()
                        parts, held = [], 0
        if parts:
            yield from pa.concat_tables(parts).group_by("w").aggregate([("n", "sum")]).rename_columns(["w", "n"]).combine_chunks().to_batches()

    return strings.select("s").mapInArrow(run, "w string, n long").groupBy("w").agg(F.sum("n").alias("n"))


def node_counts(counted: DataFrame, q_min: int, q_max: int) -> DataFrame:
    """(gram, freq, ending): every node of the tree."""
    lengths = F.sequence(F.lit(q_min), F.length("w"))
    nodes = counted.select("n", "w", F.explode(lengths).alias("len")).select(F.substring(F.col("w"), F.lit(1), F.col("len")).alias("gram"), "n", F.when(F.col("len") == F.length("w"), F.col("n")).otherwise(0).alias("e"))
    return nodes.groupBy("gram").agg(F.sum("n").alias("freq"), F.sum("e").alias("ending"))


def surviving(nodes: DataFrame, q_min: int, q_max: int, threshold: int, order: str = "long", seed: int = 1) -> DataFrame:
    """(gram): nodes longer than q_min that stay; a node's ordered children are folded in one array expression."""
    nodes = staged(nodes, "nodes")
    alive = nodes.where(F.length("gram") == q_min)
    out = None
    for n in range(q_min, q_max):
        rank = {"short": F.col("freq"), "long": -F.col("freq"), "random": F.crc32(F.concat(F.col("gram"), F.lit(f":{seed}"))).cast("long")}[order]
        children = nodes.where(F.length("gram") == n + 1).select(F.substring(F.col("gram"), F.lit(1), F.lit(n)).alias("parent"), F.struct(rank.alias("rank"), "gram", "freq", "ending").alias("c"))
        # At most one child for each letter of the alphabet.
        per = children.groupBy("parent").agg(F.sort_array(F.collect_list("c")).alias("cs"))
        frequent = alive.where(F.col("freq") > threshold).select(F.col("gram").alias("parent"), F.col("ending").alias("own"))
        start = F.struct(F.col("own").alias("held"), F.slice("cs", 1, 0).alias("kept"))
        fold = F.aggregate("cs", start, lambda a, c: F.when(a["held"] + c["freq"] <= threshold, F.struct((a["held"] + c["freq"]).alias("held"), a["kept"].alias("kept"))).otherwise(F.struct(a["held"].alias("held"), F.concat(a["kept"], F.array(c)).alias("kept"))))
        alive = frequent.join(per, "parent").select(F.explode(fold["kept"]).alias("c")).select("c.gram", "c.freq", "c.ending")
        out = alive.select("gram") if out is None else out.union(alive.select("gram"))
    return out


def build(strings: DataFrame, q_min: int, q_max: int, threshold: int, order: str = "long", seed: int = 1) -> GramDictionary | TableDictionary:
    """The dictionary of the surviving nodes; a table where they are too many for closures."""
    return collected(staged(surviving(node_counts(windows(strings, q_min, q_max), q_min, q_max), q_min, q_max, threshold, order, seed), "grams"), q_min)
