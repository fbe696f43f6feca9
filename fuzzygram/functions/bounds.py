"""Loss vectors and share thresholds as built-in column expressions."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from fuzzygram.functions.adaptive import by_batches
from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.schemas import GRAMS


def damage(s: Column, dictionary: GramDictionary, sides: str = "both") -> Column:
    """struct(damage, reach) of a string column."""
    make = lambda b: pa.StructArray.from_arrays([b.by_string(x) for x in b.damage(sides)], names=["damage", "reach"])
    return by_batches("struct<damage:array<int>,reach:array<int>>", dictionary, make)(s)


def affected(s: Column, dictionary: GramDictionary) -> Column:
    """For every position the grams that edits there may destroy."""

    @F.pandas_udf(f"array<{GRAMS}>")
    def run(values: pd.Series) -> pd.Series:
        return values.map(lambda s: [[{"pos": p, "gram": g} for p, g in hit] for _, _, hit in dictionary.affected(s or "")])

    return run(s)


def loss_topk(damages: Column, k_max: int) -> Column:
    """Sums of the 0 .. k_max largest damages."""
    ordered = F.sort_array(damages, asc=False)
    return F.transform(F.sequence(F.lit(0), F.lit(k_max)), lambda k: F.aggregate(F.slice(ordered, F.lit(1), k), F.lit(0), lambda a, x: a + x))


def loss_matrix(damages: Column, reach: Column, k_max: int) -> Column:
    """All rows of the dynamic programme: row e holds the worst loss of e edits within the first 0, 1, .. n positions."""
    zeros = F.transform(F.sequence(F.lit(0), F.size(damages)), lambda _: F.lit(0))

    def next_row(rows: Column) -> Column:
        above = F.element_at(rows, -1)
        pairs = F.zip_with(damages, reach, lambda d, r: d + F.element_at(above, r + 1))
        return F.aggregate(pairs, F.array(F.lit(0)), lambda row, x: F.concat(row, F.array(F.greatest(F.element_at(row, -1), x))))

    steps = F.sequence(F.lit(1), F.lit(k_max)) if k_max else F.array().cast("array<int>")
    return F.aggregate(steps, F.array(zeros), lambda rows, _: F.concat(rows, F.array(next_row(rows))))


def loss_dp(damages: Column, reach: Column, k_max: int) -> Column:
    """The last column of ``loss_matrix``."""
    return F.transform(loss_matrix(damages, reach, k_max), lambda row: F.element_at(row, -1))


def threshold(n_grams: Column, loss: Column, k: Column, clip: bool = True) -> Column:
    """Grams that an answer must share with the query; the loss is at most the number of grams if clipped."""
    lost = F.element_at(loss, k + 1)
    return n_grams - (F.least(lost, n_grams) if clip else lost)
