"""SQL surface: functions and table functions for ``spark.sql``."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udtf, udtf

from fuzzygram.functions.adaptive import by_batches
from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.functions.vector import Batch, rows_of
from fuzzygram.operators.index import GramIndex


def register(spark: SparkSession, index: GramIndex, name: str = "fuzzy") -> None:
    """Register functions, table functions and views of an index.

    ``<name>_threshold(q, k)``, ``<name>_grams(s)``, ``<name>_loss(s)``; ``<name>_fixed_bound(n, q, k)`` (SQL); the table functions ``<name>_fixed_grams(s, q)``,
    ``<name>_adaptive_grams(s)``, ``<name>_grams_of(TABLE(..))`` for whole tables (s), and ``<name>_approx_match(q, k)`` (SQL), which searches the index' views.
    """
    dictionary, k_max = index.dictionary, index.k_max

    @F.arrow_udf("int")
    def threshold(q: pa.Array, k: pa.Array) -> pa.Array:
        edits = [x or 0 for x in k.to_pylist()]
        batch = Batch([s or "" for s in q.to_pylist()], dictionary)
        loss = batch.loss_dp(*batch.damage(), max([k_max, *edits]))
        return pa.array([int(n - min(row[e], n)) for n, row, e in zip(batch.counts, loss, edits, strict=True)], pa.int32())

    grams = by_batches("array<string>", dictionary, _gram_names)
    loss = by_batches("array<int>", dictionary, lambda b: rows_of(b.loss_dp(*b.damage(), k_max)))
    for f, suffix in ((threshold, "threshold"), (grams, "grams"), (loss, "loss")):
        spark.udf.register(f"{name}_{suffix}", f)
    spark.udtf.register(f"{name}_fixed_grams", _fixed_grams())
    spark.udtf.register(f"{name}_adaptive_grams", _adaptive_grams(dictionary))
    spark.udtf.register(f"{name}_grams_of", _grams_of(dictionary))
    index.register(name)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_fixed_bound(n INT, q INT, k INT) RETURNS INT RETURN n + 1 - (k + 1) * q")
    # A string that isn't on enough lists is dismissed before its distance; with a threshold of 0 or less all of fitting length are compared.
    spark.sql(
        f"""CREATE OR REPLACE TEMPORARY FUNCTION {name}_approx_match(q STRING, k INT) RETURNS TABLE (sid BIGINT, s STRING, dist INT)
        RETURN SELECT sid, s, levenshtein(approx_match.q, s) AS dist FROM (
            SELECT t.sid, t.s FROM {name}_strings t LEFT JOIN (
                SELECT p.sid, count(*) AS cnt FROM {name}_postings p JOIN (SELECT explode({name}_grams(approx_match.q)) AS gram) g ON p.gram = g.gram GROUP BY p.sid) c ON c.sid = t.sid
            WHERE abs(t.slen - length(approx_match.q)) <= approx_match.k AND coalesce(c.cnt, 0) >= {name}_threshold(approx_match.q, approx_match.k))
        WHERE levenshtein(approx_match.q, s) <= approx_match.k""".replace("approx_match.", f"{name}_approx_match.")
    )


def _gram_names(batch: Batch) -> pa.Array:
    rows = batch.gram_column()
    return pa.ListArray.from_arrays(rows.offsets, rows.values.field("gram"))


def _fixed_grams():
    @udtf(returnType="pos: int, gram: string")
    class FixedGrams:
        def eval(self, s: str, q: int):
            for i in range(len(s or "") - q + 1):
                yield i + 1, s[i : i + q]

    return FixedGrams


def _adaptive_grams(dictionary: GramDictionary):
    @udtf(returnType="pos: int, gram: string")
    class AdaptiveGrams:
        def eval(self, s: str):
            yield from dictionary.decompose(s or "")

    return AdaptiveGrams


def _grams_of(dictionary: GramDictionary):
    @arrow_udtf(returnType="s string, pos int, gram string")
    class GramsOf:
        def eval(self, rows: pa.RecordBatch):
            texts = [s or "" for s in rows.column(0).to_pylist()]
            batch = Batch(texts, dictionary)
            starts, size = batch.grams
            owner = batch.owner[starts]
            yield pa.table({"s": pa.array(texts, pa.string()).take(pa.array(owner)), "pos": pa.array(starts - batch.begin[starts] + 1, pa.int32()), "gram": batch.texts(starts, size)})

    return GramsOf


def gram_histogram(dictionary: GramDictionary):
    """A grouped aggregate: grams of a group's strings as a map to counts (for small groups; group the exploded grams otherwise)."""

    @F.pandas_udf("map<string,int>")
    def histogram(s: pd.Series) -> dict:
        out: dict[str, int] = {}
        for text in s:
            for _, g in dictionary.decompose(text or ""):
                out[g] = out.get(g, 0) + 1
        return out

    return histogram
