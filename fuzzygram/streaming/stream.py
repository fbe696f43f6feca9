"""Streams of queries against a static index, their rates, repetitions, and dictionary refresh."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fuzzygram.functions.dictionary import GramDictionary
from fuzzygram.operators import builder, query
from fuzzygram.operators.index import GramIndex
from fuzzygram.session import fresh_path, once

SCHEMA = "event_id long, ts timestamp, user_id long, q string, k int"


def query_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of query events from parquet files of the fixed schema."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    raw = spark.readStream.schema(spark.read.parquet(f"{sf_dir}/events.parquet").schema).option("pathGlobFilter", "*.parquet").parquet(_folder(spark, sf_dir))
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def _folder(spark: SparkSession, sf_dir: str) -> str:
    """A folder of event files; a single file is written into one first, since streams read folders."""
    return once(spark, ("events", sf_dir), lambda: _written(spark.read.parquet(f"{sf_dir}/events.parquet"), fresh_path(spark, "events")))


def _written(df: DataFrame, path: str) -> str:
    df.repartition(4, "event_id").write.parquet(path)
    return path


def drained(stream: DataFrame, mode: str, keys: list[str] | None = None, newest: str | None = None) -> DataFrame:
    """What a stream says when it has read all there is: the last complete result, or in update mode the row with the largest ``newest`` of each key."""
    spark, path, marks = stream.sparkSession, fresh_path(stream.sparkSession, "drained"), fresh_path(stream.sparkSession, "checkpoint")

    def run(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{'last' if mode == 'complete' else f'batch={number}'}")

    query = stream.writeStream.outputMode(mode).foreachBatch(run).option("checkpointLocation", marks).trigger(availableNow=True).start()
    query.awaitTermination()
    if mode == "complete":
        return spark.read.parquet(f"{path}/last")
    found = spark.read.parquet(path).drop("batch")
    rest = [c for c in found.columns if c not in keys]
    return found.groupBy(*keys).agg(F.max(F.struct(newest, *(c for c in rest if c != newest))).alias("r")).select(*keys, *(f"r.{c}" for c in rest))


def repeats(stream: DataFrame) -> DataFrame:
    """(user_id, q, n, first_id) of a stream (user_id, q, event_id): how often a user asked the same, and first with which event, in a state of two numbers for each (user, query)."""
    import pandas as pd

    def update(key: tuple, parts, state):
        n, first = state.get if state.exists else (0, None)
        for pdf in parts:
            n += len(pdf)
            low = int(pdf.event_id.min())
            first = low if first is None else min(first, low)
        state.update((n, first))
        yield pd.DataFrame({"user_id": [key[0]], "q": [key[1]], "n": [n], "first_id": [first]})

    return stream.groupBy("user_id", "q").applyInPandasWithState(update, "user_id long, q string, n long, first_id long", "n long, first_id long", "update", "NoTimeout")


def answer(stream: DataFrame, index: GramIndex, sink: Callable[[DataFrame, int], None], checkpoint: str, **options):
    """Answer every micro-batch against the index; ``sink`` gets (event_id, sid, dist) and the batch number. Distinct queries of a batch are answered once."""
    version = index.version

    def run(batch: DataFrame, number: int) -> None:
        asked = batch.select("event_id", F.xxhash64("q", "k").alias("qid"), "q", "k")
        found = query.select(index, asked.select("qid", "q", "k").dropDuplicates(["qid"]), version=version, **options)
        sink(asked.select("event_id", "qid").join(found, "qid").select("event_id", "sid", "dist"), number)

    return stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).start()


def rate_metrics(stream: DataFrame, every: str = "5 minutes", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """Queries by tumbling (or sliding) window and k; rows later than the watermark are dropped."""
    window = F.window("ts", every, slide) if slide else F.window("ts", every)
    return stream.withWatermark("ts", late).groupBy(window, "k").agg(F.count("*").alias("n"), F.approx_count_distinct("user_id").alias("users"))


def sessions(stream: DataFrame, gap: str = "10 minutes", late: str = "10 minutes") -> DataFrame:
    """Queries by user session."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def dedup(stream: DataFrame, late: str = "10 minutes") -> DataFrame:
    """One of each (user, query) within the watermark."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "q", "k"])


def refresh_dictionary(stream: DataFrame, strings: DataFrame, q_min: int, path: str, checkpoint: str, least: int = 50, **options):
    """Rebuild the dictionary from each micro-batch of at least ``least`` queries and save it as a new version."""
    spark = strings.sparkSession

    def run(batch: DataFrame, number: int) -> None:
        asked = batch.select(F.col("event_id").alias("qid"), "q", "k")
        if asked.count() >= least:
            builder.build(strings, asked, q_min, **options).dictionary.save(spark, f"{path}/v{number}")

    return stream.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint).start()


def load_version(spark: SparkSession, path: str, number: int) -> GramDictionary:
    return GramDictionary.load(spark, f"{path}/v{number}")


def asof_dictionary(events: DataFrame, versions: DataFrame, bucket: str = "hour") -> DataFrame:
    """(event_id, version): the last version released at or before each event.

    Both sides are one ordered sequence by buckets of time; the last version of each bucket is carried over the buckets (one row each), so no event meets every version and a task holds one bucket.
    """
    at = F.date_trunc(bucket, "ts").alias("bucket")
    both = events.select("event_id", "ts", F.lit(None).cast("long").alias("version"), at).union(versions.select(F.lit(None).cast("long"), "ts", "version", at))
    last = both.groupBy("bucket").agg(F.max_by("version", F.when(F.col("version").isNotNull(), F.struct("ts", "version"))).alias("last"))
    before = last.withColumn("carried", F.last("last", ignorenulls=True).over(Window.orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1))).select("bucket", "carried")
    within = Window.partitionBy("bucket").orderBy("ts", F.col("version").isNull(), "version").rowsBetween(Window.unboundedPreceding, 0)
    named = both.withColumn("now", F.last("version", ignorenulls=True).over(within)).join(before, "bucket")
    return named.where("event_id is not null").select("event_id", F.coalesce("now", "carried").alias("version")).where("version is not null")


def requery_pairs(events: DataFrame, minutes: int = 10) -> DataFrame:
    """(first_id, next_id): a user's query asked again within a time band; bands are equal keys of the band's width, each event looking into two."""
    width = minutes * 60 * 1_000_000
    a = events.select("user_id", "q", F.col("event_id").alias("first_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t0"))
    b = events.select("user_id", "q", F.col("event_id").alias("next_id"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t1")).withColumn("band", F.floor(F.col("t1") / width))
    looking = a.withColumn("band", F.explode(F.array(F.floor(F.col("t0") / width), F.floor(F.col("t0") / width) + 1)))
    return looking.join(b, ["user_id", "q", "band"]).where((F.col("t1") > F.col("t0")) & (F.col("t1") <= F.col("t0") + width)).select("first_id", "next_id")
