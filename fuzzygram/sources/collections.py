"""String collections (sid, s) on the given tables. Null strings are dropped, empty ones kept; ids are computed from keys, never generated."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fuzzygram.session import once, staged

#: Files of a derived collection for each core.
PARTS = 4

# The six strings of the worked examples, ids 1 to 6.
TOY = ("bingo", "bioinng", "bitingin", "biting", "boing", "going")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_only(s: Column) -> Column:
    return F.octet_length(s) == F.length(s)


def from_column(df: DataFrame, sid: Column, s: Column) -> DataFrame:
    """Any string column as a collection."""
    return df.select(sid.cast("long").alias("sid"), s.alias("s")).where("s is not null")


def toy(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(enumerate(TOY, 1)), "sid long, s string")


def sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of documents between full stops and line ends, ASCII, 6 to 207 characters (the role of article titles)."""
    pieces = table(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", "[.\n]")).alias("at", "piece"))
    trimmed = pieces.select((F.col("doc_id") * 100000 + F.col("at")).alias("sid"), F.trim("piece").alias("s"))
    return trimmed.where(ascii_only(F.col("s")) & F.length("s").between(6, 207))


def names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first three alphabetic words of each sentence (the role of person names)."""
    cut = F.regexp_extract("s", "^[A-Za-z]+ [A-Za-z]+ [A-Za-z]+", 0)
    return sentences(spark, sf_dir).select("sid", cut.alias("s")).where("s <> ''")


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page titles, ASCII (the role of film titles)."""
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").alias("sid"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("s"))
    return pages.where(ascii_only(F.col("s")) & (F.col("s") != ""))


def titles_synth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sentences cut to 35 characters, for volume."""
    return sentences(spark, sf_dir).select("sid", F.substring("s", 1, 35).alias("s"))


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct lower-case words of four and more ASCII letters; the id is the place of the first occurrence."""
    each = table(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split(F.lower("text"), "[^a-z]+")).alias("at", "s"))
    return each.where("length(s) >= 4").groupBy("s").agg(F.min(F.col("doc_id") * 10000000 + F.col("at")).alias("sid")).select("sid", "s")


def customer_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_column(table(spark, sf_dir, "customer"), F.col("c_custkey"), F.col("c_name"))


def supplier_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_column(table(spark, sf_dir, "supplier"), F.col("s_suppkey"), F.col("s_name"))


def part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_column(table(spark, sf_dir, "part"), F.col("p_partkey"), F.col("p_name"))


def urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_column(table(spark, sf_dir, "pages"), F.col("page_id"), F.col("url"))


def passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark passages (negative ids) and conversation turns, any characters."""
    items = from_column(table(spark, sf_dir, "benchmark"), -1 - F.col("item_id"), F.col("text"))
    return items.union(from_column(table(spark, sf_dir, "conversations"), F.col("conv_id") * 1000 + F.col("turn"), F.col("text")))


def dim_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Small domains: nations and regions."""
    nations = from_column(table(spark, sf_dir, "nation"), F.col("n_nationkey"), F.col("n_name"))
    return nations.union(from_column(table(spark, sf_dir, "region"), F.col("r_regionkey") + 1000, F.col("r_name")))


COLLECTIONS = {f.__name__: f for f in (sentences, names, titles, titles_synth, words, customer_names, supplier_names, part_names, urls, passages, dim_names)}


def kept(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A derived collection, written once and read by everything else in the application. It is dealt out, since a table in one file or row group would leave all that follows to one task."""
    parts = PARTS * spark.sparkContext.defaultParallelism
    return once(spark, ("collection", sf_dir, name), lambda: staged(COLLECTIONS[name](spark, sf_dir).repartition(parts, "sid"), name))
