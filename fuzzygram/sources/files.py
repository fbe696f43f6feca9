"""Reading and writing string collections and answers in common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_strings(spark: SparkSession, path: str, fmt: str = "text", column: str = "s", sid: str | None = None) -> DataFrame:
    """A lexicon (sid, s) from text (one string a line), csv (with header), json, parquet or orc; without an id column the id is a hash of the string."""
    raw = spark.read.text(path).withColumnRenamed("value", column) if fmt == "text" else spark.read.option("header", True).format(fmt).load(path)
    key = F.xxhash64(column) if sid is None else F.col(sid).cast("long")
    return raw.select(key.alias("sid"), F.col(column).cast("string").alias("s")).where("s is not null")


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Answers as parquet, csv, json or orc."""
    answers.write.mode("overwrite").option("header", True).format(fmt).save(path)
