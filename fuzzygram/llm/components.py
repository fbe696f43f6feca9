"""Connected components of an edge table by alternating large and small stars; nothing is gathered on the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_path, fresh_path, stage_table


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b) that isn't its component's smallest node; ``root`` is that smallest node.

    Each round links the larger neighbours of a node, then the smaller ones, to the smallest neighbour. The edges end as stars around
    the smallest nodes after a number of rounds that grows with the logarithm of the longest chain. Every round is written to the shared folder.
    """
    spark = edges.sparkSession
    current = stage_table(spark, edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    mark, path = None, None
    while True:
        both = current.union(current.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        lowest = large.groupBy("a").agg(F.min("b").alias("m"))
        kept = large.join(lowest, "a")
        small = kept.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(lowest.select("a", F.col("m").alias("b"))).distinct()
        done, path = path, fresh_path(spark, "stars")
        small.write.parquet(path)
        current = spark.read.schema(small.schema).parquet(path)
        if done:
            drop_path(spark, done)  # nothing reads the round before any more
        now = current.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if now == mark:
            return current.select(F.col("a").alias("node"), F.col("b").alias("root"))
        mark = now
