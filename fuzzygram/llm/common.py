"""What several operators share: tables, the shared work folder, bounded memory of workers, the hold-out rule, ordered partitions."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import re
import shutil
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


#: Paths and broadcasts of each application.
_WRITTEN: dict[str, list[str]] = {}
_BROADCASTS: dict[str, list] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read through Spark only (the folder may live in any store)."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``. Where that is unset a temporary folder serves a local master; anything else is refused."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("fuzzygram.work.dir", None)
    if not found:
        master = spark.sparkContext.master
        if not re.fullmatch(r"local(\[.*\])?", master):
            raise RuntimeError(f"spark.checkpoint.dir must name a folder that all executors of {master} share")
        local = tempfile.mkdtemp(prefix="fuzzygram-")
        atexit.register(shutil.rmtree, local, ignore_errors=True)
        found = f"file://{local}"
        spark.conf.set("fuzzygram.work.dir", found)
    return found.rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    """A path in the shared folder that no other run uses; ``cleanup`` deletes what was written there."""
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _WRITTEN.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def stage_table(spark: SparkSession, df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write ``df`` once to the shared folder and read it back, so a lost executor costs no recomputation."""
    path = fresh_path(spark, tag)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Rows of a few numbers each that may be broadcast, some 30 MB; more go through a shuffle.
FEW = 1_000_000


def if_few(staged: DataFrame) -> DataFrame:
    """A written table of a few numbers a row, to be broadcast if a count proves it small; otherwise as it is, for a shuffled join."""
    return F.broadcast(staged) if staged.count() <= FEW else staged


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a written table, wherever the shared folder lives."""
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(conf).delete(at, True)


def written(spark: SparkSession) -> tuple[str, ...]:
    """Paths that were handed out in this application and not cleaned up yet."""
    return tuple(_WRITTEN.get(spark.sparkContext.applicationId, ()))


def cleanup(spark: SparkSession, keep: tuple[str, ...] = ()) -> int:
    """Delete the tables that were staged in this application, but for the paths in ``keep``; returns how many. Call it when results have been read or written elsewhere."""
    own = _WRITTEN.get(spark.sparkContext.applicationId, [])
    gone = [p for p in own if p not in keep]
    for path in gone:
        drop_path(spark, path)
    own[:] = [p for p in own if p in keep]
    return len(gone)


def shared_value(spark: SparkSession, value):
    """A broadcast that ``release`` takes back from the executors."""
    made = spark.sparkContext.broadcast(value)
    _BROADCASTS.setdefault(spark.sparkContext.applicationId, []).append(made)
    return made


def release(spark: SparkSession) -> None:
    """Take the operators' earlier broadcasts back from the executors; the driver's copy serves a task that still asks for one. Then the executors' heaps shrink to what lives.

    A heap only grows while stages follow each other, and with it at its largest no room is left for the workers of the last one.
    """
    for made in _BROADCASTS.pop(spark.sparkContext.applicationId, []):
        made.unpersist()
    slots = spark.sparkContext.defaultParallelism
    spark.range(0, slots, 1, slots).selectExpr("java_method('java.lang.System', 'gc') AS done").collect()  # a row for each core


#: Rows of an Arrow batch of texts at most: a batch of 10 000 long texts would stand in the executor and in its worker several times over.
BATCH_ROWS = 1024


def map_texts(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """``mapInArrow`` in small batches; a worker gives its freed memory back at the end of every task, since it lives on and serves other stages."""
    conf = df.sparkSession.conf
    if not 0 < int(conf.get("spark.sql.execution.arrow.maxRecordsPerBatch", "10000")) <= BATCH_ROWS:
        conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        give_back()

    return df.mapInArrow(task, schema)


def give_back() -> None:
    """Return freed memory of this process to the system."""
    if hasattr(sys, "_clear_internal_caches"):
        sys._clear_internal_caches()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL(None).malloc_trim(0)


def held_out(doc_id: Column) -> Column:
    """True for rows that must not be learned from: crc32 of the id as text, modulo 4, is 2."""
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def arrow_schema(schema: T.StructType) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


def slices(batches: Iterator[pa.RecordBatch], column: str, max_bytes: int) -> Iterator[pa.RecordBatch]:
    """Cut record batches into pieces of about ``max_bytes`` of text each; one row may exceed that alone."""
    for batch in batches:
        lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_pylist()
        start = held = 0
        for row, n in enumerate(lengths):
            if held and held + n > max_bytes:
                yield batch.slice(start, row - start)
                start, held = row, 0
            held += n
        if len(lengths) > start:
            yield batch.slice(start)


@contextlib.contextmanager
def collector_paused() -> Iterator[None]:
    """No cycle collection while large caches of plain values are in use: it would walk them again and again and find nothing."""
    was = gc.isenabled()
    gc.disable()
    try:
        yield
    finally:
        if was:
            gc.enable()


def in_order(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, text) in partitions that ascend by id, rows without id first and rows of one id as the table holds them; sorted within each partition.

    Spark cuts the ranges from a sample of (id, place of the row), so no list of keys reaches the driver and rows that share an id, or have none, spread over
    as many partitions as they fill.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), F.monotonically_increasing_id().alias("place"))
    tasks = max(1, min(200_000, rows.rdd.getNumPartitions()))
    keys = [F.asc_nulls_first("id"), F.asc("place")]
    return rows.repartitionByRange(tasks, *keys).sortWithinPartitions(*keys).select("id", "text")
