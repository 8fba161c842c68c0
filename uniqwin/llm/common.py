"""Shared plumbing of the training-data operators: tables, shared folders, numbered rows."""

from __future__ import annotations

import atexit
import ctypes
import gc
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def doc_texts(docs: DataFrame) -> DataFrame:
    """(doc_id, text) of a documents table; null texts become empty, other columns go."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def fresh(docs: DataFrame, *names: str) -> list[str]:
    """Column names that ``docs`` doesn't have, one for each of ``names``."""
    taken = {c.lower() for c in docs.columns}
    prefix = "_"
    while any(f"{prefix}{name}" in taken for name in names):
        prefix += "_"
    return [f"{prefix}{name}" for name in names]


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a folder of the warehouse, which they share too, where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_uniqwin"
    return base.rstrip("/")


Batches = Iterator[pa.RecordBatch]


def lean(run: Callable[[Batches], Batches], done: Callable[[], None] = lambda: None) -> Callable[[Batches], Batches]:
    """``run``, and after its partition the worker, which Spark keeps, gives its free memory back; ``done`` empties its tables."""

    def wrapped(batches: Batches) -> Batches:
        yield from run(batches)
        done()
        gc.collect()
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
        if trim:
            trim(0)

    return wrapped


def _remove(spark: SparkSession, path: str) -> None:
    try:
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # noqa: BLE001  the session may have ended first; the folder is scratch space
        pass


def materialise(df: DataFrame, name: str, free: bool = False) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors.

    Tables stay until ``discard`` or the end of the session's process, as lazily evaluated results read them. With
    ``free``, the driver collects its garbage, upon which Spark deletes the shuffle files that
    made the table; else they stay until the driver happens to do so.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/uniqwin/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    atexit.register(_remove, spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    out.__dict__["_scratch"] = path
    if free:
        del df
        gc.collect()
        spark.sparkContext._jvm.System.gc()
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables of ``materialise`` that no later step reads; other tables stay."""
    for df in tables:
        path = df.__dict__.get("_scratch")
        if path:
            _remove(df.sparkSession, path)


def numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """``docs`` and a column of it that names its rows in order of doc_id: doc_id itself, or if some are null or repeated a number.

    Null doc_ids come last. Numbered rows are written as a table, so that the numbers hold.
    """
    id_ = F.col("doc_id").cast("long")
    ids = docs.groupBy(id_.alias("doc_id")).agg(F.count(F.lit(1)).alias("n"))
    if not ids.filter("doc_id IS NULL OR n > 1").limit(1).count():
        return docs, "doc_id"
    (row,) = fresh(docs, "row")
    order = [id_.asc_nulls_last(), F.xxhash64(F.col("text"))]
    return materialise(docs.repartitionByRange(*order).sortWithinPartitions(*order).withColumn(row, F.monotonically_increasing_id()), "numbered"), row
