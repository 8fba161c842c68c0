"""The answer store: runs of leftmost answers as parquet, and lookups in it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BUCKETS = 64


def write(runs: DataFrame, path: str, buckets: int = BUCKETS) -> None:
    """Partitioned by a bucket of seq_id and sorted by position, so that a lookup reads few row groups."""
    placed = runs.withColumn("bucket", F.pmod(F.col("seq_id"), F.lit(buckets)).cast("int"))
    placed.repartition("bucket").sortWithinPartitions("bucket", "seq_id", "from_pos").write.mode("overwrite").partitionBy("bucket").parquet(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def lookup_join(queries: DataFrame, store: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """The runs that hold the asked positions, as answers; ``queries`` may be a stream."""
    asked = queries.select(F.col("seq_id").cast("long").alias("seq_id"), F.col("pos").cast("long").alias("pos"))
    on = ["seq_id"]
    if "bucket" in store.columns:
        asked, on = asked.withColumn("bucket", F.pmod(F.col("seq_id"), F.lit(buckets)).cast("int")), ["bucket", "seq_id"]
    found = asked.join(store, on).filter("from_pos <= pos AND pos <= to_pos")
    start = F.when(F.col("kind") == "left", F.col("pos")).otherwise(F.col("start"))
    stop = F.when(F.col("kind") == "right", F.col("pos")).otherwise(F.col("stop"))
    return found.select("seq_id", "pos", start.alias("start"), stop.alias("stop"), (stop - start + 1).alias("len"), "kind")


def lookup(store: DataFrame, queries: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """(seq_id, pos, start, stop, len, kind) of the asked positions; positions outside of the sequences have no row."""
    return lookup_join(queries.select("seq_id", "pos").distinct(), store, buckets)


def lookup_one(store: DataFrame, seq_id: int, pos: int, buckets: int = BUCKETS) -> DataFrame:
    """One position: the filters reach the scan as a partition and as ranges of row groups."""
    near = store.filter((F.col("bucket") == seq_id % buckets) & (F.col("seq_id") == seq_id) & (F.col("from_pos") <= pos) & (F.col("to_pos") >= pos))
    return lookup(near, near.sparkSession.createDataFrame([(seq_id, pos)], "seq_id long, pos long"), buckets)
