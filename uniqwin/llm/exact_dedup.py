"""Exact deduplication by content sort.

Normalised texts are range-partitioned by sampled splitters, sorted inside the
partitions (Spark's sort spills to disk), and a pass over each sorted partition
compares every text in full with its neighbour: equal neighbours are one run. The order is by
(first characters, two hashes of the text, text, n_points, doc_id), so equal texts lie together, and a group of
copies as large as a third of the table is cut over as many partitions as its size asks
for. Such a group is the last run of one partition and the first of the next: the two edge runs of each
partition, and no other, are put together by the digest of their text, which is made once per run.

Null texts count as empty. Of equal texts, the row with the most code points in the
original stays, then the smallest doc_id, null before all, then any one of fully equal rows. An empty
table gives an empty result; columns other than doc_id and text are ignored, and ``drop_exact`` keeps them, whatever
their names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm.common import doc_texts, fresh, lean, materialise, table

#: The characters that equality ignores: space and \\x09-\\x0D.
BLANK = " \t\n\x0b\x0c\r"

#: Characters of a text that the splitters of the range partition know.
SPLITTER = 24

ROWS = "uid long, run long, doc_id long, n_points long, text_sha256 string"


def normalise(col):
    return F.translate(col, BLANK, "")


def _neighbours(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of a sorted partition with their run of equal neighbours, named by its first row, and the digest of its text."""
    uid = TaskContext.get().partitionId() << 40
    before, digest, run = None, "", uid
    for batch in batches:
        shas, runs = [], []
        for i, text in enumerate(batch.column(0)):
            raw = text.as_buffer()
            if before is None or not raw.equals(before):  # a full comparison of neighbours
                digest, run = hashlib.sha256(raw).hexdigest(), uid + i
            before = raw
            shas.append(digest)
            runs.append(run)
        before = pa.py_buffer(before.to_pybytes()) if before is not None else None  # lets the batch go
        n = batch.num_rows
        yield pa.RecordBatch.from_arrays(
            [pa.array(range(uid, uid + n), pa.int64()), pa.array(runs, pa.int64()), batch.column(2), batch.column(1), pa.array(shas, pa.string())],
            ["uid", "run", "doc_id", "n_points", "text_sha256"],
        )
        uid += n


def content_sorted(docs: DataFrame) -> DataFrame:
    """(uid, run, doc_id, n_points, text_sha256) in content order; uid numbers the rows in that order."""
    keyed = doc_texts(docs).select(normalise(F.col("text")).alias("norm"), (-F.length("text")).cast("long").alias("shorter"), "doc_id")
    # splitters are sampled on the first bytes and hashes of the text, so that long texts don't go to the driver
    content = [F.substring("norm", 1, SPLITTER), F.xxhash64("norm"), F.xxhash64(F.lit(1), "norm")]
    ranged = keyed.repartitionByRange(*content, "shorter", "doc_id").sortWithinPartitions(*content, "norm", "shorter", "doc_id")
    rows = ranged.select(F.col("norm").cast("binary").alias("norm"), (-F.col("shorter")).alias("n_points"), "doc_id")
    return rows.mapInArrow(lean(_neighbours), ROWS)


def run_groups(rows: DataFrame) -> DataFrame:
    """(run, group_size, best) of each run: its group is itself, or all edge runs of equal text."""
    runs = materialise(
        rows.groupBy("run").agg(
            F.count(F.lit(1)).alias("group_size"), F.min(F.struct((-F.col("n_points")).alias("shorter"), "doc_id", "uid")).alias("best"), F.first("text_sha256").alias("text_sha256")
        ),
        "runs",
    )
    part = F.shiftright("run", 40)
    ends = runs.groupBy(part.alias("part")).agg(F.min("run").alias("low"), F.max("run").alias("high"))
    edges = materialise(ends.select(F.explode(F.array_distinct(F.array("low", "high"))).alias("run")).join(runs, "run"), "edge-runs")  # two rows per partition at most
    joined = edges.groupBy("text_sha256").agg(F.count(F.lit(1)).alias("runs"), F.sum("group_size").alias("all_size"), F.min("best").alias("all_best")).filter("runs > 1")
    joined = edges.join(joined, "text_sha256").select("run", "all_size", "all_best")
    return runs.join(joined, "run", "left").select("run", F.coalesce("all_size", "group_size").alias("group_size"), F.coalesce("all_best", "best").alias("best"))


def exact_groups(docs: DataFrame) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256, n_points."""
    rows = materialise(content_sorted(docs), "content-sort")
    groups = materialise(run_groups(rows), "exact-groups")  # a table, so that a skewed join with it can be split
    return rows.join(groups.hint("merge"), "run").select(
        "doc_id", F.col("best.doc_id").alias("keep_id"), "group_size", (F.col("uid") == F.col("best.uid")).alias("kept"), "text_sha256", "n_points"
    )


def drop_exact(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, without all but one of each group of equal texts."""
    stays = exact_groups(docs)
    stays = stays.filter("doc_id = keep_id OR (doc_id IS NULL AND keep_id IS NULL)").groupBy("text_sha256").agg(
        F.max(F.when(F.col("kept"), F.struct("n_points", "doc_id"))).alias("best"), F.count(F.lit(1)).alias("n_same")
    )
    sha, points, id_, n = fresh(docs, "sha", "points", "id", "n")
    stays = materialise(stays.select(F.col("text_sha256").alias(sha), F.col("best.doc_id").alias(id_), F.col("best.n_points").alias(n), "n_same"), "stays")
    text = F.coalesce(F.col("text"), F.lit(""))
    marked = docs.withColumns({sha: F.sha2(normalise(text).cast("binary"), 256), points: F.length(text).cast("long")})
    found = marked.join(stays.drop("n_same").hint("merge"), sha).filter(F.col("doc_id").cast("long").eqNullSafe(F.col(id_)) & (F.col(points) == F.col(n)))
    if stays.filter("n_same > 1").limit(1).count():  # one doc_id has equal texts twice
        found = found.dropDuplicates([sha])
    return found.select(*docs.columns)


def op8_content_sort(spark, sf_dir):
    """Exact groups of the whole documents table."""
    return exact_groups(table(spark, sf_dir, "documents")).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


ORACLE_OP8 = r"""
WITH d AS (
  SELECT doc_id, length(coalesce(text, '')) AS n,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256
  FROM documents)
SELECT doc_id,
       first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY n DESC, doc_id) AS keep_id,
       count(*) OVER (PARTITION BY text_sha256) AS group_size,
       row_number() OVER (PARTITION BY text_sha256 ORDER BY n DESC, doc_id) = 1 AS kept,
       text_sha256
FROM d
"""
