"""The definitions as plain DataFrame queries: all windows of a sequence, counted by content.

The number of windows grows with the square of a sequence's length, so sequences longer than
``LONGEST`` are refused. This is the brute-force baseline, and the check on the other engines.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

LONGEST = 2_000


def all_windows(seqs: DataFrame) -> DataFrame:
    """(seq_id, start, len, content, n): every window with the number of its occurrences."""
    guarded = seqs.select("seq_id", F.when(F.coalesce(F.length("text"), F.lit(0)) <= LONGEST, F.col("text")).otherwise(F.raise_error(F.lit(f"the native engine takes sequences of up to {LONGEST} symbols"))).alias("text")).filter("text <> ''")
    starts = guarded.select("seq_id", "text", F.explode(F.sequence(F.lit(1), F.length("text"))).alias("start"))
    windows = starts.select("seq_id", "start", F.explode(F.sequence(F.lit(1), F.length("text") - F.col("start") + 1)).alias("len"), "text")
    content = windows.select("seq_id", F.col("start").cast("long").alias("start"), F.col("len").cast("long").alias("len"), F.col("text").substr(F.col("start"), F.col("len")).alias("content"))
    return content.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("seq_id", "content")))


def native_forward(seqs: DataFrame, max_occ: int = 1) -> DataFrame:
    rare = all_windows(seqs).filter(F.col("n") <= max_occ).groupBy("seq_id", "start").agg(F.min("len").alias("len"))
    return rare.select("seq_id", "start", (F.col("start") + F.col("len") - 1).alias("stop"), "len")


def native_kernels(seqs: DataFrame, max_occ: int = 1) -> DataFrame:
    following = F.lead("stop").over(Window.partitionBy("seq_id").orderBy("start"))
    return native_forward(seqs, max_occ).withColumn("following", following).filter("following IS NULL OR following > stop").drop("following")


def brute_answers(seqs: DataFrame, max_occ: int = 1) -> DataFrame:
    """All shortest rare windows around every position: (seq_id, pos, start, stop, len)."""
    forward = native_forward(seqs, max_occ)
    n = seqs.select("seq_id", F.length("text").alias("n"))
    reach = forward.join(n, "seq_id").select("seq_id", F.explode(F.sequence("start", F.col("n").cast("long"))).alias("pos"), "start", F.col("stop").alias("fwd"))
    sized = reach.withColumn("stop", F.greatest("fwd", "pos")).withColumn("len", F.col("stop") - F.col("start") + 1)
    least = F.min("len").over(Window.partitionBy("seq_id", "pos"))
    return sized.withColumn("least", least).filter("len = least").select("seq_id", "pos", "start", "stop", "len")


def count_windows(seqs: DataFrame, windows: DataFrame) -> DataFrame:
    """(seq_id, start, stop, n): how often the content of each given window occurs in its sequence, overlaps included."""
    text = windows.select("seq_id", "start", "stop").distinct().join(seqs.select("seq_id", "text"), "seq_id")
    content = F.col("text").substr(F.col("start").cast("int"), (F.col("stop") - F.col("start") + 1).cast("int"))
    size = F.length("content")
    found = F.size(F.filter(F.sequence(F.lit(1), F.length("text") - size + 1), lambda p: F.col("text").substr(p, size) == F.col("content")))
    return text.withColumn("content", content).select("seq_id", "start", "stop", found.cast("long").alias("n"))


def is_unique(seqs: DataFrame, windows: DataFrame) -> DataFrame:
    return count_windows(seqs, windows).withColumn("unique", F.col("n") == 1)


def is_kernel(seqs: DataFrame, windows: DataFrame) -> DataFrame:
    """(seq_id, start, stop, kernel): unique, while the windows one symbol shorter on either side repeat."""
    smaller = windows.filter("stop > start").select("seq_id", F.explode(F.array(F.struct((F.col("start") + 1).alias("start"), "stop"), F.struct("start", (F.col("stop") - 1).alias("stop")))).alias("w"), "start", "stop")
    inside = is_unique(seqs, smaller.select("seq_id", "w.start", "w.stop")).withColumnsRenamed({"start": "s", "stop": "e"})
    any_inside = smaller.select("seq_id", "start", "stop", F.col("w.start").alias("s"), F.col("w.stop").alias("e")).join(inside, ["seq_id", "s", "e"]).groupBy("seq_id", "start", "stop").agg(F.max("unique").alias("inner"))
    return is_unique(seqs, windows).join(any_inside, ["seq_id", "start", "stop"], "left").select("seq_id", "start", "stop", (F.col("unique") & ~F.coalesce("inner", F.lit(False))).alias("kernel"))
