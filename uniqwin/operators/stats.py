"""Measures over answers, kernels and depths; all of them grouped aggregates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uniqwin.operators import windows as W


def length_histogram(answers: DataFrame) -> DataFrame:
    """(seq_id, len, positions) of leftmost answers."""
    return answers.groupBy("seq_id", "len").agg(F.count(F.lit(1)).alias("positions"))


def run_histogram(runs: DataFrame) -> DataFrame:
    """The same from runs: a stretched run has one position of each of its lengths."""
    by = F.when(F.col("kind") == "kernel", F.array(F.struct((F.col("stop") - F.col("start") + 1).alias("len"), (F.col("to_pos") - F.col("from_pos") + 1).alias("k"))))
    low = F.when(F.col("kind") == "right", F.col("from_pos") - F.col("start") + 1).otherwise(F.col("stop") - F.col("to_pos") + 1)
    high = F.when(F.col("kind") == "right", F.col("to_pos") - F.col("start") + 1).otherwise(F.col("stop") - F.col("from_pos") + 1)
    cells = F.coalesce(by, F.transform(F.sequence(low, high), lambda x: F.struct(x.alias("len"), F.lit(1).cast("long").alias("k"))))
    return runs.select("seq_id", F.explode(cells).alias("c")).groupBy("seq_id", F.col("c.len").alias("len")).agg(F.sum("c.k").alias("positions"))


def depth_stats(depths: DataFrame) -> DataFrame:
    """(seq_id, h_max, h_mean, h_less_one_max, h_mean_covered): depth over all positions, depth minus one, and over covered positions."""
    return depths.groupBy("seq_id").agg(
        F.max("depth").alias("h_max"),
        F.round(F.avg("depth"), 6).alias("h_mean"),
        (F.max("depth") - 1).alias("h_less_one_max"),
        F.round(F.avg(F.when(F.col("depth") > 0, F.col("depth"))), 6).alias("h_mean_covered"),
    )


def sequence_stats(seqs: DataFrame) -> DataFrame:
    """(seq_id, n, alphabet, n_words): length, distinct symbols, words between spaces."""
    text = F.col("text")
    return seqs.select(
        "seq_id", F.length(text).cast("long").alias("n"), F.size(F.array_distinct(F.filter(F.split(text, ""), lambda c: c != ""))).cast("long").alias("alphabet"),
        F.size(F.filter(F.split(text, " "), lambda w: w != "")).cast("long").alias("n_words"),
    )


def classify(answers: DataFrame, kernels: DataFrame, forward: DataFrame, backward: DataFrame) -> DataFrame:
    """The answers with flags: is it a kernel, its start's forward window, its stop's backward window."""
    flag = lambda df, name: df.select("seq_id", "start", "stop", F.lit(True).alias(name))
    out = answers
    for df, name in ((kernels, "is_kernel"), (forward, "is_forward"), (backward, "is_backward")):
        out = out.join(flag(df, name), ["seq_id", "start", "stop"], "left").withColumn(name, F.coalesce(name, F.lit(False)))
    return out


def coverage(seqs: DataFrame) -> DataFrame:
    """(seq_id, n, no_forward, no_backward, uncovered, forward_is_answer, backward_is_answer, kernel_answer, several): counts of positions."""
    answers = W.answers(seqs, "all")
    per = answers.groupBy("seq_id", "pos").agg(F.min("len").alias("len"), F.count(F.lit(1)).alias("k"), F.max((F.col("kind") == "kernel").cast("int")).alias("kernel"))
    forward = W.forward_windows(seqs).select("seq_id", F.col("start").alias("pos"), F.col("len").alias("f"))
    backward = W.backward_windows(seqs).select("seq_id", F.col("stop").alias("pos"), F.col("len").alias("b"))
    joined = per.join(forward, ["seq_id", "pos"], "left").join(backward, ["seq_id", "pos"], "left").join(W.depth(seqs), ["seq_id", "pos"])
    count = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return joined.groupBy("seq_id").agg(
        F.count(F.lit(1)).alias("n"), count(F.col("f").isNull()).alias("no_forward"), count(F.col("b").isNull()).alias("no_backward"), count(F.col("depth") == 0).alias("uncovered"),
        count(F.col("f") == F.col("len")).alias("forward_is_answer"), count(F.col("b") == F.col("len")).alias("backward_is_answer"), count(F.col("kernel") == 1).alias("kernel_answer"), count(F.col("k") > 1).alias("several"),
    )


def global_minimal(kernels: DataFrame) -> DataFrame:
    """The shortest kernels of each sequence."""
    return kernels.withColumn("r", F.rank().over(Window.partitionBy("seq_id").orderBy("len"))).filter("r = 1").drop("r")


def word_span(answers: DataFrame, words: DataFrame) -> DataFrame:
    """``answers`` with n_words: words of which the window has at least one character.

    Two as-of lookups: the first word that stops at or after the start, the last that starts at or before
    the stop. They run as one sorted pass per sequence over answers and words together.
    """
    first = _as_of(answers, words, "start", "stop", after=True)
    last = _as_of(answers, words, "stop", "start", after=False)
    keys = ["seq_id", "pos", "start", "stop"]
    both = first.withColumnRenamed("word_no", "w1").join(last.withColumnRenamed("word_no", "w2"), keys)
    return answers.join(both, keys).select(*answers.columns, F.greatest(F.coalesce(F.col("w2") - F.col("w1") + 1, F.lit(0)), F.lit(0)).cast("long").alias("n_words"))


def _as_of(answers: DataFrame, words: DataFrame, at: str, edge: str, after: bool) -> DataFrame:
    a = answers.select("seq_id", F.col(at).alias("t"), F.lit(None).cast("long").alias("word_no"), F.struct("pos", "start", "stop").alias("a"))
    w = words.select("seq_id", F.col(edge).alias("t"), "word_no", F.lit(None).cast("struct<pos:bigint,start:bigint,stop:bigint>").alias("a"))
    order = [F.col("t").desc() if after else F.col("t"), F.col("a").isNotNull()]
    along = Window.partitionBy("seq_id").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    found = a.unionByName(w).withColumn("word_no", F.last("word_no", ignorenulls=True).over(along)).filter("a IS NOT NULL")
    return found.select("seq_id", "a.pos", "a.start", "a.stop", "word_no").distinct()
