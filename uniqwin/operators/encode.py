"""From tables to sequences: text as it is, normalised text, words, ordered rows, concatenations."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def normalise(text: Column, keep: str = "") -> Column:
    """Lower case; everything but letters (and the characters of ``keep``) to single spaces; trimmed."""
    return F.trim(F.regexp_replace(F.lower(text), rf"[^\p{{L}}{keep}]+", " "))


def from_texts(df: DataFrame, key: str, text: str = "text") -> DataFrame:
    """One sequence per row; null texts are empty sequences."""
    return df.select(F.col(key).cast("long").alias("seq_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))


def from_rows(df: DataFrame, key: Column | None, order: list[str], symbol: Column) -> DataFrame:
    """One sequence per key from ordered rows, each of which is one symbol (a string of one character).

    The rows of a key are collected into one text, so this is for keys with histories that fit a
    row; ``plans.blocks.from_rows`` lays out one long sequence.
    """
    keyed = df.select((F.lit(0) if key is None else key).cast("long").alias("seq_id"), F.struct(*order).alias("o"), symbol.alias("s"))
    joined = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("o", "s"))), lambda x: x["s"]), "")
    return keyed.groupBy("seq_id").agg(joined.alias("text"))


def letters(column: Column, values: list) -> Column:
    """A letter for each of a fixed list of values: A, B, ...; other values become ~."""
    out = F.lit("~")
    for i, v in reversed(list(enumerate(values))):
        out = F.when(column == v, F.lit(chr(65 + i))).otherwise(out)
    return out


def words(seqs: DataFrame) -> DataFrame:
    """(seq_id, word_no, word, start, stop): words between spaces with the character positions they take."""
    parts = seqs.select("seq_id", F.posexplode(F.split("text", " ")).alias("word_no", "word"))
    along = Window.partitionBy("seq_id").orderBy("word_no").rowsBetween(Window.unboundedPreceding, 0)
    stop = F.sum(F.length("word") + 1).over(along) - 1
    placed = parts.withColumn("stop", stop).withColumn("start", F.col("stop") - F.length("word") + 1)
    return placed.filter("word <> ''").select("seq_id", F.col("word_no").cast("long").alias("word_no"), "word", F.col("start").cast("long").alias("start"), F.col("stop").cast("long").alias("stop"))


def word_codes(seqs: DataFrame) -> DataFrame:
    """Word-level sequences: (seq_id, syms array<int>). A word's code is its rank among the distinct words of its sequence."""
    coded = words(seqs).withColumn("code", F.dense_rank().over(Window.partitionBy("seq_id").orderBy("word")).cast("int"))
    return coded.groupBy("seq_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("word_no", "code"))), lambda x: x["code"]).alias("syms"))
