"""Generated sequences: uniform strings, and the three null models of an observed text.

Uniform numbers come from md5 of (seed, sample, position), so that any engine can make the same ones.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def uniform(seed: int, *parts: Column) -> Column:
    """A number in [0, 1) with 32 random bits."""
    text = F.concat_ws(":", F.lit(str(seed)), *(p.cast("string") for p in parts))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))


def synthetic(spark: SparkSession, n: int, sigma: int, seed: int = 0, samples: int = 1) -> DataFrame:
    """``samples`` sequences of n symbols, each of ``sigma`` letters with equal chances."""
    base = spark.range(samples).select(F.col("id").alias("seq_id"), F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("p"))
    letter = F.char(F.lit(97) + F.floor(uniform(seed, F.col("seq_id"), F.col("p")) * sigma).cast("int"))
    return base.select("seq_id", "p", letter.alias("c")).groupBy("seq_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("p", "c"))), lambda x: x["c"]), "").alias("text"))


NULL_KINDS = ("uniform", "frequencies", "chain")


def null_strings(seqs: DataFrame, kind: str, samples: int, seed: int = 0) -> DataFrame:
    """(seq_id, sample, text): random strings as long as each sequence and with its symbols.

    uniform: equal chances; frequencies: the observed ones; chain: the first symbol by
    frequency, each next one by what follows it in the sequence.
    """
    if kind not in NULL_KINDS:
        raise ValueError(kind)
    drawn = seqs.select("seq_id", "text", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))).alias("sample"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = [null_string(t or "", kind, (seed, s or 0, k)) for s, t, k in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2).cast(pa.int64()), pa.array(out, pa.string())], ["seq_id", "sample", "text"])

    return drawn.repartition("seq_id", "sample").mapInArrow(run, "seq_id long, sample long, text string")


def null_string(text: str, kind: str, seed: tuple) -> str:
    if not text:
        return ""
    rng = np.random.default_rng(list(seed))
    letters, code = np.unique(list(text), return_inverse=True)
    n, k = len(code), len(letters)
    share = np.bincount(code, minlength=k) / n
    if kind == "uniform":
        drawn = rng.integers(0, k, n)
    elif kind == "frequencies":
        drawn = rng.choice(k, n, p=share)
    else:
        pairs = np.zeros((k, k))
        np.add.at(pairs, (code[:-1], code[1:]), 1)
        lost = pairs.sum(axis=1) == 0
        pairs[lost] = share  # a symbol that only ends the text
        steps = np.cumsum(pairs / pairs.sum(axis=1, keepdims=True), axis=1)
        u = rng.random(n)
        drawn = np.empty(n, dtype=np.int64)
        drawn[0] = rng.choice(k, p=share)
        for i in range(1, n):
            drawn[i] = min(np.searchsorted(steps[drawn[i - 1]], u[i], side="right"), k - 1)
    return "".join(letters[drawn])
