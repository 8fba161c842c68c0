"""Measures of long sequences by the engine that fits: one task per sequence up to ``row_symbols``, the distributed plan beyond."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin import model
from uniqwin.operators import stats
from uniqwin.operators import windows as W
from uniqwin.plans import distributed
from uniqwin.scratch import materialise


def gathered(blocks: DataFrame) -> DataFrame:
    """(seq_id, text): the blocks of each sequence joined, for sequences that fit a task."""
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("block_id", "text"))), lambda x: x["text"]), "")
    return blocks.groupBy("seq_id").agg(text.alias("text"))


def split(blocks: DataFrame, limit: int = model.DEFAULT.row_symbols) -> tuple[DataFrame, DataFrame | None]:
    """(sequences of up to ``limit`` symbols, blocks of the longer ones or None)."""
    return parted(materialise(blocks, "blocks"), limit)


def parted(kept: DataFrame, limit: int = model.DEFAULT.row_symbols) -> tuple[DataFrame, DataFrame | None]:
    """``split`` of blocks that are a table already."""
    large = kept.filter(F.col("n_total") > limit)
    return gathered(kept.filter(F.col("n_total") <= limit)), large if large.limit(1).count() else None


def length_histogram(blocks: DataFrame, block_symbols: int, limit: int = model.DEFAULT.row_symbols) -> DataFrame:
    """(seq_id, len, positions) of the leftmost answers."""
    small, large = split(blocks, limit)
    out = stats.run_histogram(W.runs(small))
    if large is not None:
        kernels = distributed.kernels(distributed.forward_windows(large), block_symbols)
        out = out.unionByName(stats.length_histogram(distributed.answers(kernels, large, block_symbols)).select(*out.columns))
    return out


def depth_stats(blocks: DataFrame, block_symbols: int, limit: int = model.DEFAULT.row_symbols) -> DataFrame:
    """(seq_id, h_max, h_mean, h_less_one_max, h_mean_covered)."""
    small, large = split(blocks, limit)
    out = W.depth_stats(small)
    if large is not None:
        kernels = distributed.kernels(distributed.forward_windows(large), block_symbols)
        out = out.unionByName(stats.depth_stats(distributed.depth(kernels, large, block_symbols)).select(*out.columns))
    return out


def word_contexts(kept: DataFrame, keywords: list[str], block_symbols: int, limit: int = model.DEFAULT.row_symbols) -> DataFrame:
    """(seq_id, pos, word, start, stop, len, n_words) of the keywords in blocks that are a table already."""
    small, large = parted(kept, limit)
    out = W.word_contexts(small, keywords).drop("snippet")
    return out if large is None else out.unionByName(distributed.word_contexts(large, keywords, block_symbols))
