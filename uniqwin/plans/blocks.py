"""Layout of long sequences in blocks: (seq_id, block_id, first_pos, n_total, text).

Positions come from a range sort and the sums of its partitions, so that no window ever
runs over all rows in one task; the sums are one row per partition.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from uniqwin.scratch import materialise

ROW_BITS = 33  # of monotonically_increasing_id, below the partition number


def running(df: DataFrame, order: list[str], weight: str) -> DataFrame:
    """``df`` with ``before``: the sum of ``weight`` over all rows earlier in ``order`` (which must be total)."""
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    rows = materialise(ranged, "ranged").withColumn("_part", F.shiftright("_at", ROW_BITS))
    sums = rows.groupBy("_part").agg(F.sum(weight).alias("_sum"))  # one row per partition
    ahead = F.coalesce(F.sum("_sum").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = sums.select("_part", ahead.alias("_ahead"))
    inside = Window.partitionBy("_part").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("_own", F.coalesce(F.sum(weight).over(inside), F.lit(0)))
    return placed.join(F.broadcast(offsets), "_part").withColumn("before", (F.col("_ahead") + F.col("_own")).cast("long")).drop("_at", "_part", "_ahead", "_own")


def from_rows(df: DataFrame, order: list[str], symbol: Column, block_symbols: int = 65_536, seq_id: int = 0) -> DataFrame:
    """One sequence of all rows of ``df`` in ``order``; ``symbol`` is a string of one character per row."""
    rows = running(df.select(*order, symbol.alias("_s"), F.lit(1).alias("_w")), order, "_w")
    n = df.count()
    block = F.floor(F.col("before") / block_symbols).cast("long")
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("before", "_s"))), lambda x: x["_s"]), "")
    return _named(rows.groupBy(block.alias("block_id")).agg(text.alias("text")).withColumn("seq_id", F.lit(seq_id).cast("long")).withColumn("n_total", F.lit(n).cast("long")), block_symbols)


def from_texts(df: DataFrame, sequence: Column, order: str, text: Column, block_symbols: int = 65_536, joiner: str = " ") -> DataFrame:
    """One sequence per value of ``sequence`` (a long): its rows' texts in ``order``, joined. Empty texts are left out."""
    docs = df.select(sequence.cast("long").alias("seq_id"), F.col(order).alias("_o"), text.alias("_t")).filter("_t <> ''")
    placed = running(docs.withColumn("_n", F.length("_t") + len(joiner)), ["seq_id", "_o", "_t"], "_n")
    ends = placed.groupBy("seq_id").agg(F.min("before").alias("_zero"), (F.max(F.col("before") + F.col("_n")) - F.min("before") - len(joiner)).alias("n_total"))
    placed = placed.join(ends, "seq_id").withColumn("_from", F.col("before") - F.col("_zero"))
    closed = placed.withColumn("_t", F.when(F.col("_from") + F.col("_n") > F.col("n_total"), F.col("_t")).otherwise(F.concat("_t", F.lit(joiner))))
    spans = F.sequence(F.floor(F.col("_from") / block_symbols), F.floor((F.col("_from") + F.length("_t") - 1) / block_symbols))
    pieces = closed.select("seq_id", "n_total", "_from", "_t", F.explode(spans).alias("block_id"))
    low = F.greatest(F.col("block_id") * block_symbols, F.col("_from"))
    high = F.least((F.col("block_id") + 1) * block_symbols, F.col("_from") + F.length("_t"))
    cut = pieces.select("seq_id", "n_total", "block_id", low.alias("_low"), F.col("_t").substr((low - F.col("_from") + 1).cast("int"), (high - low).cast("int")).alias("_p"))
    whole = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("_low", "_p"))), lambda x: x["_p"]), "")
    return _named(cut.groupBy("seq_id", "n_total", "block_id").agg(whole.alias("text")), block_symbols)


def _named(df: DataFrame, block_symbols: int) -> DataFrame:
    first = (F.col("block_id") * block_symbols + 1).cast("long")
    return df.select("seq_id", F.col("block_id").cast("long").alias("block_id"), first.alias("first_pos"), F.col("n_total").cast("long").alias("n_total"), "text")


def with_halo(blocks: DataFrame, size: int) -> DataFrame:
    """``blocks`` with ``halo``: the next ``size`` symbols, which the next block has (a block is no shorter than a halo, but for the last)."""
    heads = blocks.select("seq_id", (F.col("block_id") - 1).alias("block_id"), F.col("text").substr(1, size).alias("halo"))
    return blocks.join(heads, ["seq_id", "block_id"], "left").withColumn("halo", F.coalesce("halo", F.lit("")))
