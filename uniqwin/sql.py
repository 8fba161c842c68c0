"""SQL surface: functions for spark.sql, registered by ``register(spark)``.

answer_at(text, pos): struct of the leftmost answer. unique_windows(text), kernel_windows(text),
answer_windows(text, max_occ): table functions for lateral joins. max_depth(start, stop): an
aggregate over windows.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uniqwin.functions import matches, sequences


def _solve(text: str | None, max_occ: int = 1):
    batch = sequences.of([text])
    stops = matches.forward_stops(batch, max_occ)
    first = matches.kernel_starts(batch, stops)
    return batch, stops, first, stops[first]


class UniqueWindows:
    """The forward window of each start that has one."""

    def eval(self, text: str):
        _, stops, _, _ = _solve(text)
        for i, s in enumerate(stops):
            if s != matches.NONE:
                yield i + 1, int(s) + 1


class KernelWindows:
    def eval(self, text: str):
        _, _, first, last = _solve(text)
        for a, b in zip(first, last, strict=True):
            yield int(a) + 1, int(b) + 1


class AnswerWindows:
    """The leftmost answer of each position among windows of at most ``max_occ`` occurrences."""

    def eval(self, text: str, max_occ: int):
        batch, _, first, last = _solve(text, max_occ)
        start, stop, _ = matches.Answers.of(batch, first, last).leftmost()
        for p in range(batch.n):
            yield p + 1, int(start[p]) + 1, int(stop[p]) + 1


def _answer_at(text: pd.Series, pos: pd.Series) -> pd.DataFrame:
    out = []
    for t, p in zip(text, pos, strict=True):
        batch, _, first, last = _solve(t)
        if p is None or not 1 <= p <= batch.n:
            out.append((None, None))
        else:
            start, stop, _ = matches.Answers.of(batch, first, last).leftmost()
            out.append((int(start[p - 1]) + 1, int(stop[p - 1]) + 1))
    return pd.DataFrame(out, columns=["start", "stop"]).astype("Int64")


def _max_depth(start: pd.Series, stop: pd.Series) -> int:
    """Most windows that cover one position."""
    if not len(start):
        return 0
    steps = pd.concat([pd.Series(1, index=start), pd.Series(-1, index=stop + 1)]).groupby(level=0).sum().sort_index()
    return int(steps.cumsum().max())


def register(spark: SparkSession) -> None:
    spark.udtf.register("unique_windows", F.udtf(UniqueWindows, returnType="start bigint, stop bigint"))
    spark.udtf.register("kernel_windows", F.udtf(KernelWindows, returnType="start bigint, stop bigint"))
    spark.udtf.register("answer_windows", F.udtf(AnswerWindows, returnType="pos bigint, start bigint, stop bigint"))
    spark.udf.register("answer_at", F.pandas_udf(_answer_at, "start bigint, stop bigint"))
    spark.udf.register("max_depth", max_depth_udaf())


def max_depth_udaf():
    from pyspark.sql.pandas.functions import PandasUDFType

    return F.pandas_udf(_max_depth, "bigint", PandasUDFType.GROUPED_AGG)


def lateral_kernels(seqs: DataFrame) -> DataFrame:
    """Kernels through SQL: (seq_id, start, stop)."""
    spark = seqs.sparkSession
    register(spark)
    seqs.createOrReplaceTempView("uniqwin_sequences")
    return spark.sql("SELECT s.seq_id, k.start, k.stop FROM uniqwin_sequences s, LATERAL kernel_windows(s.text) k")
