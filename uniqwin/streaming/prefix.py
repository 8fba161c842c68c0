"""Per-key append-only sequences: the answer at the newest position, kept by a suffix automaton in the state store.

At the last position of a prefix the answer is the backward window, whose length is the
automaton's link length plus one. A later symbol can only end uniqueness, so rows carry the length
of the prefix they hold for, and answers for good come from the closed sequence.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from uniqwin.functions.automaton import Automaton
from uniqwin.scratch import shared_dir

#: Symbols of one key after which its sequence is sealed and a new one begins.
MOST_SYMBOLS = 1_000_000

OUT = "seq_id long, sealed long, event_id long, pos long, start long, stop long, len long, late long"
STATE = "automaton binary, n long, last long, sealed long, late long"


def newest_answers(events: DataFrame, most_symbols: int = MOST_SYMBOLS) -> DataFrame:
    """``events``: (seq_id, ts, event_id, symbol), of which seq_id is the key and symbol a string of one character.

    Rows of a micro-batch are appended in order of (ts, event_id). Rows older than what their key has
    already are late: they are dropped and counted in the rows that follow.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.exists:
            raw, n, last, sealed, late = state.get
            automaton = pickle.loads(raw)
        else:
            automaton, n, last, sealed, late = Automaton(), 0, -(1 << 62), 0, 0
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        out = []
        for at, event_id, symbol in zip(rows["ts"].astype("int64"), rows["event_id"], rows["symbol"], strict=True):
            if at < last:
                late += 1
                continue
            if n >= most_symbols:
                automaton, n, sealed = Automaton(), 0, sealed + 1
            size = automaton.append(ord(symbol))
            n, last = n + 1, at
            out.append((key[0], sealed, event_id, n, n - size + 1, n, size, late))
        state.update((pickle.dumps(automaton), n, int(last), sealed, late))
        yield pd.DataFrame(out, columns=[c.split()[0] for c in OUT.split(", ")])

    return events.groupBy("seq_id").applyInPandasWithState(step, OUT, STATE, "append", GroupStateTimeout.NoTimeout)


def event_stream(spark: SparkSession, folder: str, name: str = "events.parquet") -> DataFrame:
    """The events table of a folder as a file stream; ``ts`` as a timestamp with time zone, which watermarks need."""
    schema = spark.read.parquet(f"{folder}/{name}").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", name).parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Without repeats of an event_id that come within the watermark's delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "n")


def sliding(events: DataFrame, size: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.groupBy(F.window("ts", size, slide).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "n")


def sessions(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Sequences per user and session, for the batch kernels once a session is closed."""
    letters = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("ts", "event_id", F.upper(F.substring("event_type", 1, 1)).alias("c")))), lambda x: x["c"]), "")
    grouped = events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(letters.alias("text"))
    return grouped.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("session_start"), "text")


def answer_points(points: DataFrame, store: DataFrame) -> DataFrame:
    """Stream of (seq_id, pos) joined with a static answer store."""
    from uniqwin.sources.store import lookup_join

    return lookup_join(points, store)


def run_to_end(stream: DataFrame, mode: str, name: str) -> DataFrame:
    """Process what is there (availableNow) and read what came out: the last state in complete mode, else all rows.

    A batch overwrites its own folder, so that one that is tried again leaves its rows once.
    """
    import uuid

    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/uniqwin/stream-{name}-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/{'last' if mode == 'complete' else number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).option("recursiveFileLookup", True).parquet(f"{base}/out")


def incremental_concordance(stream: DataFrame, keywords: list[str], path: str) -> DataFrame:
    """Add the keyword contexts of every batch of new sequences (seq_id, text) to ``path``, a folder for each batch; only new sequences are answered."""
    from uniqwin.operators.apps import concordance

    def put(batch: DataFrame, number: int) -> None:
        concordance(batch, keywords).write.mode("overwrite").parquet(f"{path}/out/{number}")

    query = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.option("recursiveFileLookup", True).parquet(f"{path}/out")
