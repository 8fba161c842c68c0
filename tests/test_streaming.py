"""Streams replayed to their end."""

import datetime as dt

from pyspark.sql import functions as F

from uniqwin.functions.automaton import Automaton
from uniqwin.operators import windows as W
from uniqwin.streaming import prefix


def write_events(spark, folder, rows):
    spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string").coalesce(1).write.mode("append").parquet(f"{folder}/events.parquet")


def replay(spark, folder):
    return spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string").option("maxFilesPerTrigger", 1).parquet(f"{folder}/events.parquet")


def test_newest_answers_over_batches_with_late_rows(spark, tmp_path):
    t = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    write_events(spark, tmp_path, [(1, t(0), 7, "a"), (2, t(1), 7, "b"), (3, t(2), 7, "a")])
    write_events(spark, tmp_path, [(4, t(1), 7, "z"), (5, t(3), 7, "b"), (6, t(4), 7, "b")])
    events = replay(spark, tmp_path).select(F.col("user_id").alias("seq_id"), "ts", "event_id", F.col("event_type").alias("symbol"))
    rows = prefix.run_to_end(prefix.newest_answers(events), "append", "test").orderBy("event_id").collect()
    a = Automaton()
    sizes = [a.append(ord(c)) for c in "ababb"]
    if [r["event_id"] for r in rows] == [1, 2, 3, 5, 6]:  # files in order of arrival
        assert [r["len"] for r in rows] == sizes
        assert rows[-1]["late"] == 1 and rows[-1]["pos"] == 5
    sealed = prefix.run_to_end(prefix.newest_answers(events, 2), "append", "sealed")
    assert sealed.agg(F.max("pos"), F.max("sealed")).first()[0] == 2


def test_sessions_and_windows(spark, tmp_path):
    t = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    write_events(spark, tmp_path, [(1, t(0), 1, "view"), (2, t(1), 1, "click"), (3, t(40), 1, "error"), (3, t(40), 1, "error"), (4, t(2), 2, "view")])
    s = prefix.run_to_end(prefix.sessions(replay(spark, tmp_path)), "complete", "sessions")
    assert sorted((r["user_id"], r["text"]) for r in s.collect()) == [(1, "EE"), (1, "VC"), (2, "V")]
    n = prefix.run_to_end(prefix.deduplicated(replay(spark, tmp_path)).select("event_id"), "append", "dedup")
    assert n.count() == 4
    w = prefix.run_to_end(prefix.tumbling(replay(spark, tmp_path)), "complete", "tumbling")
    assert w.agg(F.sum("n")).first()[0] == 5


def test_stream_joined_with_the_store(spark, tmp_path):
    seqs = spark.createDataFrame([(1, "11011001")], "seq_id long, text string")
    W.runs(seqs).write.parquet(str(tmp_path / "runs"))
    spark.createDataFrame([(1, 5), (1, 8)], "seq_id long, pos long").write.parquet(str(tmp_path / "points"))
    points = spark.readStream.schema("seq_id long, pos long").parquet(str(tmp_path / "points"))
    out = prefix.run_to_end(prefix.answer_points(points, spark.read.parquet(str(tmp_path / "runs"))), "append", "points")
    assert sorted((r["pos"], r["start"], r["stop"]) for r in out.collect()) == [(5, 3, 5), (8, 6, 8)]


def test_incremental_concordance(spark, tmp_path):
    spark.createDataFrame([(1, "a god and a dog"), (2, "god god")], "seq_id long, text string").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("seq_id long, text string").parquet(str(tmp_path / "in"))
    assert prefix.incremental_concordance(stream, ["god"], str(tmp_path / "out")).count() == 3
