"""Plans for long sequences equal the per-sequence kernels, with blocks and keys so small that everything crosses seams."""

import random

import pytest
from pyspark.sql import functions as F

from uniqwin.operators import windows as W
from uniqwin.plans import blocks, distributed


def same(a, b):
    assert a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


@pytest.mark.parametrize(("size", "cap"), [(7, 4), (11, 2)])
def test_distributed_equals_local(spark, size, cap):
    rng = random.Random(size)
    texts = [(0, "".join(rng.choice("ab") for _ in range(60)) + "a" * 30 + "ab" * 20), (1, "abcabc" * 12 + "x"), (2, "".join(rng.choice("abcd") for _ in range(90)) * 2), (3, "aaaaa"), (4, "q")]
    seqs = spark.createDataFrame(texts, "seq_id long, text string")
    laid = blocks.from_texts(seqs.withColumn("o", F.lit(1)), F.col("seq_id"), "o", F.col("text"), size)
    assert laid.agg(F.sum(F.length("text"))).first()[0] == sum(len(t) for _, t in texts)
    report = []
    forward = distributed.forward_windows(laid, cap, report).cache()
    same(forward, W.forward_windows(seqs))
    assert report[-1] == 0 and report == sorted(report, reverse=True)
    kernels = distributed.kernels(forward, size).cache()
    same(kernels, W.kernels(seqs))
    same(distributed.answers(kernels, laid, size), W.answers(seqs))
    same(distributed.depth(kernels, laid, size), W.depth(seqs))


def test_layout_of_rows_and_joined_texts(spark):
    rows = spark.createDataFrame([(i, chr(97 + i % 26)) for i in range(100)], "k long, c string").repartition(5)
    laid = blocks.from_rows(rows, ["k"], F.col("c"), 8).orderBy("block_id").collect()
    assert "".join(r["text"] for r in laid) == "".join(chr(97 + i % 26) for i in range(100))
    assert [r["first_pos"] for r in laid] == list(range(1, 101, 8)) and {r["n_total"] for r in laid} == {100}
    docs = spark.createDataFrame([(1, 3, "ccc"), (1, 1, "aaaaaaaaa"), (1, 2, ""), (2, 1, "zz")], "l long, o long, t string")
    got = {}
    for r in blocks.from_texts(docs, F.col("l"), "o", F.col("t"), 4).orderBy("seq_id", "block_id").collect():
        got[r["seq_id"]] = got.get(r["seq_id"], "") + r["text"]
    assert got == {1: "aaaaaaaaa ccc", 2: "zz"}


@pytest.mark.parametrize("few", [255, 0])
def test_word_contexts_of_blocks_equal_local(spark, monkeypatch, few):
    monkeypatch.setattr(distributed, "FEW_SYMBOLS", few)
    rng = random.Random(few)
    words = ["of", "to", "that", "is", "often", "than", "ito", "é"]
    line = " ".join(rng.choice(words) for _ in range(60))
    texts = [(0, f"of {line} {line} to"), (1, " ".join(rng.choice(words) for _ in range(80))), (2, "of"), (3, "often")]
    seqs = spark.createDataFrame(texts, "seq_id long, text string")
    laid = blocks.from_texts(seqs.withColumn("o", F.lit(1)), F.col("seq_id"), "o", F.col("text"), 17)
    keywords = ["that", "is", "to", "of"]
    want = W.word_contexts(seqs, keywords)
    found = distributed.word_contexts(laid, keywords, 17, 4).localCheckpoint()
    same(found, want.drop("snippet"))
    same(distributed.with_snippets(found, laid, 17), want)


def test_keywords_of_texts_longer_than_a_task(spark, monkeypatch, tmp_path):
    from uniqwin import queries
    from uniqwin.plans import auto

    rows = [(1, "To be, or not to be: that is of use", "en"), (2, "of that; to which it is", "en"), (3, "is", "de")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string").write.parquet(f"{tmp_path}/documents.parquet")
    query, whole = queries.QUERIES["keyword_longest"][0], auto.parted
    want = sorted(map(tuple, query(spark, str(tmp_path)).collect()))
    monkeypatch.setattr(auto, "parted", lambda kept, limit: whole(kept, 20))
    assert len(want) > 4 and sorted(map(tuple, query(spark, str(tmp_path)).collect())) == want
