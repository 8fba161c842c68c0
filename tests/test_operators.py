"""DataFrame operators, the store, applications and sources."""

import pytest
from pyspark.sql import functions as F

from uniqwin.functions import scans
from uniqwin.operators import apps, encode, native, stats
from uniqwin.operators import windows as W
from uniqwin.sources import fasta, generated, store

TEXTS = [(1, "11011001"), (2, "aabccabc"), (3, ""), (4, None), (5, "a"), (6, "mississippi river"), (7, "xyxyxyxyzxyxy")]


@pytest.fixture(scope="module")
def seqs(spark):
    return spark.createDataFrame(TEXTS, "seq_id long, text string").cache()


def same(a, b):
    cols = sorted(a.columns)
    assert sorted(a.columns) == sorted(b.columns)
    assert sorted(map(tuple, a.select(*cols).collect()), key=repr) == sorted(map(tuple, b.select(*cols).collect()), key=repr)


def test_engines_agree(seqs):
    base = W.forward_windows(seqs)
    for engine in ("tree", "automaton", "native"):
        same(W.forward_windows(seqs, engine), base)
    same(native.native_kernels(seqs), W.kernels(seqs))
    same(native.brute_answers(seqs), W.answers(seqs, "all").drop("kind"))
    same(W.sweep_all(seqs), W.answers(seqs).drop("kind"))
    same(W.walk_all(seqs).drop("probes"), W.answers(seqs).drop("kind"))
    for k in (2, 3):
        same(native.brute_answers(seqs, k), W.answers(seqs, "all", k).drop("kind"))


def test_unknown_engine(seqs):
    with pytest.raises(Exception, match="no engine"):
        W.forward_windows(seqs, "other").collect()


def test_missing_windows_can_be_kept(seqs):
    rows = W.forward_windows(seqs, keep_missing=True).filter("seq_id = 1").orderBy("start").collect()
    assert [r["stop"] for r in rows] == [4, 4, 5, 7, 7, 7, None, None]


def test_window_tests(spark, seqs):
    asked = spark.createDataFrame([(1, 2, 4), (1, 1, 4), (1, 1, 2), (7, 9, 9), (5, 1, 1)], "seq_id long, start long, stop long")
    assert {(r["seq_id"], r["start"], r["stop"]): r["unique"] for r in native.is_unique(seqs, asked).collect()} == {(1, 2, 4): True, (1, 1, 4): True, (1, 1, 2): False, (7, 9, 9): True, (5, 1, 1): True}
    assert {(r["seq_id"], r["start"], r["stop"]): r["kernel"] for r in native.is_kernel(seqs, asked).collect()} == {(1, 2, 4): True, (1, 1, 4): False, (1, 1, 2): False, (7, 9, 9): True, (5, 1, 1): True}


def test_empty_table_and_extra_columns(spark, seqs):
    empty = spark.createDataFrame([], "seq_id long, text string")
    for out in (W.forward_windows(empty), W.answers(empty), W.runs(empty), W.depth(empty), W.sweep_all(empty), W.walk_all(empty), W.tree_edges(empty)):
        assert out.count() == 0
    crowded = seqs.withColumn("pos", F.lit(9)).withColumn("start", F.lit("x")).withColumn("kind", F.lit(1.5))
    same(W.answers(crowded), W.answers(seqs))


def test_integer_symbols(spark):
    words = spark.createDataFrame([(1, [7, 7, 8, 9, 9, 7, 8, 9]), (2, None), (3, [])], "seq_id long, syms array<int>")
    text = spark.createDataFrame([(1, "aabccabc")], "seq_id long, text string")
    same(W.answers(words), W.answers(text))


def test_word_level(spark):
    seqs = spark.createDataFrame([(1, "the cat the dog the cat sat")], "seq_id long, text string")
    coded = encode.word_codes(seqs)
    got = [(r["start"], r["stop"]) for r in W.answers(coded).orderBy("pos").collect()]
    words = "the cat the dog the cat sat".split()
    assert got == [a[0] for a in scans.brute_answers(words)]


def test_word_span(spark):
    seqs = spark.createDataFrame([(1, "ab cd ab ef")], "seq_id long, text string")
    rows = stats.word_span(W.answers(seqs), encode.words(seqs)).collect()
    bounds = [(1, 2), (4, 5), (7, 8), (10, 11)]
    for r in rows:
        assert r["n_words"] == sum(a <= r["stop"] and r["start"] <= b for a, b in bounds), r


def test_store_lookups(spark, seqs, tmp_path):
    store.write(W.runs(seqs), str(tmp_path / "store"))
    kept = store.read(spark, str(tmp_path / "store"))
    queries = W.answers(seqs).select("seq_id", "pos")
    same(store.lookup(kept, queries), W.answers(seqs))
    spark.conf.set("spark.sql.maxMetadataStringLength", "2000")
    one = store.lookup_one(kept, 6, 3)
    assert one.count() == 1
    plan = one._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(bucket" in plan and "LessThanOrEqual(from_pos,3)" in plan
    assert store.lookup(kept, spark.createDataFrame([(6, 99), (77, 1)], "seq_id long, pos long")).count() == 0
    same(stats.run_histogram(W.runs(seqs)), stats.length_histogram(W.answers(seqs)))


def test_walk_queries(spark, seqs):
    asked = spark.createDataFrame([(1, 5), (1, 5), (2, 3), (2, 99), (8, 1), (3, 1)], "seq_id long, pos long")
    rows = sorted((r["seq_id"], r["pos"], r["start"], r["stop"], r["probes"]) for r in W.walk_query(seqs, asked).collect())
    assert rows == [(1, 5, 3, 5, 3), (2, 3, 1, 3, rows[1][4])]


def test_concordance_and_snippets(spark):
    seqs = spark.createDataFrame([(1, "god saw the light and the light was good and god called the light day"), (2, "no hit here")], "seq_id long, text string")
    found = apps.concordance(seqs, ["god", "light"])
    assert found.count() == 5
    for r in found.collect():
        text = seqs.filter(F.col("seq_id") == r["seq_id"]).first()["text"]
        assert text.count(r["snippet"]) == 1 and r["start"] <= r["pos"] <= r["stop"]
    profile = apps.keyword_profile(found).collect()
    assert {r["word"]: r["frequency"] for r in profile} == {"god": 2, "light": 3}
    assert apps.longest_examples(found, 1).count() == 2
    marked = apps.highlight(seqs, W.answers(seqs)).filter("seq_id = 2 AND pos = 1").first()["marked"]
    assert marked.replace("[", "").replace("]", "") == "no hit here"
    points = apps.keyword_points(seqs, ["light"])
    few = apps.ambiguous_share(apps.fixed_snippets(seqs, points, 3)).first()
    many = apps.ambiguous_share(apps.fixed_snippets(seqs, points, 40)).first()
    assert few["ambiguous"] > many["ambiguous"] == 0


def test_signatures(spark):
    seqs = spark.createDataFrame([(1, "abab"), (2, "abba"), (3, "ccab")], "seq_id long, text string")
    group = spark.createDataFrame([(1, "x"), (2, "y"), (3, "z")], "seq_id long, group string")
    got = {(r["group"], r["content"]) for r in apps.signatures(seqs, group).collect()}
    assert got == {("x", "aba"), ("x", "bab"), ("y", "bb"), ("z", "c")}
    assert apps.primer_candidates(apps.signatures(seqs, group), 3, 4).count() == 2


def test_null_models(spark):
    text = "the cat sat on the mat and the rat sat on the cat " * 8
    seqs = spark.createDataFrame([(1, text)], "seq_id long, text string")
    observed = stats.run_histogram(W.runs(seqs))
    distance = {}
    for kind in generated.NULL_KINDS:
        drawn = generated.null_strings(seqs, kind, 20, 3).cache()
        assert drawn.count() == 20 and {len(r["text"]) for r in drawn.collect()} == {len(text)}
        assert set("".join(r["text"] for r in drawn.collect())) <= set(text)
        distance[kind] = apps.band_distance(apps.band_verdict(observed, apps.histogram_band(drawn))).first()
    assert all(d["outside"] > 0 for d in distance.values())
    assert distance["uniform"]["distance"] >= distance["chain"]["distance"]


def test_generated_strings(spark):
    rows = generated.synthetic(spark, 500, 4, 1, 2).collect()
    assert len(rows) == 2 and all(len(r["text"]) == 500 and set(r["text"]) == set("abcd") for r in rows)
    assert rows[0]["text"] != rows[1]["text"]


def test_fasta(spark, tmp_path):
    path = tmp_path / "x.fasta"
    path.write_text(">one first\nACGT\nAC\n>two\nGG\n")
    assert sorted((r["header"], r["text"]) for r in fasta.read_fasta(spark, str(path)).collect()) == [("one first", "ACGTAC"), ("two", "GG")]
    fasta.register(spark)
    assert sorted((r["header"], r["text"]) for r in spark.read.format("fasta").load(str(path)).collect()) == [("one first", "ACGTAC"), ("two", "GG")]


def test_normalise(spark):
    row = spark.createDataFrame([("  Été, 12 R-text\n\nok. ",)], "t string").select(encode.normalise(F.col("t")).alias("t")).first()
    assert row["t"] == "été r text ok"


def test_no_shuffle_per_sequence(seqs):
    assert "Exchange" not in W.answers(seqs)._jdf.queryExecution().executedPlan().toString()
