"""The SQL surface."""

from uniqwin import sql
from uniqwin.operators import windows as W


def test_table_functions_and_udfs(spark):
    seqs = spark.createDataFrame([(1, "11011001"), (2, ""), (3, "aaaaa")], "seq_id long, text string")
    got = sql.lateral_kernels(seqs)
    want = W.kernels(seqs).select("seq_id", "start", "stop")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    rows = spark.sql("SELECT u.start, u.stop FROM uniqwin_sequences s, LATERAL unique_windows(s.text) u WHERE s.seq_id = 1").collect()
    assert sorted(map(tuple, rows)) == [(1, 4), (2, 4), (3, 5), (4, 7), (5, 7), (6, 7)]
    rows = spark.sql("SELECT a.pos, a.start, a.stop FROM uniqwin_sequences s, LATERAL answer_windows(s.text, 2) a WHERE s.seq_id = 1").collect()
    assert sorted(map(tuple, rows)) == sorted((r["pos"], r["start"], r["stop"]) for r in W.answers(seqs, max_occ=2).filter("seq_id = 1").collect())
    row = spark.sql("SELECT answer_at(text, 5) AS a, answer_at(text, 99) AS b FROM uniqwin_sequences WHERE seq_id = 1").first()
    assert tuple(row["a"]) == (3, 5) and row["b"]["start"] is None
    got.createOrReplaceTempView("uniqwin_kernels")
    assert spark.sql("SELECT max_depth(start, stop) AS d FROM uniqwin_kernels WHERE seq_id = 1").first()["d"] == 2


def test_answers_at_given_positions(spark):
    seqs = spark.createDataFrame([(1, "11011001"), (2, "aabccabc")], "seq_id long, text string")
    asked = spark.createDataFrame([(1, 5), (2, 3), (2, 3), (2, 40), (9, 1)], "seq_id long, pos long")
    want = W.answers(seqs).join(asked.distinct(), ["seq_id", "pos"], "left_semi")
    got = W.answers_at(seqs, asked)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.select(got.columns).collect()))
