"""Named queries against DuckDB on the smallest tables, and the contract of the entry module."""

import os

import pytest

from uniqwin import queries

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHOSEN = [
    "forward_events", "backward_events", "kernels_native_events", "answers_all_events", "answers_sweep_events", "answers_walk_events", "at_most_2_events", "answer_kind_events", "coverage_events",
    "lookup_runs_events", "depth_stats_events", "word_span_benchmark", "word_answers_benchmark", "signatures_benchmark", "tree_size_events", "orders_status_hist", "lineitem_flag_depth",
    "stream_newest_answer", "stream_session", "sequence_stats_docs", "kernels_sql_events", "rel_join_asof", "rel_join_range", "rel_cube", "rel_win_range", "rel_except", "rel_json",
    "forward_at_events", "lookup_store_events", "at_most_5_events", "depth_kernel_events", "word_context_joined", "lineitem_flag_hist_distributed", "rel_agg_more", "rel_win_more", "rel_unpivot", "rel_intersect_all",
    "rel_string_more", "rel_array_more", "rel_json_out", "rel_date_more", "rel_hash", "rel_sample",
]

pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


@pytest.fixture(scope="module")
def duck():
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def cells(rows):
    plain = lambda v: round(float(v), 6) if isinstance(v, float) else (int(v) if hasattr(v, "__int__") and not isinstance(v, (str, bytes, bool)) else v)
    return sorted((tuple(plain(v) for v in r) for r in rows), key=repr)


@pytest.mark.parametrize("name", CHOSEN)
def test_query_equals_sql(spark, duck, name):
    query, sql = queries.QUERIES[name]
    df = query(spark, SF)
    cols = sorted(df.columns)
    want = duck.execute(f"SELECT {', '.join(chr(34) + c + chr(34) for c in cols)} FROM ({sql})").fetchall()
    assert cells(map(tuple, df.select(*cols).collect())) == cells(want)


def test_entry(spark):
    import __spark_entry__ as entry

    df = entry.entry(spark)
    assert df.columns == ["seq_id", "from_pos", "to_pos", "kind", "start", "stop"] and df.count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_plans_prune_and_push_down(spark):
    spark.conf.set("spark.sql.maxMetadataStringLength", "2000")
    plan = queries.QUERIES["rel_scan_prune"][0](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_shipdate)" in plan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_shipdate" in plan
    plan = queries.QUERIES["answers_runs_docs"][0](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in plan and "Exchange" not in plan
