"""Times of the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

offline: index (forward windows), or index and all answers; online: seconds per query; total:
answers of all positions. The array engine's closed form stands beside the walk and the sweep.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from uniqwin import queries as named  # noqa: E402
from uniqwin.functions import matches, sequences  # noqa: E402
from uniqwin.operators import windows as W  # noqa: E402
from uniqwin.sources import generated, store, tables  # noqa: E402

HEADLINE = [
    "answers_runs_docs", "kernels_docs", "length_hist_docs", "depth_stats_docs", "answers_leftmost_events", "answers_walk_events", "answers_sweep_events", "answers_native_events",
    "coverage_events", "orders_status_hist", "lineitem_flag_hist", "lineitem_flag_depth", "keyword_profile_docs", "stream_newest_answer", "rel_join_sortmerge", "rel_agg_hash",
]


def timed(make) -> float:
    began = time.perf_counter()
    make().write.format("noop").mode("overwrite").save()
    return round(time.perf_counter() - began, 3)


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    folder = tempfile.mkdtemp(prefix="uniqwin-bench-")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").config("spark.sql.files.maxPartitionBytes", "8m").config("spark.checkpoint.dir", folder).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(10).write.format("noop").mode("overwrite").save()
    times = {name: timed(lambda name=name: named.QUERIES[name][0](spark, sf)) for name in HEADLINE}

    measures: dict[str, float] = {}
    sized = {"genome_like": generated.synthetic(spark, 580_076, 4, 1)}
    english = tables.table(spark, sf, "documents").filter("lang = 'en'").orderBy("doc_id")
    whole = " ".join(r["text"] or "" for r in english.select("text").limit(3000).collect())[:4_015_410]  # one string of the published length
    sized["text_like"] = spark.createDataFrame([(0, whole)], "seq_id long, text string")
    for name, seqs in sized.items():
        path = f"{folder}/{name}"
        seqs.write.parquet(path)
        seqs = spark.read.parquet(path)
        n = seqs.select(F.length("text")).first()[0]
        measures[f"{name}_symbols"] = n
        measures[f"{name}_index_s"] = timed(lambda seqs=seqs: W.forward_windows(seqs))
        measures[f"{name}_closed_form_total_s"] = timed(lambda seqs=seqs: W.runs(seqs))
        measures[f"{name}_positions_per_s"] = round(n / measures[f"{name}_closed_form_total_s"])
        text = seqs.first()["text"]
        batch = sequences.of([text])
        stops = matches.forward_stops(batch)
        first = matches.kernel_starts(batch, stops)
        depth = matches.depths(batch, first, stops[first])
        measures[f"{name}_h_max"], measures[f"{name}_h_mean"] = int(depth.max()), round(float(depth.mean()), 3)
        if name == "genome_like":
            measures[f"{name}_walk_total_s"] = timed(lambda seqs=seqs: W.walk_all(seqs))
            measures[f"{name}_sweep_total_s"] = timed(lambda seqs=seqs: W.sweep_all(seqs))
    runs = W.runs(tables.documents(spark, sf))
    began = time.perf_counter()
    store.write(runs, f"{folder}/store")
    measures["store_write_docs_s"] = round(time.perf_counter() - began, 3)
    kept = store.read(spark, f"{folder}/store")
    points = tables.documents(spark, sf).select("seq_id", F.explode(F.sequence(F.lit(1), F.length("text"), F.lit(97))).alias("pos"))
    n = points.count()
    measures["lookup_queries"] = n
    measures["lookup_s_per_query"] = round(timed(lambda: store.lookup(kept, points)) / n, 9)
    measures["walk_s_per_query"] = round(timed(lambda: W.walk_query(tables.documents(spark, sf), points)) / n, 9)
    symbols = tables.table(spark, sf, "documents").agg(F.sum(F.length("text"))).first()[0]
    measures["docs_positions_per_s"] = round(symbols / times["answers_runs_docs"])
    total = round(sum(times.values()), 3)
    print(json.dumps({"metric": "headline queries", "value": total, "unit": "sec", "queries": times, "sf": sf, "measures": measures}))
    spark.stop()


if __name__ == "__main__":
    main()
