"""Named queries over the given tables, each with its SQL where SQL can express it on whole tables.

Sequences: events per user (letters of the event types), benchmark items (characters), whole
documents, and the long sequences of orders, lineitem and events. SQL enumerates every window of the short
sequences, and windows of up to 32 symbols of the long ones, whose longest matches are far
shorter; no query takes a subset of its table.
"""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from uniqwin import relational, scratch, sql
from uniqwin.operators import apps, encode, native, stats
from uniqwin.operators import windows as W
from uniqwin.plans import auto, distributed
from uniqwin.sources import generated, store, tables
from uniqwin.streaming import prefix

EVENTS = "SELECT user_id AS seq_id, string_agg(upper(substr(event_type, 1, 1)), '' ORDER BY ts, event_id) AS text FROM events GROUP BY user_id"
ITEMS = "SELECT item_id AS seq_id, text FROM benchmark"
NORMAL_ITEMS = r"SELECT item_id AS seq_id, trim(regexp_replace(lower(text), '[^\p{L}]+', ' ', 'g')) AS text FROM benchmark"


def enumerated(sequences: str, k: int = 1, piece: str = "substring(text, start, len)") -> str:
    """Common table expressions over all windows: forward (fwd), backward (bwd), kernels (ker), answers (ans).

    ``piece`` is a window's content; text may also be a list of words.
    """
    return f"""
WITH s AS ({sequences}),
st AS (SELECT seq_id, text, length(text) AS n, unnest(range(1, length(text) + 1)) AS start FROM s WHERE length(text) > 0),
w AS (SELECT seq_id, start, unnest(range(1, n - start + 2)) AS len, text FROM st),
c AS (SELECT seq_id, start, len, {piece} AS content FROM w),
rare AS (SELECT seq_id, content FROM c GROUP BY ALL HAVING count(*) <= {k}),
u AS (SELECT c.seq_id, start, len FROM c JOIN rare USING (seq_id, content)),
fwd AS (SELECT seq_id, start, min(start + len - 1) AS stop, min(len) AS len FROM u GROUP BY seq_id, start),
bwd AS (SELECT seq_id, max(start) AS start, start + len - 1 AS stop, min(len) AS len FROM u GROUP BY seq_id, start + len - 1),
ker AS (SELECT f.* FROM fwd f LEFT JOIN fwd g ON g.seq_id = f.seq_id AND g.start = f.start + 1 WHERE g.stop IS NULL OR g.stop > f.stop),
reach AS (SELECT p.seq_id, p.start AS pos, f.start, greatest(f.stop, p.start) AS stop FROM st p JOIN fwd f ON f.seq_id = p.seq_id AND f.start <= p.start),
ans AS (SELECT seq_id, pos, start, stop, stop - start + 1 AS len FROM reach QUALIFY stop - start = min(stop - start) OVER (PARTITION BY seq_id, pos)),
lft AS (SELECT seq_id, pos, min(start) AS start, min(start) + min(len) - 1 AS stop, min(len) AS len FROM ans GROUP BY seq_id, pos),
dep AS (SELECT p.seq_id, p.start AS pos, count(k.start) AS depth FROM st p LEFT JOIN ker k ON k.seq_id = p.seq_id AND k.start <= p.start AND p.start <= k.stop GROUP BY p.seq_id, p.start)
"""


def capped(symbols: str, cap: int = 32) -> str:
    """The same for one long sequence of (pos, sym) rows, from windows of up to ``cap`` symbols."""
    return f"""
WITH sym AS ({symbols}),
whole AS (SELECT string_agg(sym, '' ORDER BY pos) AS text, count(*) AS n FROM sym),
c AS (SELECT pos AS start, len, substring(text, pos, len) AS content FROM sym, whole, range(1, {cap + 1}) t(len) WHERE pos + len - 1 <= n),
rare AS (SELECT content FROM c GROUP BY content HAVING count(*) = 1),
fwd AS (SELECT start, min(start + len - 1) AS stop FROM c JOIN rare USING (content) GROUP BY start),
ker AS (SELECT f.* FROM fwd f LEFT JOIN fwd g ON g.start = f.start + 1 WHERE g.stop IS NULL OR g.stop > f.stop),
reach AS (SELECT p.pos, f.start, greatest(f.stop, p.pos) AS stop FROM sym p JOIN fwd f ON f.start BETWEEN p.pos - {cap} AND p.pos),
lft AS (SELECT pos, min(stop - start + 1) AS len FROM reach GROUP BY pos),
dep AS (SELECT p.pos, count(k.start) AS depth FROM sym p LEFT JOIN ker k ON k.start BETWEEN p.pos - {cap} AND p.pos AND p.pos <= k.stop GROUP BY p.pos)
"""


ORDER_ROWS = "SELECT row_number() OVER (ORDER BY o_orderkey) AS pos, o_orderstatus AS sym FROM orders"
EVENT_ROWS = "SELECT row_number() OVER (ORDER BY ts, event_id) AS pos, upper(substr(event_type, 1, 1)) AS sym FROM events"
_LINES = "row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate)"
FLAG_ROWS = f"SELECT {_LINES} AS pos, CASE l_returnflag || l_linestatus WHEN 'AF' THEN 'A' WHEN 'AO' THEN 'B' WHEN 'NF' THEN 'C' WHEN 'NO' THEN 'D' WHEN 'RF' THEN 'E' ELSE 'F' END AS sym FROM lineitem"


ITEM_SYMBOLS = rf"SELECT pos, substring(text, pos, 1) AS sym FROM (SELECT string_agg(text, ' ' ORDER BY seq_id) AS text FROM ({NORMAL_ITEMS}) WHERE text <> ''), LATERAL (SELECT unnest(range(1, length(text) + 1)) AS pos)"


def quantity_rows(sigma: int) -> str:
    return f"SELECT {_LINES} AS pos, chr(97 + CAST(l_quantity AS INTEGER) % {sigma}) AS sym FROM lineitem"


HIST = "SELECT len, count(*) AS positions FROM lft GROUP BY len"
DEPTH = "SELECT max(depth) AS h_max, round(avg(depth), 6) AS h_mean FROM dep"
BLOCK = 65_536
SIGMAS = (3, 5, 8, 10)


def _long_hist(blocks):
    return auto.length_histogram(blocks, BLOCK).select("len", "positions")


def _long_depth(blocks):
    return auto.depth_stats(blocks, BLOCK).select("h_max", "h_mean")


def _distributed_hist(blocks):
    kernels = distributed.kernels(distributed.forward_windows(blocks), BLOCK)
    return stats.length_histogram(distributed.answers(kernels, blocks, BLOCK)).select("len", "positions")


KEYWORDS = ["that", "is", "to", "of"]


def _long_profile(spark, d):
    """Lengths of the contexts in the one string of all documents of a language."""
    kept = scratch.materialise(tables.language_blocks(spark, d, BLOCK), "blocks")
    return apps.keyword_profile(auto.word_contexts(kept, KEYWORDS, BLOCK))


def _long_examples(spark, d):
    kept = scratch.materialise(tables.language_blocks(spark, d, BLOCK), "blocks")
    found = scratch.materialise(apps.longest_examples(auto.word_contexts(kept, KEYWORDS, BLOCK), 3), "examples")
    return distributed.with_snippets(found, kept, BLOCK).select("seq_id", "pos", "word", "start", "stop", "len", "n_words", "snippet", "rank")


def _joined_items(spark, d):
    rows = tables.benchmark(spark, d).select("seq_id", encode.normalise(F.coalesce("text", F.lit(""))).alias("t")).filter("t <> ''")
    return rows.agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("seq_id", "t"))), lambda x: x["t"]), " ").alias("text")).select(F.lit(0).cast("long").alias("seq_id"), "text")


def _word_context(spark, d):
    return apps.concordance(_joined_items(spark, d), ["the"]).select("pos", "len", F.col("n_words").alias("words"))


def _lookup_store(spark, d):
    path = f"{scratch.shared_dir(spark)}/uniqwin/store-{uuid.uuid4().hex}"
    store.write(W.runs(EV(spark, d)), path)
    return _sel(store.lookup(store.read(spark, path), _errors(EV(spark, d))))


def _quantity_depth(spark, d):
    out = None
    for sigma in SIGMAS:  # a fixed list of alphabets
        one = _long_depth(tables.quantity_blocks(spark, d, sigma)).select(F.lit(sigma).cast("long").alias("sigma"), "h_max", "h_mean")
        out = one if out is None else out.union(one)
    return out


def _classified(spark, d):
    seqs = tables.user_events(spark, d)
    return stats.classify(W.answers(seqs).drop("kind"), W.kernels(seqs), W.forward_windows(seqs), W.backward_windows(seqs)).select("seq_id", "pos", "start", "stop", "is_kernel", "is_forward", "is_backward")


def _errors(seqs):
    return W.find_occurrences(seqs, ["E"]).select("seq_id", "pos")


def _word_answers(spark, d):
    seqs = encode.word_codes(tables.benchmark(spark, d).withColumn("text", encode.normalise(F.col("text"))))
    return W.answers(seqs).select("seq_id", "pos", "start", "stop", "len")


def _word_span(spark, d):
    seqs = tables.benchmark(spark, d).withColumn("text", encode.normalise(F.col("text")))
    return stats.word_span(W.answers(seqs), encode.words(seqs)).select("seq_id", "pos", "n_words")


def _newest(spark, d):
    events = prefix.event_stream(spark, d).select(F.col("user_id").alias("seq_id"), "ts", "event_id", tables.event_letter().alias("symbol"))
    return prefix.run_to_end(prefix.newest_answers(events), "append", "newest").select("seq_id", "event_id", "pos", "start", "stop", "len")


def _stream(spark, d, step, mode, name):
    return prefix.run_to_end(step(prefix.event_stream(spark, d)), mode, name)


def _null_depths(kind):
    def run(spark, d):
        drawn = generated.null_strings(tables.benchmark(spark, d), kind, 5, 7)
        band = apps.histogram_band(drawn)
        return apps.band_distance(apps.band_verdict(stats.run_histogram(W.runs(tables.benchmark(spark, d))), band))

    return run


def _signatures(spark, d):
    docs = tables.table(spark, d, "benchmark").select(F.col("item_id").alias("seq_id"), F.coalesce("text", F.lit("")).alias("text"))
    return apps.signatures(docs, docs.select("seq_id", (F.col("seq_id") % 4).alias("group")), 8)


def _snippets(spark, d):
    seqs = tables.user_events(spark, d)
    return apps.ambiguous_share(apps.fixed_snippets(seqs, _errors(seqs), 5))


def _occurrences(spark, d):
    seqs = tables.user_events(spark, d)
    return native.count_windows(seqs, W.forward_windows(seqs).select("seq_id", "start", "stop"))


def _is_kernel(spark, d):
    seqs = tables.user_events(spark, d)
    return native.is_kernel(seqs, W.forward_windows(seqs))


def _concordance(spark, d):
    docs = tables.documents(spark, d).withColumn("text", encode.normalise(F.col("text")))
    return apps.concordance(docs, KEYWORDS).drop("snippet")


def _profile(spark, d):
    docs = tables.documents(spark, d).withColumn("text", encode.normalise(F.col("text")))
    return apps.keyword_profile(apps.concordance(docs, KEYWORDS))


def _tree_size(spark, d):
    return W.tree_edges(tables.user_events(spark, d)).groupBy("seq_id").agg(F.count(F.lit(1)).alias("edges"), F.count("leaf_start").alias("leaves"))


EV, BM, DOC = tables.user_events, tables.benchmark, tables.documents
_A = "SELECT seq_id, pos, start, stop, len FROM"
_W = "SELECT seq_id, start, stop, len FROM"


def _sel(df):
    return df.select("seq_id", "pos", "start", "stop", "len")


#: name: (query, SQL or None)
QUERIES = {
    "forward_events": (lambda s, d: W.forward_windows(EV(s, d)), enumerated(EVENTS) + f"{_W} fwd"),
    "forward_tree_events": (lambda s, d: W.forward_windows(EV(s, d), "tree"), enumerated(EVENTS) + f"{_W} fwd"),
    "forward_automaton_events": (lambda s, d: W.forward_windows(EV(s, d), "automaton"), enumerated(EVENTS) + f"{_W} fwd"),
    "forward_native_events": (lambda s, d: W.forward_windows(EV(s, d), "native"), enumerated(EVENTS) + f"{_W} fwd"),
    "backward_events": (lambda s, d: W.backward_windows(EV(s, d)), enumerated(EVENTS) + f"{_W} bwd"),
    "kernels_events": (lambda s, d: W.kernels(EV(s, d)), enumerated(EVENTS) + f"{_W} ker"),
    "kernels_native_events": (lambda s, d: native.native_kernels(EV(s, d)), enumerated(EVENTS) + f"{_W} ker"),
    "answers_leftmost_events": (lambda s, d: _sel(W.answers(EV(s, d))), enumerated(EVENTS) + f"{_A} lft"),
    "answers_all_events": (lambda s, d: _sel(W.answers(EV(s, d), "all")), enumerated(EVENTS) + f"{_A} ans"),
    "answers_walk_events": (lambda s, d: _sel(W.walk_all(EV(s, d))), enumerated(EVENTS) + f"{_A} lft"),
    "answers_sweep_events": (lambda s, d: W.sweep_all(EV(s, d)), enumerated(EVENTS) + f"{_A} lft"),
    "answers_native_events": (lambda s, d: native.brute_answers(EV(s, d)), enumerated(EVENTS) + f"{_A} ans"),
    "walk_query_events": (lambda s, d: _sel(W.walk_query(EV(s, d), _errors(EV(s, d)))), enumerated(EVENTS) + f"{_A} lft JOIN st USING (seq_id) WHERE st.start = lft.pos AND substring(st.text, st.start, 1) = 'E'".replace("SELECT seq_id, pos, start, stop, len", "SELECT lft.seq_id, lft.pos, lft.start, lft.stop, lft.len")),
    "answer_kind_events": (_classified, enumerated(EVENTS) + "SELECT l.seq_id, l.pos, l.start, l.stop, k.start IS NOT NULL AS is_kernel, f.start IS NOT NULL AS is_forward, b.start IS NOT NULL AS is_backward FROM lft l LEFT JOIN ker k ON k.seq_id = l.seq_id AND k.start = l.start AND k.stop = l.stop LEFT JOIN fwd f ON f.seq_id = l.seq_id AND f.start = l.start AND f.stop = l.stop LEFT JOIN bwd b ON b.seq_id = l.seq_id AND b.start = l.start AND b.stop = l.stop"),
    "depth_events": (lambda s, d: W.depth(EV(s, d)), enumerated(EVENTS) + "SELECT seq_id, pos, depth FROM dep"),
    "covering_kernels_events": (lambda s, d: W.covering_kernels(EV(s, d)), enumerated(EVENTS) + "SELECT p.seq_id, p.start AS pos, k.start, k.stop, k.len FROM st p JOIN ker k ON k.seq_id = p.seq_id AND k.start <= p.start AND p.start <= k.stop"),
    "depth_stats_events": (lambda s, d: stats.depth_stats(W.depth(EV(s, d))), enumerated(EVENTS) + "SELECT seq_id, max(depth) AS h_max, round(avg(depth), 6) AS h_mean, max(depth) - 1 AS h_less_one_max, round(avg(CASE WHEN depth > 0 THEN depth END), 6) AS h_mean_covered FROM dep GROUP BY seq_id"),
    "length_hist_events": (lambda s, d: stats.length_histogram(W.answers(EV(s, d))), enumerated(EVENTS) + "SELECT seq_id, len, count(*) AS positions FROM lft GROUP BY ALL"),
    "run_hist_events": (lambda s, d: stats.run_histogram(W.runs(EV(s, d))), enumerated(EVENTS) + "SELECT seq_id, len, count(*) AS positions FROM lft GROUP BY ALL"),
    "at_most_2_events": (lambda s, d: _sel(W.answers(EV(s, d), "all", 2)), enumerated(EVENTS, 2) + f"{_A} ans"),
    "at_most_3_benchmark": (lambda s, d: _sel(W.answers(BM(s, d), "leftmost", 3)), enumerated(ITEMS, 3) + f"{_A} lft"),
    "global_minimal_events": (lambda s, d: stats.global_minimal(W.kernels(EV(s, d))), enumerated(EVENTS) + f"{_W} ker QUALIFY len = min(len) OVER (PARTITION BY seq_id)"),
    "coverage_events": (lambda s, d: stats.coverage(EV(s, d)), enumerated(EVENTS) + "SELECT l.seq_id, count(*) AS n, count(*) FILTER (f.len IS NULL) AS no_forward, count(*) FILTER (b.len IS NULL) AS no_backward, count(*) FILTER (depth = 0) AS uncovered, count(*) FILTER (f.len = l.len) AS forward_is_answer, count(*) FILTER (b.len = l.len) AS backward_is_answer, count(*) FILTER (EXISTS (SELECT 1 FROM ker k WHERE k.seq_id = l.seq_id AND k.start <= l.pos AND l.pos <= k.stop AND k.len = l.len)) AS kernel_answer, count(*) FILTER (a.k > 1) AS several FROM lft l JOIN dep ON dep.seq_id = l.seq_id AND dep.pos = l.pos JOIN (SELECT seq_id, pos, count(*) AS k FROM ans GROUP BY ALL) a ON a.seq_id = l.seq_id AND a.pos = l.pos LEFT JOIN fwd f ON f.seq_id = l.seq_id AND f.start = l.pos LEFT JOIN bwd b ON b.seq_id = l.seq_id AND b.stop = l.pos GROUP BY l.seq_id"),
    "occurrences_events": (_occurrences, enumerated(EVENTS) + "SELECT seq_id, start, stop, CAST(1 AS BIGINT) AS n FROM fwd"),
    "is_kernel_events": (_is_kernel, enumerated(EVENTS) + "SELECT f.seq_id, f.start, f.stop, k.start IS NOT NULL AS kernel FROM fwd f LEFT JOIN ker k ON k.seq_id = f.seq_id AND k.start = f.start"),
    "lookup_runs_events": (lambda s, d: _sel(store.lookup(W.runs(EV(s, d)), _errors(EV(s, d)))), enumerated(EVENTS) + "SELECT lft.seq_id, lft.pos, lft.start, lft.stop, lft.len FROM lft JOIN st ON st.seq_id = lft.seq_id AND st.start = lft.pos WHERE substring(st.text, st.start, 1) = 'E'"),
    "event_context_users": (lambda s, d: apps.event_context(EV(s, d), "E"), enumerated(EVENTS) + "SELECT lft.seq_id, lft.pos, lft.start, lft.stop, lft.len, substring(st.text, lft.start, lft.len) AS context FROM lft JOIN st ON st.seq_id = lft.seq_id AND st.start = lft.pos WHERE substring(st.text, st.start, 1) = 'E'"),
    "fixed_snippets_events": (_snippets, f"WITH s AS ({EVENTS}), p AS (SELECT seq_id, text, unnest(range(1, length(text) + 1)) AS pos FROM s), c AS (SELECT seq_id, pos, substring(text, greatest(pos - 2, 1), 5) AS snippet FROM p WHERE substring(text, pos, 1) = 'E'), n AS (SELECT *, count(*) OVER (PARTITION BY snippet) AS n FROM c) SELECT count(*) AS queries, count(*) FILTER (n > 1) AS ambiguous FROM n"),
    "sweep_counters_events": (lambda s, d: W.sweep_counters(EV(s, d)).select("seq_id", "kernels", "max_depth"), enumerated(EVENTS) + "SELECT dep.seq_id, (SELECT count(*) FROM ker WHERE ker.seq_id = dep.seq_id) AS kernels, max(depth) AS max_depth FROM dep GROUP BY dep.seq_id"),
    "forward_at_events": (
        lambda s, d: W.forward_at(EV(s, d), _errors(EV(s, d))),
        enumerated(EVENTS) + "SELECT p.seq_id, p.start AS pos, f.stop, f.len FROM st p LEFT JOIN fwd f ON f.seq_id = p.seq_id AND f.start = p.start WHERE substring(p.text, p.start, 1) = 'E'",
    ),
    "lookup_store_events": (_lookup_store, enumerated(EVENTS) + "SELECT lft.seq_id, lft.pos, lft.start, lft.stop, lft.len FROM lft JOIN st ON st.seq_id = lft.seq_id AND st.start = lft.pos WHERE substring(st.text, st.start, 1) = 'E'"),
    "at_most_5_events": (lambda s, d: _sel(W.answers(EV(s, d), "all", 5)), enumerated(EVENTS, 5) + f"{_A} ans"),
    "depth_kernel_events": (lambda s, d: W.depth_stats(EV(s, d)), enumerated(EVENTS) + "SELECT seq_id, max(depth) AS h_max, round(avg(depth), 6) AS h_mean, max(depth) - 1 AS h_less_one_max, round(avg(CASE WHEN depth > 0 THEN depth END), 6) AS h_mean_covered FROM dep GROUP BY seq_id"),
    "word_context_joined": (_word_context, capped(ITEM_SYMBOLS, 48) + "SELECT lft.pos, lft.len, w.words FROM lft JOIN whole ON substring(' ' || text || ' ', lft.pos, 5) = ' the ', LATERAL (SELECT min(len(list_filter(string_split(substring(text, r.start, r.stop - r.start + 1), ' '), lambda x: x <> ''))) FILTER (r.start = (SELECT min(q.start) FROM reach q WHERE q.pos = lft.pos AND q.stop - q.start + 1 = lft.len)) AS words FROM reach r WHERE r.pos = lft.pos AND r.stop - r.start + 1 = lft.len) w"),
    "keyword_long": (_long_profile, None),
    "keyword_longest": (_long_examples, None),
    "lineitem_flag_hist_distributed": (lambda s, d: _distributed_hist(tables.flag_blocks(s, d)), capped(FLAG_ROWS) + HIST),
    "forward_benchmark": (lambda s, d: W.forward_windows(BM(s, d)), enumerated(ITEMS) + f"{_W} fwd"),
    "kernels_benchmark": (lambda s, d: W.kernels(BM(s, d)), enumerated(ITEMS) + f"{_W} ker"),
    "answers_leftmost_benchmark": (lambda s, d: _sel(W.answers(BM(s, d))), enumerated(ITEMS) + f"{_A} lft"),
    "answers_all_benchmark": (lambda s, d: _sel(W.answers(BM(s, d), "all")), enumerated(ITEMS) + f"{_A} ans"),
    "length_hist_benchmark": (lambda s, d: stats.length_histogram(W.answers(BM(s, d))), enumerated(ITEMS) + "SELECT seq_id, len, count(*) AS positions FROM lft GROUP BY ALL"),
    "signatures_benchmark": (_signatures, "WITH c AS (SELECT item_id % 4 AS grp, len, substring(text, start, len) AS content FROM (SELECT item_id, text, len, unnest(range(1, length(text) - len + 2)) AS start FROM benchmark, range(1, 9) t(len))), o AS (SELECT len, content, min(grp) AS grp FROM c GROUP BY len, content HAVING count(DISTINCT grp) = 1) SELECT grp AS \"group\", len, content FROM o QUALIFY len = min(len) OVER (PARTITION BY grp)"),
    "word_span_benchmark": (_word_span, enumerated(NORMAL_ITEMS) + "SELECT l.seq_id, l.pos, len(list_filter(string_split(substring(s.text, l.start, l.len), ' '), lambda w: w <> '')) AS n_words FROM lft l JOIN s USING (seq_id)"),
    "word_answers_benchmark": (_word_answers, enumerated(f"SELECT seq_id, string_split(text, ' ') AS text FROM ({NORMAL_ITEMS}) WHERE text <> ''", 1, "array_to_string(text[start : start + len - 1], ' ')") + f"{_A} lft"),
    "kernels_docs": (lambda s, d: W.kernels(DOC(s, d)), None),
    "answers_runs_docs": (lambda s, d: W.runs(DOC(s, d)), None),
    "length_hist_docs": (lambda s, d: stats.run_histogram(W.runs(DOC(s, d))), None),
    "depth_stats_docs": (lambda s, d: W.depth_stats(DOC(s, d)), None),
    "sequence_stats_docs": (lambda s, d: stats.sequence_stats(DOC(s, d)), "SELECT doc_id AS seq_id, length(text) AS n, (SELECT count(DISTINCT c) FROM (SELECT unnest(string_split(text, '')) AS c) WHERE c <> '') AS alphabet, len(list_filter(string_split(text, ' '), lambda w: w <> '')) AS n_words FROM documents"),
    "concordance_docs": (_concordance, None),
    "keyword_profile_docs": (_profile, None),
    "tree_size_events": (_tree_size, enumerated(EVENTS) + "SELECT seq_id, n + 1 + coalesce(b, 0) AS edges, n + 1 AS leaves FROM (SELECT seq_id, length(text) AS n FROM s) LEFT JOIN (SELECT seq_id, count(*) AS b FROM (SELECT c.seq_id, content FROM c JOIN s USING (seq_id) GROUP BY c.seq_id, content HAVING count(DISTINCT substring(text, start + len, 1)) > 1) GROUP BY seq_id) USING (seq_id)"),
    "null_uniform_benchmark": (_null_depths("uniform"), None),
    "null_frequencies_benchmark": (_null_depths("frequencies"), None),
    "null_chain_benchmark": (_null_depths("chain"), None),
    "orders_status_hist": (lambda s, d: _long_hist(tables.order_blocks(s, d)), capped(ORDER_ROWS) + HIST),
    "orders_status_depth": (lambda s, d: _long_depth(tables.order_blocks(s, d)), capped(ORDER_ROWS) + DEPTH),
    "lineitem_flag_hist": (lambda s, d: _long_hist(tables.flag_blocks(s, d)), capped(FLAG_ROWS) + HIST),
    "lineitem_flag_depth": (lambda s, d: _long_depth(tables.flag_blocks(s, d)), capped(FLAG_ROWS) + DEPTH),
    "events_global_hist": (lambda s, d: _long_hist(tables.event_blocks(s, d)), capped(EVENT_ROWS) + HIST),
    "quantity_depth": (_quantity_depth, " UNION ALL ".join(f"SELECT CAST({q} AS BIGINT) AS sigma, * FROM ({capped(quantity_rows(q))} {DEPTH})" for q in SIGMAS)),
    "stream_newest_answer": (_newest, f"WITH e AS (SELECT user_id AS seq_id, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos FROM events), s AS ({EVENTS}), w AS (SELECT s.seq_id, pos, event_id, text, unnest(range(1, pos + 1)) AS len FROM s JOIN e USING (seq_id)), c AS (SELECT seq_id, pos, event_id, len, row_number() OVER (PARTITION BY seq_id, substring(text, pos - len + 1, len) ORDER BY pos) AS k FROM w) SELECT seq_id, event_id, pos, pos - min(len) + 1 AS start, pos AS stop, min(len) AS len FROM c WHERE k = 1 GROUP BY seq_id, event_id, pos"),
    "stream_tumbling": (lambda s, d: _stream(s, d, prefix.tumbling, "complete", "tumbling"), "SELECT time_bucket(INTERVAL 1 DAY, ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "stream_sliding": (lambda s, d: _stream(s, d, prefix.sliding, "complete", "sliding"), "SELECT window_start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts) - INTERVAL 1 DAY]) AS window_start FROM events) GROUP BY window_start"),
    "stream_session": (lambda s, d: _stream(s, d, prefix.sessions, "complete", "session"), "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g) SELECT user_id, min(ts) AS session_start, string_agg(upper(substr(event_type, 1, 1)), '' ORDER BY ts, event_id) AS text FROM n GROUP BY user_id, k"),
    "stream_dedup": (lambda s, d: _stream(s, d, lambda e: prefix.deduplicated(e).select("event_id"), "append", "dedup"), "SELECT DISTINCT event_id FROM events"),
}


QUERIES["kernels_sql_events"] = (lambda s, d: sql.lateral_kernels(EV(s, d)), enumerated(EVENTS) + "SELECT seq_id, start, stop FROM ker")
QUERIES |= relational.QUERIES
QUERIES["rel_join_interval"] = (relational.join_interval, enumerated(EVENTS) + "SELECT k.seq_id, count(*) AS overlaps FROM ker k JOIN bwd b ON b.seq_id = k.seq_id AND k.start <= b.stop AND b.start <= k.stop GROUP BY k.seq_id")


def queries():
    return {k: q for k, (q, _) in QUERIES.items()}


def oracle_sql():
    return {k: text for k, (_, text) in QUERIES.items() if text}
