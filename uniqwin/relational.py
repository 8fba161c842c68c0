"""Relational operators around the methods, as named queries on the given tables with their SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from uniqwin.operators import stats
from uniqwin.operators import windows as W
from uniqwin.sources import tables
from uniqwin.sources.tables import table


def _r2(c):
    return F.round(c, 2)


def scan_prune(s, d):
    return table(s, d, "lineitem").filter((F.col("l_shipdate") >= "1995-01-01") & (F.col("l_shipdate") < "1996-01-01")).select("l_orderkey", "l_quantity", "l_shipdate")


def case_project(s, d):
    o = table(s, d, "orders")
    size = F.when(F.col("o_totalprice") < 50_000, "small").when(F.col("o_totalprice") < 200_000, "medium").otherwise("large")
    return o.select("o_orderkey", size.alias("size"), F.coalesce(F.nullif("o_orderstatus", F.lit("P")), F.lit("none")).alias("status"))


def join_broadcast(s, d):
    c, n, r = table(s, d, "customer"), table(s, d, "nation"), table(s, d, "region")  # nation and region are of fixed size
    joined = c.join(F.broadcast(n), c["c_nationkey"] == n["n_nationkey"]).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("customers"))


def join_sortmerge(s, d):
    li, o = table(s, d, "lineitem"), table(s, d, "orders").hint("merge")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), _r2(F.sum("l_quantity")).alias("quantity"))


def join_shuffle_hash(s, d):
    li, p = table(s, d, "lineitem"), table(s, d, "part").hint("shuffle_hash")
    return li.join(p, li["l_partkey"] == p["p_partkey"]).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


def join_left_missing(s, d):
    labels = table(s, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return table(s, d, "documents").select("doc_id", "lang").join(labels, "doc_id", "left").select("doc_id", "lang", F.coalesce("quality", F.lit(-1)).alias("quality"))


def join_full(s, d):
    su = table(s, d, "supplier").groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("suppliers"))
    cu = table(s, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("customers"))
    j = su.join(cu, su["s_nationkey"] == cu["c_nationkey"], "full")
    return j.select(F.coalesce("s_nationkey", "c_nationkey").alias("nation"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"), F.coalesce("customers", F.lit(0)).alias("customers"))


def _semi(how):
    return lambda s, d: table(s, d, "documents").select("doc_id", "source").join(table(s, d, "labels").select("doc_id"), "doc_id", how)


BRACKETS = [(1, 10, "low"), (11, 25, "middle"), (26, 50, "high")]


def join_range(s, d):
    """Points in intervals as an equi-join: both sides get the blocks of ten that they touch."""
    b = s.createDataFrame(BRACKETS, "lo long, hi long, bracket string").withColumn("block", F.explode(F.sequence(F.floor(F.col("lo") / 10), F.floor(F.col("hi") / 10))))
    li = table(s, d, "lineitem").select(F.col("l_quantity").cast("long").alias("q")).withColumn("block", F.floor(F.col("q") / 10))
    return li.join(b, "block").filter("q BETWEEN lo AND hi").groupBy("bracket").agg(F.count(F.lit(1)).alias("n"))


def join_interval(s, d):
    """Kernels and covering runs of one user's events that overlap, by blocks of eight positions."""
    seqs = tables.user_events(s, d)
    k = W.kernels(seqs).withColumn("block", F.explode(F.sequence(F.floor(F.col("start") / 8), F.floor(F.col("stop") / 8))))
    f = W.backward_windows(seqs).select("seq_id", F.col("start").alias("b_start"), F.col("stop").alias("b_stop")).withColumn("block", F.explode(F.sequence(F.floor(F.col("b_start") / 8), F.floor(F.col("b_stop") / 8))))
    first = F.greatest(F.floor(F.col("start") / 8), F.floor(F.col("b_start") / 8))  # a pair counts in the first block both touch
    return k.join(f, ["seq_id", "block"]).filter((F.col("start") <= F.col("b_stop")) & (F.col("b_start") <= F.col("stop")) & (F.col("block") == first)).groupBy("seq_id").agg(F.count(F.lit(1)).alias("overlaps"))


def join_asof(s, d):
    """The last view at or before each purchase of a user."""
    e = table(s, d, "events")
    seen = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0))
    return e.withColumn("view_id", seen).filter("event_type = 'purchase'").select("event_id", "user_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


def join_theta(s, d):
    r = table(s, d, "region").select("r_regionkey", "r_name")  # five rows
    q = r.select(F.col("r_regionkey").alias("k2"), F.col("r_name").alias("other"))
    return r.join(F.broadcast(q), F.col("r_regionkey") < F.col("k2")).select("r_name", "other")


def agg_hash(s, d):
    li = table(s, d, "lineitem")
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), _r2(F.sum("l_quantity")).alias("quantity"), _r2(F.avg("l_extendedprice")).alias("price"), F.max("l_discount").alias("most"))


def agg_distinct(s, d):
    return table(s, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


def agg_approx(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median"))


def _levels(kind):
    def run(s, d):
        docs = table(s, d, "documents")
        grouped = docs.cube("lang", "source") if kind == "cube" else docs.rollup("lang", "source")
        return grouped.agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").cast("long").alias("chars"), F.grouping_id().cast("long").alias("level"))

    return run


def grouping_sets(s, d):
    table(s, d, "documents").createOrReplaceTempView("uniqwin_documents")
    return s.sql("SELECT lang, source, count(*) AS n FROM uniqwin_documents GROUP BY GROUPING SETS ((lang), (source), ())")


def pivot(s, d):
    o = table(s, d, "orders")
    return o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).fillna(0)


def win_rank(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return table(s, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("rk"), F.dense_rank().over(Window.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr"), F.ntile(4).over(w).alias("quarter"))


def win_frame(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return table(s, d, "orders").select("o_orderkey", _r2(F.sum("o_totalprice").over(w)).alias("last_three"))


def win_range(s, d):
    e = table(s, d, "events").withColumn("sec", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("sec").rangeBetween(-3_600_000_000, 0)
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("in_hour"))


def win_lead(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


def topk(s, d):
    return table(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_totalprice").limit(10)


def topk_group(s, d):
    w = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return table(s, d, "documents").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("lang", "doc_id", "n_chars", "r")


def _sets(op):
    def run(s, d):
        p = table(s, d, "part")
        a, b = p.filter("p_size <= 25").select("p_brand"), p.filter("p_size > 20").select("p_brand")
        return {"union": lambda: a.union(b).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")), "intersect": lambda: a.intersect(b), "except": lambda: a.exceptAll(b).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))}[op]()

    return run


def string(s, d):
    t = F.coalesce("text", F.lit(""))
    return table(s, d, "documents").select("doc_id", F.lower(F.substring(t, 1, 5)).alias("head"), F.reverse(F.substring(t, 1, 5)).alias("back"), F.instr(t, "the").cast("long").alias("the_at"), F.lpad(F.col("lang"), 4, "*").alias("padded"), F.translate(F.substring(t, 1, 20), "aeiou", "AEIOU").alias("vowels"))


def regex(s, d):
    return table(s, d, "pages").select("page_id", F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), F.regexp_count("html", F.lit(r"<p>")).cast("long").alias("paragraphs"))


def array(s, d):
    words = F.split(F.coalesce("text", F.lit("")), " ")
    lengths = F.transform(words, lambda w: F.length(w))
    return table(s, d, "documents").select("doc_id", F.size(words).cast("long").alias("words"), F.aggregate(lengths, F.lit(0), lambda a, x: a + x).cast("long").alias("letters"), F.array_max(lengths).cast("long").alias("longest"), F.size(F.array_distinct(words)).cast("long").alias("distinct_words"))


def mapped(s, d):
    e = table(s, d, "events")
    codes = F.create_map(*[x for i, t in enumerate(("click", "error", "purchase", "signup", "view")) for x in (F.lit(t), F.lit(i))])
    return e.groupBy("user_id").agg(F.sum(F.element_at(codes, F.col("event_type"))).cast("long").alias("code_sum"))


def json(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), (F.from_json("props", "k int")["k"] * 2).cast("long").alias("k2"))


def date(s, d):
    o = table(s, d, "orders")
    return o.groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count(F.lit(1)).alias("n"))


def math(s, d):
    return table(s, d, "part").select("p_partkey", F.round(F.log("p_retailprice"), 6).alias("ln"), F.round(F.sqrt(F.col("p_size").cast("double")), 6).alias("root"), F.ceil(F.col("p_retailprice") / 100).cast("long").alias("up"), F.pmod(F.col("p_partkey"), F.lit(7)).cast("long").alias("m"))


def agg_more(s, d):
    o = table(s, d, "orders")
    return o.groupBy("o_orderstatus").agg(
        _r2(F.stddev_samp("o_totalprice")).alias("spread"), _r2(F.percentile("o_totalprice", 0.5)).alias("median"), F.min_by("o_custkey", "o_orderkey").alias("first_customer"),
        F.max_by("o_custkey", "o_orderkey").alias("last_customer"), F.count_if(F.col("o_totalprice") > 100_000).alias("dear"),
    )


def win_more(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(s, d, "orders").select("o_orderkey", F.round(F.percent_rank().over(w), 6).alias("place"), F.round(F.cume_dist().over(w), 6).alias("share"), F.nth_value("o_orderkey", 2).over(whole).alias("second"), F.first("o_orderkey").over(whole).alias("first"))


def unpivot(s, d):
    p = table(s, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").cast("double").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "measure", "value")


def intersect_all(s, d):
    p = table(s, d, "part")
    return p.filter("p_size <= 25").select("p_brand").intersectAll(p.filter("p_size > 20").select("p_brand")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


def string_more(s, d):
    return table(s, d, "part").select("p_partkey", F.levenshtein("p_brand", "p_type").cast("long").alias("edits"), F.concat_ws("/", "p_brand", "p_type").alias("joined"), F.repeat(F.substring("p_type", 1, 2), 3).alias("thrice"), F.overlay("p_type", F.lit("##"), 2, 2).alias("masked"))


def array_more(s, d):
    t = F.split("p_type", " ")
    n = F.transform(t, lambda w: F.length(w).cast("long"))
    named = F.map_from_entries(F.arrays_zip(F.array_distinct(t), F.sequence(F.lit(1), F.size(F.array_distinct(t)))))
    return table(s, d, "part").select(
        "p_partkey", F.array_join(F.zip_with(t, n, lambda w, k: F.concat(w, k.cast("string"))), ",").alias("zipped"), F.array_join(F.slice(t, 1, 2), " ").alias("two"), F.size(F.flatten(F.array(t, t))).cast("long").alias("doubled"),
        F.size(F.map_keys(named)).cast("long").alias("kinds"), F.exists(n, lambda k: k > 6).alias("long_word"),
    )


def json_out(s, d):
    return table(s, d, "events").select("event_id", F.to_json(F.struct("user_id", "event_type")).alias("line"), F.schema_of_json(F.lit('{"k": 1}')).alias("kind"))


def date_more(s, d):
    o = table(s, d, "orders")
    return o.groupBy(F.date_trunc("quarter", F.col("o_orderdate")).cast("date").alias("quarter")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff("o_orderdate", F.lit("1992-01-01").cast("date"))).cast("long").alias("days"))


def hashed(s, d):
    key = F.col("p_partkey").cast("string")
    return table(s, d, "part").select("p_partkey", F.md5(key).alias("m"), F.sha2(key, 256).alias("s"))


def sampled(s, d):
    """A tenth of the customers' orders, drawn by the hash of the customer, so that the same ones come at every size."""
    drawn = F.conv(F.substring(F.md5(F.col("o_custkey").cast("string")), 1, 8), 16, 10).cast("long")
    return table(s, d, "orders").filter(drawn % 10 == 0).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


def engines_equal(s, d):
    """Rows in which the closed form and the sweep differ: none."""
    seqs = tables.user_events(s, d)
    a, b = W.answers(seqs).drop("kind"), W.sweep_all(seqs)
    return a.exceptAll(b).union(b.exceptAll(a))


def profile_cube(s, d):
    """Answer lengths of whole documents by language and source, on all levels."""
    lengths = stats.run_histogram(W.runs(tables.documents(s, d))).withColumnRenamed("seq_id", "doc_id")
    return lengths.join(table(s, d, "documents").select("doc_id", "lang", "source"), "doc_id").cube("lang", "source").agg(F.sum("positions").alias("positions"), F.max("len").alias("longest"), F.round(F.sum(F.col("len") * F.col("positions")) / F.sum("positions"), 6).alias("mean"))


QUERIES = {
    "rel_scan_prune": (scan_prune, "SELECT l_orderkey, l_quantity, l_shipdate FROM lineitem WHERE l_shipdate >= '1995-01-01' AND l_shipdate < '1996-01-01'"),
    "rel_case_project": (case_project, "SELECT o_orderkey, CASE WHEN o_totalprice < 50000 THEN 'small' WHEN o_totalprice < 200000 THEN 'medium' ELSE 'large' END AS size, coalesce(nullif(o_orderstatus, 'P'), 'none') AS status FROM orders"),
    "rel_join_broadcast": (join_broadcast, "SELECT r_name, n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL"),
    "rel_join_sortmerge": (join_sortmerge, "SELECT o_orderstatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"),
    "rel_join_shuffle_hash": (join_shuffle_hash, "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL"),
    "rel_join_left_missing": (join_left_missing, "SELECT doc_id, lang, coalesce(quality, -1) AS quality FROM documents LEFT JOIN (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY doc_id) USING (doc_id)"),
    "rel_join_full": (join_full, "SELECT coalesce(s_nationkey, c_nationkey) AS nation, coalesce(suppliers, 0) AS suppliers, coalesce(customers, 0) AS customers FROM (SELECT s_nationkey, count(*) AS suppliers FROM supplier GROUP BY ALL) FULL JOIN (SELECT c_nationkey, count(*) AS customers FROM customer GROUP BY ALL) ON s_nationkey = c_nationkey"),
    "rel_join_semi": (_semi("left_semi"), "SELECT doc_id, source FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)"),
    "rel_join_anti": (_semi("left_anti"), "SELECT doc_id, source FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)"),
    "rel_join_range": (join_range, "SELECT bracket, count(*) AS n FROM lineitem JOIN (VALUES (1, 10, 'low'), (11, 25, 'middle'), (26, 50, 'high')) b(lo, hi, bracket) ON CAST(l_quantity AS BIGINT) BETWEEN lo AND hi GROUP BY bracket"),
    "rel_join_interval": (join_interval, None),
    "rel_join_asof": (join_asof, "SELECT event_id, user_id, coalesce(view_id, -1) AS view_id FROM (SELECT *, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS view_id FROM events) WHERE event_type = 'purchase'"),
    "rel_join_theta": (join_theta, "SELECT a.r_name, b.r_name AS other FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey"),
    "rel_agg_hash": (agg_hash, "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(avg(l_extendedprice), 2) AS price, max(l_discount) AS most FROM lineitem GROUP BY ALL"),
    "rel_agg_distinct": (agg_distinct, "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY ALL"),
    "rel_agg_approx": (agg_approx, None),
    "rel_cube": (_levels("cube"), "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, grouping_id(lang, source) AS level FROM documents GROUP BY CUBE (lang, source)"),
    "rel_rollup": (_levels("rollup"), "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, grouping_id(lang, source) AS level FROM documents GROUP BY ROLLUP (lang, source)"),
    "rel_grouping_sets": (grouping_sets, "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())"),
    "rel_pivot": (pivot, "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY ALL"),
    "rel_win_rank": (win_rank, "SELECT o_custkey, o_orderkey, row_number() OVER w AS rn, rank() OVER p AS rk, dense_rank() OVER p AS dr, ntile(4) OVER w AS quarter FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), p AS (PARTITION BY o_custkey ORDER BY o_orderpriority)"),
    "rel_win_frame": (win_frame, "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS 2 PRECEDING), 2) AS last_three FROM orders"),
    "rel_win_range": (win_range, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS in_hour FROM events"),
    "rel_win_lead": (win_lead, "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
    "rel_topk": (topk, "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
    "rel_topk_group": (topk_group, "SELECT lang, doc_id, n_chars, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS r FROM documents QUALIFY r <= 3"),
    "rel_union": (_sets("union"), "SELECT p_brand, count(*) AS n FROM (SELECT p_brand FROM part WHERE p_size <= 25 UNION ALL SELECT p_brand FROM part WHERE p_size > 20) GROUP BY ALL"),
    "rel_intersect": (_sets("intersect"), "SELECT p_brand FROM part WHERE p_size <= 25 INTERSECT SELECT p_brand FROM part WHERE p_size > 20"),
    "rel_except": (_sets("except"), "SELECT p_brand, count(*) AS n FROM (SELECT p_brand FROM part WHERE p_size <= 25 EXCEPT ALL SELECT p_brand FROM part WHERE p_size > 20) GROUP BY ALL"),
    "rel_string": (string, "SELECT doc_id, lower(substring(text, 1, 5)) AS head, reverse(substring(text, 1, 5)) AS back, instr(text, 'the') AS the_at, lpad(lang, 4, '*') AS padded, translate(substring(text, 1, 20), 'aeiou', 'AEIOU') AS vowels FROM documents"),
    "rel_regex": (regex, "SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, len(regexp_extract_all(html, '<p>')) AS paragraphs FROM pages"),
    "rel_array": (array, "WITH w AS (SELECT doc_id, string_split(text, ' ') AS w FROM documents) SELECT doc_id, len(w) AS words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS letters, list_max(list_transform(w, lambda x: length(x))) AS longest, len(list_distinct(w)) AS distinct_words FROM w"),
    "rel_map": (mapped, "SELECT user_id, CAST(sum(CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 ELSE 4 END) AS BIGINT) AS code_sum FROM events GROUP BY ALL"),
    "rel_json": (json, "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k, 2 * CAST(props->>'$.k' AS BIGINT) AS k2 FROM events"),
    "rel_date": (date, "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ALL"),
    "rel_math": (math, "SELECT p_partkey, round(ln(p_retailprice), 6) AS ln, round(sqrt(p_size), 6) AS root, CAST(ceil(p_retailprice / 100) AS BIGINT) AS up, p_partkey % 7 AS m FROM part"),
    "rel_agg_more": (agg_more, "SELECT o_orderstatus, round(stddev_samp(o_totalprice), 2) AS spread, round(quantile_cont(o_totalprice, 0.5), 2) AS median, arg_min(o_custkey, o_orderkey) AS first_customer, arg_max(o_custkey, o_orderkey) AS last_customer, count(*) FILTER (o_totalprice > 100000) AS dear FROM orders GROUP BY ALL"),
    "rel_win_more": (win_more, "SELECT o_orderkey, round(percent_rank() OVER w, 6) AS place, round(cume_dist() OVER w, 6) AS share, nth_value(o_orderkey, 2) OVER a AS second, first_value(o_orderkey) OVER a AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), a AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"),
    "rel_unpivot": (unpivot, "SELECT p_partkey, 'size' AS measure, CAST(p_size AS DOUBLE) AS value FROM part UNION ALL SELECT p_partkey, 'price', CAST(p_retailprice AS DOUBLE) FROM part"),
    "rel_intersect_all": (intersect_all, "SELECT p_brand, count(*) AS n FROM (SELECT p_brand FROM part WHERE p_size <= 25 INTERSECT ALL SELECT p_brand FROM part WHERE p_size > 20) GROUP BY ALL"),
    "rel_string_more": (string_more, "SELECT p_partkey, levenshtein(p_brand, p_type) AS edits, concat_ws('/', p_brand, p_type) AS joined, repeat(substring(p_type, 1, 2), 3) AS thrice, substring(p_type, 1, 1) || '##' || substring(p_type, 4) AS masked FROM part"),
    "rel_array_more": (array_more, "WITH t AS (SELECT p_partkey, string_split(p_type, ' ') AS t FROM part) SELECT p_partkey, array_to_string(list_transform(t, lambda w: w || length(w)), ',') AS zipped, array_to_string(t[1:2], ' ') AS two, 2 * len(t) AS doubled, len(list_distinct(t)) AS kinds, list_max(list_transform(t, lambda w: length(w))) > 6 AS long_word FROM t"),
    "rel_json_out": (json_out, "SELECT event_id, '{\"user_id\":' || user_id || ',\"event_type\":\"' || event_type || '\"}' AS line, 'STRUCT<k: BIGINT>' AS kind FROM events"),
    "rel_date_more": (date_more, "SELECT CAST(date_trunc('quarter', o_orderdate) AS DATE) AS quarter, count(*) AS n, max(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS days FROM orders GROUP BY ALL"),
    "rel_hash": (hashed, "SELECT p_partkey, md5(CAST(p_partkey AS VARCHAR)) AS m, sha256(CAST(p_partkey AS VARCHAR)) AS s FROM part"),
    "rel_sample": (sampled, "SELECT o_custkey, count(*) AS n FROM orders WHERE CAST('0x' || substr(md5(CAST(o_custkey AS VARCHAR)), 1, 8) AS BIGINT) % 10 = 0 GROUP BY ALL"),
    "engines_equal_events": (engines_equal, "SELECT user_id AS seq_id, user_id AS pos, user_id AS start, user_id AS stop, user_id AS len FROM events WHERE false"),
    "profile_cube_docs": (profile_cube, None),
}
