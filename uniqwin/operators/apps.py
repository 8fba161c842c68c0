"""Applications: concordance, snippets, event contexts, signatures, null-model verdicts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uniqwin.operators import stats
from uniqwin.operators import windows as W


def keyword_points(seqs: DataFrame, keywords: list[str]) -> DataFrame:
    """(seq_id, pos, word): first character of every whole-word occurrence; a fixed short list of words."""
    return stats_words(seqs).filter(F.col("word").isin(keywords)).select("seq_id", F.col("start").alias("pos"), "word")


def stats_words(seqs: DataFrame) -> DataFrame:
    from uniqwin.operators.encode import words

    return words(seqs)


def concordance(seqs: DataFrame, keywords: list[str]) -> DataFrame:
    """(seq_id, pos, word, start, stop, len, n_words, snippet): the shortest unique context of each whole-word occurrence.

    n_words: the words that the context touches, as widened to whole words.
    """
    return W.word_contexts(seqs, keywords)


def keyword_profile(found: DataFrame) -> DataFrame:
    """(word, n_words, positions, frequency, longest) of a concordance: the distribution of lengths in words."""
    by = Window.partitionBy("word")
    grouped = found.groupBy("word", "n_words").agg(F.count(F.lit(1)).alias("positions"))
    return grouped.withColumn("frequency", F.sum("positions").over(by)).withColumn("longest", F.max("n_words").over(by))


def longest_examples(found: DataFrame, k: int = 3) -> DataFrame:
    """The k longest contexts of each word."""
    order = Window.partitionBy("word").orderBy(F.desc("n_words"), F.desc("len"), "seq_id", "pos")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def highlight(seqs: DataFrame, answers: DataFrame, left: str = "[", right: str = "]") -> DataFrame:
    """(seq_id, pos, marked): the sequence with the answer's window between marks."""
    joined = answers.join(seqs.select("seq_id", "text"), "seq_id")
    piece = lambda a, b: F.col("text").substr(a.cast("int"), b.cast("int"))
    marked = F.concat(piece(F.lit(1), F.col("start") - 1), F.lit(left), piece(F.col("start"), F.col("len")), F.lit(right), piece(F.col("stop") + 1, F.length("text") - F.col("stop")))
    return joined.select("seq_id", "pos", marked.alias("marked"))


def fixed_snippets(seqs: DataFrame, queries: DataFrame, width: int) -> DataFrame:
    """(seq_id, pos, snippet, n): fixed windows centred on the queries, and how many queries share the snippet."""
    joined = queries.join(seqs.select("seq_id", "text"), "seq_id")
    start = F.greatest(F.col("pos") - width // 2, F.lit(1))
    cut = joined.select("seq_id", "pos", F.col("text").substr(start.cast("int"), F.lit(width)).alias("snippet"))
    return cut.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("snippet")))


def ambiguous_share(snippets: DataFrame) -> DataFrame:
    return snippets.agg(F.count(F.lit(1)).alias("queries"), F.sum(F.when(F.col("n") > 1, 1).otherwise(0)).cast("long").alias("ambiguous"))


def event_context(seqs: DataFrame, symbol: str) -> DataFrame:
    """Leftmost answers at the positions that hold a symbol, with the context itself."""
    points = W.find_occurrences(seqs, [symbol]).select("seq_id", "pos")
    joined = W.answers_at(seqs, points).join(seqs.select("seq_id", "text"), "seq_id")
    return joined.select("seq_id", "pos", "start", "stop", "len", F.col("text").substr(F.col("start").cast("int"), F.col("len").cast("int")).alias("context"))


def signatures(seqs: DataFrame, group: DataFrame, longest: int = 12) -> DataFrame:
    """(group, len, content): the shortest strings of a group's sequences that no other group has, up to ``longest`` symbols.

    ``group``: (seq_id, group). All strings of the length are counted with partial aggregation, length by length, and
    a group is done at the first length that gives one; a group without any has no row.
    """
    text = seqs.join(group, "seq_id").select("group", "text").filter("text <> ''")
    sizes = text.select("group", "text", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), F.length("text")))).alias("len"))
    grams = sizes.select("group", "len", F.explode(F.transform(F.sequence(F.lit(1), F.length("text") - F.col("len") + 1), lambda i: F.col("text").substr(i, F.col("len")))).alias("content"))
    own = grams.groupBy("len", "content").agg(F.min("group").alias("group"), F.max("group").alias("other")).filter(F.col("group") == F.col("other"))
    least = own.withColumn("least", F.min("len").over(Window.partitionBy("group"))).filter("len = least")
    return least.select("group", F.col("len").cast("long").alias("len"), "content")


def primer_candidates(found: DataFrame, low: int, high: int) -> DataFrame:
    return found.filter(F.col("len").between(low, high))


def histogram_band(samples: DataFrame) -> DataFrame:
    """(seq_id, len, low, high, mean, sd, low_normal, high_normal) of positions per length over null samples (seq_id, sample, text).

    low and high are the 2.5 and 97.5 percentiles; the normal variant is mean -+ 1.96 sd. A length that a sample lacks counts 0.
    """
    keyed = samples.withColumn("key", F.xxhash64("seq_id", "sample"))
    lengths = stats.run_histogram(W.runs(keyed.select(F.col("key").alias("seq_id"), "text"))).withColumnRenamed("seq_id", "key")
    n = samples.groupBy("seq_id").agg(F.count_distinct("sample").alias("n"))
    per = lengths.join(keyed.select("key", "seq_id"), "key").groupBy("seq_id", "len").agg(F.array_sort(F.collect_list("positions")).alias("v")).join(n, "seq_id")
    full = F.concat(F.array_repeat(F.lit(0).cast("long"), (F.col("n") - F.size("v")).cast("int")), "v")
    at = lambda q: F.element_at("f", (F.floor((F.col("n") - 1) * q) + 1).cast("int"))
    mean = F.aggregate("f", F.lit(0.0), lambda a, x: a + x) / F.col("n")
    out = per.withColumn("f", full).withColumn("low", at(0.025)).withColumn("high", at(0.975)).withColumn("mean", mean)
    sd = F.sqrt(F.aggregate("f", F.lit(0.0), lambda a, x: a + (x - F.col("mean")) * (x - F.col("mean"))) / F.col("n"))
    return out.withColumn("sd", sd).select("seq_id", "len", "low", "high", "mean", "sd", (F.col("mean") - 1.96 * F.col("sd")).alias("low_normal"), (F.col("mean") + 1.96 * F.col("sd")).alias("high_normal"))


def band_verdict(observed: DataFrame, band: DataFrame) -> DataFrame:
    """(seq_id, len, positions, low, high, inside) over all lengths of either side."""
    joined = observed.join(band.select("seq_id", "len", "low", "high", "mean"), ["seq_id", "len"], "full").fillna(0, ["positions", "low", "high", "mean"])
    return joined.withColumn("inside", F.col("positions").between(F.col("low"), F.col("high")))


def band_distance(verdict: DataFrame) -> DataFrame:
    """(seq_id, distance, outside): L1 distance of the observed histogram from the model's mean, and lengths outside of the band."""
    return verdict.groupBy("seq_id").agg(F.sum(F.abs(F.col("positions") - F.col("mean"))).alias("distance"), F.sum(F.when(F.col("inside"), 0).otherwise(1)).cast("long").alias("outside"))
