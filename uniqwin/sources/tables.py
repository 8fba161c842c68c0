"""Tables as sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from uniqwin.operators import encode
from uniqwin.plans import blocks

#: Total order of lineitem; shorter keys have ties.
LINEITEM_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode.from_texts(table(spark, sf_dir, "documents"), "doc_id")


def benchmark(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode.from_texts(table(spark, sf_dir, "benchmark"), "item_id")


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One sequence per conversation: its turns in order, joined by newlines."""
    t = table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("seq_id"), "turn", F.coalesce("text", F.lit("")).alias("t"))
    return t.groupBy("seq_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "t"))), lambda x: x["t"]), "\n").alias("text"))


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page source without tags, white space collapsed."""
    plain = F.regexp_replace(F.regexp_replace(F.coalesce("html", F.lit("")), r"(?s)<(script|style)\b.*?</\1\s*>|<[^>]*>", " "), r"\s+", " ")
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("seq_id"), F.trim(plain).alias("text"))


def event_letter():
    return F.upper(F.substring("event_type", 1, 1))


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One sequence per user: the first letters of the event types, in order of time."""
    return encode.from_rows(table(spark, sf_dir, "events"), F.col("user_id"), ["ts", "event_id"], event_letter())


def event_blocks(spark: SparkSession, sf_dir: str, block_symbols: int = 65_536) -> DataFrame:
    """All events as one sequence, in order of time."""
    return blocks.from_rows(table(spark, sf_dir, "events"), ["ts", "event_id"], event_letter(), block_symbols)


def order_blocks(spark: SparkSession, sf_dir: str, block_symbols: int = 65_536) -> DataFrame:
    return blocks.from_rows(table(spark, sf_dir, "orders"), ["o_orderkey"], F.col("o_orderstatus"), block_symbols)


def flag_blocks(spark: SparkSession, sf_dir: str, block_symbols: int = 65_536) -> DataFrame:
    """The six combinations of return flag and line status, as letters."""
    both = F.concat("l_returnflag", "l_linestatus")
    return blocks.from_rows(table(spark, sf_dir, "lineitem"), LINEITEM_ORDER, encode.letters(both, ["AF", "AO", "NF", "NO", "RF", "RO"]), block_symbols)


def quantity_blocks(spark: SparkSession, sf_dir: str, sigma: int, block_symbols: int = 65_536) -> DataFrame:
    symbol = F.char(F.lit(97) + (F.col("l_quantity").cast("int") % sigma))
    return blocks.from_rows(table(spark, sf_dir, "lineitem"), LINEITEM_ORDER, symbol, block_symbols, sigma)


def language_blocks(spark: SparkSession, sf_dir: str, block_symbols: int = 65_536) -> DataFrame:
    """Per language, all normalised documents in order of doc_id as one sequence; seq_id: place of the language's code."""
    docs = table(spark, sf_dir, "documents")
    place = F.ascii("lang") * 256 + F.ascii(F.substring("lang", 2, 1))
    return blocks.from_texts(docs, place, "doc_id", encode.normalise(F.coalesce("text", F.lit(""))), block_symbols)
