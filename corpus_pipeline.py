"""Cleaning pipeline over ``documents``: each stage works on all that the one before kept.

1. toxicity: documents that the ordinal model rejects go.
2. exact dedup: of equal texts the longest original of smallest doc_id stays.
3. Jaccard join: of each component of near copies (five-word shingles, similarity of 0.8
   or more) the document of smallest doc_id stays.
4. decontamination: documents that hold a benchmark item, verbatim or re-parameterised, go.
5. encoding: token ids of what is left, and digests of them and of their decoding.

The stages take (spark, docs, sf_dir); all but the last return the columns of documents. SQL can't
express the fitted model, so ORACLE_SQL is None; tests hold the stages against brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from uniqwin.llm import bpe, exact_dedup, jaccard_join, templates, toxicity
from uniqwin.llm.common import materialise, table

#: Shingle length and percentage of the near-copy stage.
NEAR_SHINGLE, NEAR_PERCENT = 5, 80


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.drop_toxic(docs, toxicity.train(docs, table(spark, sf_dir, "labels")))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_exact(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.drop_linked(docs, NEAR_SHINGLE, NEAR_PERCENT)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return templates.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(docs).drop("decoded")


STAGES = [
    ("toxicity", reject_toxic),
    ("exact dedup", drop_exact_copies),
    ("Jaccard join", drop_near_copies),
    ("benchmark decontamination", drop_benchmark),
    ("BPE encoding", encode),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
