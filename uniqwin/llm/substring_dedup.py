"""Removal of repeated word passages by seed and extend.

Anchors are winnowed: of the 5-word anchors inside each 13-word window the one with
the smallest hash. Documents meet at equal anchors, each distinct text around an anchor once, with its smallest document. From
the anchor, matches are extended word by word both ways: texts that agree on i words to the left are one class
of the i-th left extension, and likewise to the right, so that a class of i words to the left and 13 - 5 - i to the
right is a match of 13 words (``extended``). Neighbouring matches join to maximal repeats. No pair of documents
is ever formed: an anchor with m different texts around it costs m rows and 9 classes of each.

A word goes if a window of 13 words that covers it also starts in a document with a smaller doc_id.
Words are runs of anything but space and \\x09-\\x0D, unchanged. Null texts have none; a
document of fewer words than a window loses nothing; rows with one doc_id are one document, null being one and the largest.
An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm.common import doc_texts, lean, table
from uniqwin.llm.repeats import NULL_ID, Rule, extended, marked, word_units

LENGTH, SEED = 13, 5
#: Bytes of a word beyond which its digest stands for it where texts are compared.
LONG = 100


def _write(raw: bytes, marks: np.ndarray, units, at: int, byte: int) -> tuple:
    words = raw.split()
    left = [w for w, goes in zip(words, marks.tolist(), strict=True) if not goes]
    edge = np.flatnonzero(np.diff(np.concatenate([[0], marks.view(np.int8), [0]])))
    return hashlib.sha256(b" ".join(words)).hexdigest(), int(marks.sum()), hashlib.sha256(b" ".join(left)).hexdigest(), list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


def _phrase(buf: np.ndarray, units, a: int, b: int) -> bytes:
    """Words a..b-1, each on a line; a very long word is named by its digest, marked by a tab, which no word holds."""
    words = [buf[x:y].tobytes() for x, y in zip(units.starts[a:b].tolist(), units.stops[a:b].tolist(), strict=True)]
    return b"\n".join([w if len(w) <= LONG else b"\t" + hashlib.sha256(w).hexdigest().encode() for w in words])


def _compare(length: int, k: int):
    def compare(texts: list[bytes], place: np.ndarray, seed: np.ndarray, ids: np.ndarray):
        number: dict[bytes, int] = {}
        lines = [[number.setdefault(w, len(number)) for w in t.split(b"\n")] for t in texts]
        size = np.array([len(x) for x in lines], dtype=np.int64)
        words = np.array([w for x in lines for w in x], dtype=np.int64)
        begin = np.cumsum(size) - size

        def word(j: int) -> np.ndarray:
            at = place + j
            ok = (at >= 0) & (at < size)
            return np.where(ok, words[np.where(ok, begin + at, 0)], -1)

        def earlier(match: np.ndarray, at: np.ndarray) -> np.ndarray:
            least = np.full(int(match.max(initial=-1)) + 1, np.iinfo(np.int64).max)
            np.minimum.at(least, match, ids[at])
            return least[match] < ids[at]

        return extended(word, place, seed, length, k, earlier)

    return compare


def removed_passages(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """(doc_id, base_sha256, n_removed, kept_sha256, spans) of the documents that lose words; spans: [start, stop) in words."""
    schema = "doc_id long, base_sha256 string, n_removed long, kept_sha256 string, spans array<array<long>>"
    return marked(docs, Rule(word_units, length, seed, True, _compare(length, seed), _phrase, False), _write, schema)


def _words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = []
        for cell in batch.column(1):
            words = cell.as_buffer().to_pybytes().split()
            rows.append((len(words), hashlib.sha256(b" ".join(words)).hexdigest()))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([n for n, _ in rows], pa.int64()), pa.array([s for _, s in rows], pa.string())], ["doc_id", "n_words", "base_sha256"])


def drop_passages(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_words, n_removed, kept_sha256."""
    base = doc_texts(docs).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID))).mapInArrow(lean(_words), "doc_id long, n_words long, base_sha256 string")
    changed = removed_passages(docs, length, seed).drop("spans").dropDuplicates(["doc_id", "base_sha256"])
    return base.join(changed.withColumnRenamed("kept_sha256", "left_sha256").hint("merge"), ["doc_id", "base_sha256"], "left").select(
        F.nullif("doc_id", F.lit(NULL_ID)).alias("doc_id"), "n_words", F.coalesce("n_removed", F.lit(0)).alias("n_removed"), F.coalesce("left_sha256", "base_sha256").alias("kept_sha256")
    )


def op4_seed_extend(spark, sf_dir):
    """Words that repeat a passage of an earlier document, over the whole documents table."""
    return drop_passages(table(spark, sf_dir, "documents"))
