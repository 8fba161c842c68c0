"""Removal of repeated byte strings by prefix-free parsing.

Triggers: a 100-byte string of smallest rolling hash among the 301 inside of a 400-byte
window ends a phrase's choice (see ``repeats``), so that equal windows are cut alike
wherever they stand; phrases overlap so far that each 400-byte string lies inside of one, which makes them prefix-free for
strings of that length. The parse is each document's phrases, the dictionary is the set of distinct phrases with their
frequency in the parse. A phrase that the parse has twice repeats whole. For the rest, the suffixes of the dictionary's
phrases are sorted as far as 400 bytes (``suffix_order``, by doubling of ranks): equal neighbours in that order are
strings of 400 bytes that the corpus has twice, as the frequency of a string is the sum of those of the phrases it stands in. Only
suffixes of phrases that share a trigger can be equal so far, so the order is made trigger by trigger, in tasks of bounded size, of
distinct phrases only: copies cost nothing. Where a trigger has over ``ORDERED`` phrases, they are extended from it byte by byte, and
triggers with more phrases than a task takes are counted by window (see ``repeats``). ``order`` builds the complete suffix array from the suffix arrays of dictionary and parse, for texts that
fit one task; tests hold it against sorting.

Every byte covered by a 400-byte string that also starts anywhere else, in the same document or
another, goes; matches never cross documents. Null texts are empty. A text shorter than
400 bytes loses nothing. Repeated rows are each other's copies, also those of null doc_id. An empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm import rolling
from uniqwin.llm.common import doc_texts, table
from uniqwin.llm.repeats import NULL_ID, Rule, byte_units, extended, marked, runs

LENGTH, TRIGGER = 400, 100
#: Phrases of a trigger up to which their suffixes are ordered. More are extended from the trigger byte by byte, in less memory: 300 numbers a phrase each way.
ORDERED = 1024


def _write(raw: bytes, marks: np.ndarray, units, at: int, byte: int) -> tuple:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], marks.view(np.int8), [0]])))
    starts, stops = edge[::2], edge[1::2]
    left = np.frombuffer(raw, dtype=np.uint8)[~marks].tobytes()
    return hashlib.sha256(raw).hexdigest(), int(marks.sum()), len(starts), hashlib.sha256(left).hexdigest(), list(zip(starts.tolist(), stops.tolist(), strict=True))


def _phrase(buf: np.ndarray, units, a: int, b: int) -> bytes:
    return buf[a:b].tobytes()


def suffix_order(texts: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, place, rank) of every suffix of at least ``length`` bytes: its rank by its first ``length`` bytes, equals having one rank.

    Ranks of the first h bytes give those of the first 2h, as pairs of the rank here and h bytes on.
    """
    size = np.array([len(t) for t in texts], dtype=np.int64)
    stop = np.cumsum(size)
    buf = np.frombuffer(b"".join(texts), dtype=np.uint8)
    owner = np.repeat(np.arange(len(texts)), size)
    left = stop[owner] - np.arange(len(buf))  # bytes from here to the end of the text
    have = min(8, length)
    rank = rolling.eights(buf)[: len(buf)].byteswap() >> rolling.U64(64 - 8 * have)
    at = np.flatnonzero(left >= have)
    full = np.full(len(buf), -1, dtype=np.int64)
    full[at] = np.unique(rank[at], return_inverse=True)[1]
    while have < length:
        step = min(have, length - have)
        at = at[left[at] >= have + step]
        pair = (full[at].astype(rolling.U64) << rolling.U64(32)) | full[at + step].astype(rolling.U64)
        new = np.full(len(buf), -1, dtype=np.int64)
        new[at] = np.unique(pair, return_inverse=True)[1]
        full, have = new, have + step
    return owner[at], at - (stop - size)[owner[at]], full[at]


def _compare(length: int, k: int):
    def by_order(texts: list[bytes]):
        owner, at, rank = suffix_order(texts, length)
        several = np.bincount(rank) > 1 if len(rank) else np.zeros(0, dtype=bool)
        return runs(several[rank], owner, at)

    def by_extension(texts: list[bytes], place: np.ndarray, seed: np.ndarray):
        size = np.array([len(t) for t in texts], dtype=np.int64)
        begin, buf = np.cumsum(size) - size, np.frombuffer(b"".join(texts), dtype=np.uint8)

        def byte(j: int) -> np.ndarray:
            at = place + j
            ok = (at >= 0) & (at < size)
            return np.where(ok, buf[np.where(ok, begin + at, 0)].astype(np.int64), -1)

        return extended(byte, place, seed, length, k, lambda match, at: (np.bincount(match) > 1)[match] if len(match) else match > 0)

    def compare(texts: list[bytes], place: np.ndarray, seed: np.ndarray, ids: np.ndarray):
        _, kind, count = np.unique(seed, return_inverse=True, return_counts=True)
        out = []
        for large in (False, True):
            at = np.flatnonzero((count[kind] > ORDERED) == large)
            if len(at):
                own = [texts[i] for i in at.tolist()]
                which, first, stop = by_extension(own, place[at], seed[at]) if large else by_order(own)
                out.append((at[which], first, stop))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    return compare


def removed_spans(docs: DataFrame, length: int = LENGTH, trigger: int = TRIGGER) -> DataFrame:
    """(doc_id, base_sha256, n_removed, n_spans, kept_sha256, spans) of the documents that lose bytes; spans: [start, stop) in bytes."""
    schema = "doc_id long, base_sha256 string, n_removed long, n_spans long, kept_sha256 string, spans array<array<long>>"
    return marked(docs, Rule(byte_units, length, trigger, False, _compare(length, trigger), _phrase, True), _write, schema)


def drop_repeats(docs: DataFrame, length: int = LENGTH, trigger: int = TRIGGER) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    raw = F.col("text").cast("binary")
    base = doc_texts(docs).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID))).select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), F.sha2(raw, 256).alias("base_sha256"))
    changed = removed_spans(docs, length, trigger).drop("spans").dropDuplicates(["doc_id", "base_sha256"])
    return base.join(changed.withColumnRenamed("kept_sha256", "left_sha256").hint("merge"), ["doc_id", "base_sha256"], "left").select(
        F.nullif("doc_id", F.lit(NULL_ID)).alias("doc_id"), "n_bytes", F.coalesce("n_removed", F.lit(0)).alias("n_removed"), F.coalesce("n_spans", F.lit(0)).alias("n_spans"), F.coalesce("left_sha256", "base_sha256").alias("kept_sha256")
    )


def phrases(text: bytes, window: int = 10, modulus: int = 16) -> list[bytes]:
    """Cut a text after each trigger, a ``window``-byte string whose hash is 0 modulo ``modulus``; phrases overlap by it."""
    n = len(text)
    if n <= window:
        return [text] if text else []
    at = np.arange(n - window + 1)
    hashes = rolling.byte_prefix(np.frombuffer(text, dtype=np.uint8)).of(at, at + window)
    cuts = [int(c) for c in np.flatnonzero(hashes % rolling.U64(modulus) == 0) if 0 < c < n - window]
    return [text[a : b + window] for a, b in zip([0, *cuts], [*cuts, n - window], strict=True)]


def order(text: bytes, window: int = 10, modulus: int = 16) -> list[int]:
    """The suffix array of ``text``, from the suffix arrays of the dictionary of its phrases and of its parse.

    A suffix is a proper suffix of the phrase it starts in, followed by the parse from the next
    phrase on. As no such phrase suffix longer than the trigger is a prefix of another, phrase suffixes
    decide first, and the rank of the rest of the parse decides among equals.
    """
    parse = phrases(text, window, modulus)
    if not parse:
        return []
    rank = {p: i for i, p in enumerate(sorted(set(parse)))}
    names = [rank[p] for p in parse]
    following = parse_ranks(names)
    tail = (*following[1:], -1)
    suffixes, at = [], 0
    for k, p in enumerate(parse):
        final = k == len(parse) - 1
        own = len(p) if final else len(p) - window
        suffixes += [(p[i:], tail[k], at + i) for i in range(own)]
        at += own
    return [place for *_, place in sorted(suffixes)]


def parse_ranks(names: list[int]) -> list[int]:
    """Rank of every suffix of a sequence, by doubling."""
    rank, step, n = names, 1, len(names)
    while True:
        pairs = [(rank[i], rank[i + step] if i + step < n else -1) for i in range(n)]
        place = {p: i for i, p in enumerate(sorted(set(pairs)))}
        rank = [place[p] for p in pairs]
        if len(place) == n or step >= n:
            return rank
        step *= 2


def op3_prefix_free(spark, sf_dir):
    """Bytes that repeat, over the whole documents table."""
    return drop_repeats(table(spark, sf_dir, "documents"))
