"""Exact Jaccard join of word-shingle sets with a token-group matrix.

Documents with equal sets are one set. Sets are partitioned into groups of similar ones, a group
keeps the union of its members' tokens, and only (query, group) pairs whose overlap can reach the
threshold are opened and compared in full. It works on two levels:

* Over the corpus, the matrix holds composite tokens. Two sets of Jaccard similarity t differ in
  at most (1 - t) / (1 + t) * (|x| + |y|) tokens, so if the tokens are dealt by hash to about as many
  parts, many parts are equal in both (see ``dealing``: a linked pair lacks one with a chance of
  e**-21). A part's content, hashed, is a composite token; parts of very few tokens are left out, as
  unlike sets could have them in common. The number of parts depends on size, so a set
  deals its tokens for its own class of sizes and for the class below. Sets that share
  composite tokens, directly or through others, form a group, which no link leaves.
* Inside a group, members are put into blocks of bounded numbers of sets and tokens. Within
  a pair of blocks, subgroups of 64 neighbours have their unions as rows of the matrix; the overlap
  of a query with a union bounds its overlap with every member, and only members of qualifying
  subgroups are counted, by matrix products.

A task returns a spanning forest of its links, never all pairs, and the components of the
forests are the result. No set has a cap on partners.

Null texts and texts without words have the empty set, which is linked with nothing, itself
included; repeated rows are linked as equal sets. A text of fewer words than a shingle is one token.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uniqwin.llm import rolling
from uniqwin.llm.common import doc_texts, lean, materialise, numbered, table
from uniqwin.llm.components import components
from uniqwin.llm.groups import grouped_links

#: A link needs 100 * intersection >= PERCENT * union.
PERCENT, SHINGLE = 90, 3


def shingles(buf: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct (row, token) of the texts of a slice."""
    lower = rolling.LOWER[buf]
    starts, stops, rows = rolling.words(lower, offsets)
    words = rolling.names(lower, starts, stops)
    cut = rolling.ends(rows, len(offsets) - 1)
    at = np.flatnonzero(rows[: len(rows) - k + 1] == rows[k - 1 :]) if len(rows) >= k else np.zeros(0, dtype=np.int64)
    short = np.flatnonzero((np.diff(cut) > 0) & (np.diff(cut) < k))
    few = [short[np.diff(cut)[short] == n] for n in range(1, k)]
    owner = np.concatenate([rows[at], *few])
    token = np.concatenate([rolling.grams(words, at, k), *(rolling.grams(words, cut[f], n) for n, f in enumerate(few, 1))])
    bits = rolling.U64(max(1, int(len(offsets)).bit_length()))
    order = np.argsort((owner.astype(rolling.U64) << (rolling.U64(64) - bits)) | (token >> bits))
    owner, token = owner[order], token[order]
    new = np.ones(len(token), dtype=bool)
    new[1:] = (token[1:] != token[:-1]) | (owner[1:] != owner[:-1])
    return owner[new], token[new]


def size_classes(percent: int, most: int) -> np.ndarray:
    """Smallest size of each class: sets of linked sizes are in one class or in neighbouring ones. Below the first, links are equalities."""
    bounds = [-(-percent // (100 - percent))]
    while bounds[-1] <= most:
        bounds.append(bounds[-1] * 100 // percent + 1)
    return np.array([*bounds, bounds[-1] * 100 // percent + 1], dtype=np.int64)


#: Expected number of equal large parts of a pair just at the threshold: e**-21 is the chance that it has none.
SURE = 21.0


@lru_cache(maxsize=64)
def dealing(percent: int, classes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(parts, repeats, least): into how many parts a set deals its tokens, how many times, and from which size a part counts.

    For a class as the smaller set's. A linked pair differs in at most ``most`` tokens, so of p parts
    about p * exp(-most / p) are equal, and those of at least ``least`` tokens count. The
    fewest parts are taken with which SURE of them can be expected; where no number of parts gives that,
    the dealing is repeated.
    """
    bounds = size_classes(percent, 1)
    while len(bounds) <= classes:
        bounds = np.append(bounds, bounds[-1] * 100 // percent + 1)
    out = []
    for smaller in bounds[1 : classes + 1] - 1:
        both = smaller + smaller * 100 // percent
        most = both * (100 - percent) // (100 + percent)
        p = np.arange(1, max(2, int(1.3 * most)) + 2)
        mean = (both - most) / 2 / p
        equal = p * np.exp(-most / p)
        best = None
        for least in (3, 2, 1):
            few = np.exp(-mean) * sum(mean**i / math.factorial(i) for i in range(least))
            good = equal * (1 - few)
            repeats = np.ceil((SURE if smaller > 40 else 1.5 * SURE) / np.maximum(good, 1e-9))
            i = int(np.argmin(repeats * p))
            cost = repeats[i] * p[i]
            if best is None or cost < 0.8 * best[0]:
                best = (cost, p[i], repeats[i], least)
        out.append(best[1:])
    parts, repeats, least = (np.array(x, dtype=np.int64) for x in zip(*out, strict=True))
    return parts, repeats, least


def set_digests(owner: np.ndarray, token: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Size of each row's set and two hashes of it."""
    size = np.bincount(owner, minlength=n)
    sums = []
    for salt in (0x51ED27, 0xA2B3C4D5E6):
        total = np.zeros(n, dtype=rolling.U64)
        np.add.at(total, owner, rolling.mix(token ^ rolling.U64(salt)))
        sums.append(rolling.mix(total + size.astype(rolling.U64)))
    return size, sums[0], sums[1]


def documents_sets(texts: DataFrame, k: int) -> DataFrame:
    """(doc_id, n_shingles, set, set2): size and hashes of each row's set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, buf, offsets in rolling.slices(batch.column(1)):
                n = len(offsets) - 1
                size, one, two = set_digests(*shingles(buf, offsets, k), n)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, n), pa.array(size), pa.array(rolling.signed(one)), pa.array(rolling.signed(two))], ["doc_id", "n_shingles", "set", "set2"])

    return texts.mapInArrow(lean(run), "doc_id long, n_shingles long, set long, set2 long")


def composite_tokens(texts: DataFrame, k: int, percent: int) -> DataFrame:
    """(part, set): the composite tokens of each distinct set of a slice."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, buf, offsets in rolling.slices(batch.column(1)):
                n = len(offsets) - 1
                owner, token = shingles(buf, offsets, k)
                size, key, _ = set_digests(owner, token, n)
                bounds = size_classes(percent, int(size.max(initial=0)))
                parts, repeats, least = dealing(percent, len(bounds) - 1)
                own = np.searchsorted(bounds, size, side="right") - 1
                first = np.zeros(n, dtype=bool)
                first[np.unique(key, return_index=True)[1]] = True
                for shift in (0, 1):
                    kind = own - shift
                    use = first & (kind >= 0)
                    times = np.where(use, repeats[np.maximum(kind, 0)], 0)
                    for again in range(int(times.max(initial=0))):
                        count = np.where(times > again, parts[np.maximum(kind, 0)], 0)
                        base = np.append(0, np.cumsum(count))
                        inside = count[owner] > 0
                        who, what = owner[inside], token[inside]
                        dealt = rolling.mix(what ^ rolling.U64(again)) if again else what
                        place = base[who] + (((dealt >> rolling.U64(32)) * count[who].astype(rolling.U64)) >> rolling.U64(32)).astype(np.int64)
                        total = np.zeros(base[-1], dtype=rolling.U64)
                        np.add.at(total, place, rolling.mix(what))
                        row = np.repeat(np.arange(n), count)
                        full = np.flatnonzero(np.bincount(place, minlength=base[-1]) >= least[kind[row]])
                        row, number, total = row[full], full - base[row[full]], total[full]
                        name = ((kind[row] * 64 + again).astype(rolling.U64) << rolling.U64(32)) + number.astype(rolling.U64)
                        yield pa.RecordBatch.from_arrays([pa.array(rolling.signed(rolling.mix(total ^ rolling.mix(name)))), pa.array(rolling.signed(key[row]))], ["part", "set"])

    return texts.mapInArrow(lean(run), "part long, set long")


def linked_sets(texts: DataFrame, sets: DataFrame, k: int, percent: int) -> DataFrame:
    """(set, component): components of linked sets of more than one member."""
    part = Window.partitionBy("part")
    edges = composite_tokens(texts, k, percent).select(F.col("set").alias("a"), F.min("set").over(part).alias("b")).filter("a <> b").distinct()
    groups = materialise(components(materialise(edges, "candidates", free=True)), "groups")
    members = sets.filter("n_shingles > 0").groupBy("set").agg(F.min("doc_id").alias("doc_id"), F.max("n_shingles").alias("n")).join(groups.withColumnRenamed("node", "set"), "set")
    placed = materialise(members, "members")
    wanted = placed.select("doc_id", "set")

    def tokens_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            want = batch.column(2).to_numpy(zero_copy_only=False)
            for at, buf, offsets in rolling.slices(batch.column(1)):
                n = len(offsets) - 1
                owner, token = shingles(buf, offsets, k)
                _, key, _ = set_digests(owner, token, n)
                cut = rolling.ends(owner, n)
                right = np.flatnonzero(rolling.signed(key) == want[at : at + n])
                yield pa.RecordBatch.from_arrays([pa.array(want[at + right]), pa.array([token[cut[r] : cut[r + 1]].tobytes() for r in right], pa.binary())], ["set", "tokens"])

    sketches = materialise(texts.join(wanted.hint("merge"), "doc_id").select("doc_id", "text", "set").mapInArrow(lean(tokens_of), "set long, tokens binary").dropDuplicates(["set"]), "tokens", free=True)

    def decode(cells: list[bytes]) -> list[np.ndarray]:
        return [np.frombuffer(c, dtype=rolling.U64) for c in cells]

    found = grouped_links(placed.select("component", F.col("set").alias("id"), "n"), sketches.select(F.col("set").alias("id"), F.col("tokens").alias("data")), decode, percent)
    return components(materialise(found, "links", free=True)).select(F.col("node").alias("set"), "component")


def jaccard_components(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """Per row of ``docs``: doc_id, n_shingles, component_id."""
    texts = doc_texts(docs)
    sets = materialise(documents_sets(texts, k), "sets")
    found = linked_sets(texts, sets, k, percent)
    labelled = sets.select("doc_id", "n_shingles", "set").join(found.withColumnRenamed("component", "_c"), "set", "left").withColumn("component", F.coalesce("_c", "set"))
    labelled = materialise(labelled, "labelled")
    least = materialise(labelled.filter("n_shingles > 0").groupBy("component").agg(F.min("doc_id").alias("least")), "least")  # tables, so that a skewed join can be split
    return labelled.join(least.hint("merge"), "component", "left").select("doc_id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("least")).otherwise(F.col("doc_id")).alias("component_id"))


def drop_linked(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs``, all columns, with one row of each component: one of smallest doc_id, null being the largest.

    Rows without words are in no component and all stay. Where a doc_id is null or stands at several rows, the
    rows are numbered in a table of their own and linked by number.
    """
    rows, row = numbered(docs)
    linked = jaccard_components(rows.select(F.col(row).cast("long").alias("doc_id"), "text"), k, percent)
    stays = linked.filter("doc_id = component_id").select(F.col("doc_id").alias(row))
    return rows.join(stays.hint("merge"), row, "left_semi").select(*docs.columns)


def op7_token_groups(spark, sf_dir):
    """Components of the whole documents table."""
    return jaccard_components(table(spark, sf_dir, "documents"))
