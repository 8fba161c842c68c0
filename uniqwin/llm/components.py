"""Connected components of an edge table, by contraction and alternating stars over DataFrames.

Tasks first contract the edges that they have, in chunks of at most ``CHUNK``, to a star around each smallest node. Edges that fit
one chunk are done by one contraction. Else every round turns each node's neighbours to the smallest of them
(first the larger neighbours, then the smaller ones), until one chunk holds what is left or all edges point to
their component's smallest node. The number of rounds grows with the logarithm of the longest path. Rounds are
written to the shared folder; the driver sees one checksum per round. An empty table has no components;
edges with a null end are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm.common import discard, lean, materialise

#: Edges that a task contracts at once (some 50 MB of arrays).
CHUNK = 500_000


def forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest member of each node's component; nodes are 0 to n - 1 and edges (i, j)."""
    label = np.arange(n)
    while True:
        one, two = label[i], label[j]
        low = np.minimum(one, two)
        new = label.copy()
        np.minimum.at(new, one, low)
        np.minimum.at(new, two, low)
        while not np.array_equal(new[new], new):
            new = new[new]
        if np.array_equal(new, label):
            return label
        label = new


def contracted(edges: DataFrame, roots: bool) -> DataFrame:
    """(a, b): each node of a chunk of edges and the smallest node it is connected with there, the smallest ones themselves only with ``roots``."""
    most = CHUNK

    def star(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
        nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
        label = forest(len(nodes), at[: len(a)], at[len(a) :])
        pick = slice(None) if roots else np.flatnonzero(label != np.arange(len(nodes)))
        return pa.RecordBatch.from_arrays([pa.array(nodes[pick]), pa.array(nodes[label[pick]])], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, most):
                part = batch.slice(at, most)
                if rows and rows + part.num_rows > most:
                    yield star(*(np.concatenate(x) for x in zip(*held, strict=True)))
                    held, rows = [], 0
                held.append([part.column(i).to_numpy(zero_copy_only=False) for i in (0, 1)])
                rows += part.num_rows
        if rows:
            yield star(*(np.concatenate(x) for x in zip(*held, strict=True)))

    return edges.mapInArrow(lean(run), "a long, b long")


def _star(edges: DataFrame, larger: bool) -> DataFrame:
    """edges (a, b) with a > b. Larger: connect each node's larger neighbours to its smallest; else the node and its smaller ones."""
    both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))) if larger else edges
    both = both.join(both.groupBy("a").agg(F.min("b").alias("m")).hint("merge"), "a")  # a hot node is counted by partial sums, its rows can be split
    if larger:
        out = both.filter("b > a").select(F.col("b").alias("a"), F.least("a", "m").alias("b"))
    else:
        out = both.select(F.explode(F.array("a", "b")).alias("a"), F.col("m").alias("b")).filter("a <> b")
    return out.distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node of ``edges`` (a, b) that has another neighbour: component is its smallest node. Loops and repeats are allowed."""
    pairs = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).filter("a <> b")
    now, before = materialise(contracted(pairs, False), "edges"), None
    while True:
        found = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if found["n"] <= CHUNK:
            out = materialise(contracted(now.coalesce(1), True).select(F.col("a").alias("node"), F.col("b").alias("component")), "components")
            discard(now)
            return out
        if (found["n"], found["h"]) == before:
            break
        before = found["n"], found["h"]
        half = materialise(_star(now, True), "stars")
        new = materialise(_star(half, False), "stars", free=True)
        discard(half, now)
        now = new
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()).distinct()
