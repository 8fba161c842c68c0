"""Exact Jaccard links inside of groups of candidates, by blocks and matrix products.

A group is a component of the candidate graph. All members are sorted by (group, size) over the cluster and the
sorted rows are cut into blocks of bounded numbers of sets and tokens; a block holds many small groups, a large group
has many blocks. Every group inside of a block is compared by the token-group matrix (``links``), whatever its size.
Of a group with several blocks, one set of each class linked so far is compared next; pairs of blocks follow only where
their members are still in different classes and their sizes allow a link, so that a large group of near copies costs
its blocks, not their pairs. Pairs of blocks go in tiles and in shares one after another, as a group's copies for all of its pairs would not fit the disk. A task returns a spanning forest of its links, never its pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uniqwin.llm.common import lean, materialise
from uniqwin.llm.components import components, forest

BLOCK_SETS, BLOCK_TOKENS, SUBGROUP, COLUMNS = 1024, 400_000, 64, 2048
#: Blocks of a group up to which all of their pairs are compared at once, without looking for classes first.
FEW_BLOCKS = 16
#: Blocks on either side of a task that compares blocks, and bytes of sets that all such tasks of a share are sent, or more (see ``crossing``).
TILE, SHARE_BYTES = 4, 1 << 28


def links(tokens: list[np.ndarray], side: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Linked pairs (i, j) of sets of different sides, or of all sets where there is one side.

    Similar sets should be neighbours. Subgroups of neighbours have the unions of their sets as
    rows of a token-group matrix; the overlap of a set with a union bounds its overlap with
    all members, and only subgroups that can reach the threshold are counted.
    """
    n = len(tokens)
    size = np.array([len(t) for t in tokens], dtype=np.int64)
    row = np.repeat(np.arange(n), size)
    names, column = np.unique(np.concatenate(tokens), return_inverse=True) if n else (np.zeros(0), np.zeros(0, dtype=np.int64))
    shared = np.bincount(column, minlength=len(names)) > 1
    renamed = np.cumsum(shared) - 1
    keep = shared[column]
    row, column = row[keep], renamed[column[keep]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    cuts = np.searchsorted(column, np.arange(0, int(shared.sum()) + COLUMNS, COLUMNS))
    groups = [np.arange(a, min(a + SUBGROUP, n)) for a in range(0, n, SUBGROUP)]

    def dense(c: int) -> np.ndarray:
        m = np.zeros((n, COLUMNS), dtype=np.float32)
        m[row[cuts[c] : cuts[c + 1]], column[cuts[c] : cuts[c + 1]] - c * COLUMNS] = 1
        return m

    bound = np.zeros((n, len(groups)), dtype=np.float32)
    for c in range(len(cuts) - 1):
        m = dense(c)
        bound += m @ np.stack([m[g].max(axis=0) for g in groups]).T
    # overlap >= percent% of the union, which is no smaller than the query and than any member
    least = np.maximum(size[:, None], np.array([size[g].min() for g in groups])[None, :])
    opened = 100 * bound.astype(np.int64) >= percent * least
    common = np.zeros((n, n), dtype=np.float32)
    queries = [np.flatnonzero(opened[:, k] & (np.arange(n) <= g[-1])) for k, g in enumerate(groups)]
    for c in range(len(cuts) - 1):
        m = dense(c)
        for q, g in zip(queries, groups, strict=True):
            if len(q):
                common[q, g[0] : g[-1] + 1] += m[q] @ m[g].T
    i, j = np.nonzero(np.triu(common, 1))
    both = common[i, j].astype(np.int64)
    linked = 100 * both >= percent * (size[i] + size[j] - both)
    i, j = i[linked], j[linked]
    if len(np.unique(side)) > 1:
        across = side[i] != side[j]
        i, j = i[across], j[across]
    return i, j


def blocks(members: DataFrame) -> DataFrame:
    """(component, id, n, block): members in order of component and size, cut into blocks; a group that fits is not cut but at the edge of a partition."""
    most_sets, most_tokens = BLOCK_SETS, BLOCK_TOKENS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, sets, tokens, last = TaskContext.get().partitionId() << 40, 0, 0, None
        for batch in batches:
            out = []
            for component, n in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True):
                half = component != last and (2 * sets >= most_sets or 2 * tokens >= most_tokens)
                if sets and (half or sets >= most_sets or tokens + n > most_tokens):
                    block, sets, tokens = block + 1, 0, 0
                sets, tokens, last = sets + 1, tokens + n, component
                out.append(block)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.int64())], ["component", "id", "n", "block"])

    size = members.groupBy("component").agg(F.count(F.lit(1)).alias("sets"), F.sum("n").alias("tokens"))
    large = size.filter((F.col("sets") > most_sets // 2) | (F.col("tokens") > most_tokens // 2)).select("component", F.lit(True).alias("large"))
    rows = members.select("component", "id", "n").join(large.hint("merge"), "component", "left")
    parts = ["component", *(F.when(F.col("large"), F.col(c)) for c in ("n", "id"))]  # a small group is not cut at the edge of a partition
    return rows.repartitionByRange(*parts).sortWithinPartitions("component", "n", "id").drop("large").mapInArrow(lean(run), "component long, id long, n long, block long")


def grouped_links(members: DataFrame, data: DataFrame, decode: Callable[[list[bytes]], list[np.ndarray]], percent: int) -> DataFrame:
    """(a, b): links that connect all linked members of each group.

    ``members``: (component, id, n) with the exact set size n; ``data``: (id, data), from which
    ``decode`` makes the sorted distinct tokens.
    """

    def compare(frame: pd.DataFrame) -> pd.DataFrame:
        order = np.argsort(frame["component"].to_numpy(), kind="stable")
        component, keys, side = (frame[c].to_numpy()[order] for c in ("component", "id", "side"))
        tokens = decode(list(frame["data"].to_numpy()[order]))
        first = np.array([t[0] for t in tokens])
        cuts = np.flatnonzero(np.append(True, component[1:] != component[:-1]))
        out = []
        for a, b in zip(cuts, np.append(cuts[1:], len(component)), strict=True):
            at = a + np.argsort(first[a:b], kind="stable")  # near copies mostly share their smallest token
            label = forest(b - a, *links([tokens[i] for i in at], side[at], percent))
            tied = np.flatnonzero(label != np.arange(len(label)))
            out.append((keys[at[tied]], keys[at[label[tied]]]))
        return pd.DataFrame({"a": np.concatenate([x for x, _ in out]), "b": np.concatenate([y for _, y in out])})

    def linked(roles: DataFrame, *task: str) -> DataFrame:
        return roles.join(data.hint("merge"), "id").groupBy(*task).applyInPandas(compare, "a long, b long")

    placed = materialise(blocks(members), "blocks")
    one_side = F.lit(0).cast("long").alias("side")
    inside = materialise(linked(placed.select("component", "block", "id", one_side), "block"), "links-inside", free=True)
    spans = placed.groupBy("component", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"))
    several = spans.groupBy("component").agg(F.count(F.lit(1)).alias("blocks")).filter("blocks > 1")
    most = several.agg(F.max("blocks")).first()[0]
    if most is None:
        return inside
    large = materialise(placed.join(several.select("component").hint("merge"), "component"), "large-groups")
    texts = materialise(large.select("component", "block", "id").join(data.hint("merge"), "id"), "large-texts", free=True)

    def tiled(frame: pd.DataFrame) -> pd.DataFrame:
        order = np.argsort(frame["block"].to_numpy(), kind="stable")
        block, keys, own, least, most = (frame[c].to_numpy()[order] for c in ("block", "id", "own", "least", "most"))
        tokens = decode(list(frame["data"].to_numpy()[order]))
        first, size = np.array([t[0] for t in tokens]), np.array([len(t) for t in tokens])
        cuts = np.flatnonzero(np.append(True, block[1:] != block[:-1]))
        spans = list(zip(cuts, np.append(cuts[1:], len(block)), strict=True))
        across = frame["tile"].iat[0] != frame["tile2"].iat[0]
        i, j = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        for x, (a, b) in enumerate(spans):
            for c, d in spans[x + 1 :]:
                one_class = least[a] == most[a] == least[c] == most[c]
                if one_class or (across and own[a] == own[c]) or 100 * size[a:b].max() < percent * size[c:d].min():
                    continue
                at = np.concatenate([np.arange(a, b), np.arange(c, d)])
                at = at[np.argsort(first[at], kind="stable")]
                one, two = links([tokens[k] for k in at], (at >= c).astype(np.int64), percent)
                i.append(at[one])
                j.append(at[two])
        label = forest(len(tokens), np.concatenate(i), np.concatenate(j))
        tied = np.flatnonzero(label != np.arange(len(label)))
        return pd.DataFrame({"a": keys[tied], "b": keys[label[tied]]})

    def crossing(ends: DataFrame) -> DataFrame:
        """Links between the blocks of ``ends`` (component, block, low, high, least, most) whose sizes and classes leave some open.

        A task has TILE by TILE blocks, so a block's data go to a TILE-th of its partners. The exchange of all these copies grows faster than the
        data, so it goes in shares of SHARE_BYTES, or of the large groups' own bytes if those are more.
        """
        along = Window.partitionBy("component").orderBy("block")  # a row per block
        ends = materialise(ends.withColumn("own", F.floor((F.row_number().over(along) - 1) / TILE).cast("long")), "block-ends")
        named = ["block", "own", "least", "most"]
        other = ends.select("component", *(F.col(c).alias(f"{c}2") for c in (*named, "low")))
        open_ = (F.col("least") != F.col("most")) | (F.col("least2") != F.col("most2")) | (F.col("least") != F.col("least2"))
        pairs = ends.join(other, "component").filter((F.col("block") < F.col("block2")) & (100 * F.col("high") >= percent * F.col("low2")) & open_)
        both = F.explode(F.array(F.struct(*named), F.struct(*(F.col(f"{c}2").alias(c) for c in named)))).alias("e")
        roles = materialise(pairs.select("component", F.col("own").alias("tile"), F.col("own2").alias("tile2"), both).select("component", "tile", "tile2", "e.*").distinct(), "block-tiles")
        size = texts.groupBy("component", "block").agg(F.sum(F.octet_length("data")).alias("bytes"))
        copied = roles.join(size, ["component", "block"]).agg(F.sum("bytes")).first()[0] or 0
        shares = 1 + copied // max(SHARE_BYTES, size.agg(F.sum("bytes")).first()[0])
        share = F.pmod(F.xxhash64("component", "tile", "tile2"), F.lit(shares))
        found = [roles.filter(share == k).join(texts, ["component", "block"]).groupBy("component", "tile", "tile2").applyInPandas(tiled, "a long, b long") for k in range(shares)]
        return reduce(DataFrame.union, [materialise(x, "links-across", free=True) for x in found])

    if most <= FEW_BLOCKS:
        return inside.unionByName(crossing(large.groupBy("component", "block").agg(F.min("n").alias("low"), F.max("n").alias("high")).withColumns({"least": F.col("block"), "most": F.col("block")})))
    inside_large = inside.join(large.select(F.col("id").alias("a")).hint("merge"), "a", "left_semi")

    def classes(edges: DataFrame) -> DataFrame:
        found = components(edges).select(F.col("node").alias("id"), F.col("component").alias("class"))
        return large.join(found.hint("merge"), "id", "left").withColumn("class", F.coalesce("class", "id"))

    leaders = materialise(classes(inside_large).groupBy("component", "class").agg(F.min("id").alias("id"), F.min(F.struct("id", "n"))["n"].alias("n")), "leaders")
    led = materialise(blocks(leaders), "leader-blocks")
    between = materialise(linked(led.select("component", "block", "id", one_side), "block"), "links-leaders")
    known = classes(inside_large.unionByName(between))
    ends = known.groupBy("component", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.min("class").alias("least"), F.max("class").alias("most"))
    return inside.unionByName(between).unionByName(crossing(ends))
