"""Longest matches, kernels and answers of sequences that are longer than a task can hold.

1. Every position gets the next C symbols as a key of fixed width. One range sort by key gives
   the common prefix with both neighbours. Shorter than C: the position is resolved.
2. Positions whose key recurs are the residual. They are ranked by doubling: round r sorts
   by (rank, rank 2**r * C symbols on). The residual shrinks with each round.
3. The residual's neighbours in the final order get their common prefix by descending the
   rounds' ranks, and the last less-than-C symbols by comparing keys.
4. Kernels need the next position's window: blocks hand their first row to the block before.
5. Answers are made block by block from the kernels that overlap the block, the last before it and
   the first behind it.

Every sort is by (key, position), which can cut a group of equal keys anywhere; what a cut
separates is put right from one row per partition. Only those rows, and row counts, reach the driver.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from uniqwin import model
from uniqwin.functions import matches
from uniqwin.functions.sequences import code_points
from uniqwin.plans.blocks import with_halo
from uniqwin.scratch import discard, materialise

PIECE = 100_000
SPACE = 32
#: Symbols up to which a symbol of a key takes one byte.
FEW_SYMBOLS = 255


def alphabet(blocks: DataFrame) -> np.ndarray:
    """The distinct symbols of all blocks, sorted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(code_points("".join(batch.column(0).to_pylist()))))], ["symbol"])

    return np.array(sorted(r["symbol"] for r in blocks.select("text").mapInArrow(run, "symbol long").distinct().collect()), dtype=np.int64)  # a row per symbol


def _keys(blocks: DataFrame, cap: int, symbols: np.ndarray) -> DataFrame:
    """(seq_id, pos, key): the next ``cap`` symbols of every position, 0 beyond the end, in one byte each if there are few ``symbols``, else big-endian in four."""
    few = len(symbols) <= FEW_SYMBOLS
    unit = 1 if few else 4

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for seq, first, text, halo in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                codes = code_points(text + halo)
                codes = np.append((np.searchsorted(symbols, codes) if few else codes) + 1, np.zeros(cap, dtype=np.int64)).astype("u1" if few else ">u4")
                n = len(text)
                for a in range(0, n, PIECE):
                    b = min(n, a + PIECE)
                    grid = np.lib.stride_tricks.sliding_window_view(codes[a : b + cap - 1], cap)
                    raw = np.ascontiguousarray(grid)
                    keys = pa.FixedSizeBinaryArray.from_buffers(pa.binary(unit * cap), b - a, [None, pa.py_buffer(raw.tobytes())])
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(b - a, seq)), pa.array(np.arange(first + a, first + b)), keys.cast(pa.binary())], ["seq_id", "pos", "key"])

    return with_halo(blocks, cap).select("seq_id", "first_pos", "text", "halo").mapInArrow(run, "seq_id long, pos long, key binary")


def ordered(rows: DataFrame, width: int, unit: int) -> DataFrame:
    """Rows (seq_id, pos, key) with keys of ``width`` bytes, sorted by (seq_id, key, pos) over all partitions:
    (seq_id, pos, rank, low, high).

    rank: place of the first row of equal seq_id and key. low, high: units of ``unit`` bytes that the key has in
    common with the row before and after, -1 where that is of another sequence or absent.
    """

    def common(seq_a, key_a, seq_b, key_b) -> np.ndarray:
        differs = key_a != key_b
        first = np.where(differs.any(axis=1), differs.argmax(axis=1), width)
        return np.where(seq_a == seq_b, first // unit, -1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, idx = TaskContext.get().partitionId(), 0
        held = None  # the row that still lacks its neighbour behind: seq, pos, idx, head, low, key
        for whole in batches:
            for at in range(0, whole.num_rows, PIECE):
                batch = whole.slice(at, PIECE)
                n = batch.num_rows
                seq, pos = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
                key = np.frombuffer(b"".join(batch.column(2).to_pylist()), dtype=np.uint8).reshape(n, width)
                if held is not None:
                    seq, pos, key = np.append(held[0], seq), np.append(held[1], pos), np.concatenate([held[5][None], key])
                both = common(seq[:-1], key[:-1], seq[1:], key[1:])
                start = idx if held is None else held[2]
                places = np.arange(start, start + len(seq))
                low = np.append(-2 if held is None else held[4], both)
                equal = np.append(held is not None and held[3] < held[2], both * unit == width)
                heads = np.where(equal, -1, places)
                if held is not None:
                    heads[0] = held[3]
                heads = np.maximum.accumulate(heads)
                held = (seq[-1], pos[-1], places[-1], heads[-1], low[-1], key[-1])
                yield from _ranked(part, seq[:-1], pos[:-1], places[:-1], heads[:-1], low[:-1], both, key[:-1])
                idx = places[-1] + 1
        if held is not None:
            one = [np.array([held[i]]) for i in range(5)]
            yield from _ranked(part, *one, np.array([-2]), held[5][None])

    def _ranked(part, seq, pos, places, heads, low, high, key) -> Iterator[pa.RecordBatch]:
        if len(seq):
            edge = (low == -2) | (high == -2)
            cells = pa.array([k.tobytes() if e else None for k, e in zip(key, edge, strict=True)] if edge.any() else [None] * len(seq), pa.binary())
            cols = [pa.array(np.asarray(c, dtype=np.int64)) for c in (seq, pos, np.full(len(seq), part), places, heads, low, high)]
            yield pa.RecordBatch.from_arrays([*cols, cells], ["seq_id", "pos", "part", "idx", "head", "low", "high", "edge"])

    schema = "seq_id long, pos long, part long, idx long, head long, low long, high long, edge binary"
    table = materialise(rows.select("seq_id", "pos", "key").repartitionByRange("seq_id", "key", "pos").sortWithinPartitions("seq_id", "key", "pos").mapInArrow(run, schema), "ordered", free=True)
    sizes = {r["part"]: r["n"] for r in table.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per partition
    edges: dict[int, dict] = {}
    for r in table.filter("edge IS NOT NULL").collect():  # two rows per partition
        e = edges.setdefault(r["part"], {})
        if r["low"] == -2:
            e["first"] = (r["seq_id"], r["edge"])
        if r["high"] == -2:
            e["last"] = (r["seq_id"], r["edge"], r["head"])
    seams, offset, before = [], 0, None
    for part in sorted(sizes):
        first, last = edges[part]["first"], edges[part]["last"]
        seam, carried = -1, offset
        if before is not None and before[0] == first[0]:
            seam = next((i for i in range(width) if before[1][i] != first[1][i]), width) // unit
            if seam * unit == width:
                carried = before[2]
        if seams:
            seams[-1][3] = seam
        seams.append([part, offset, seam, -1, carried])
        before = (last[0], last[1], carried if last[2] == 0 else offset + last[2])
        offset += sizes[part]
    spark = rows.sparkSession
    joint = spark.createDataFrame([tuple(map(int, s)) for s in seams], "part long, offset long, seam long, seam_after long, carried long")
    fixed = table.join(F.broadcast(joint), "part")  # a row per partition
    out = fixed.select(
        "seq_id", "pos",
        F.when(F.col("head") == 0, F.col("carried")).otherwise(F.col("offset") + F.col("head")).alias("rank"),
        F.when(F.col("low") == -2, F.col("seam")).otherwise(F.col("low")).alias("low"),
        F.when(F.col("high") == -2, F.col("seam_after")).otherwise(F.col("high")).alias("high"),
    )
    out.__dict__["_scratch"] = table.__dict__["_scratch"]  # for ``discard``
    return out


def _pair_key(a: str, b: str):
    """16 bytes that sort like (a, b); values are at least -1."""
    return F.unhex(F.concat(F.lpad(F.hex(F.col(a) + 1), 16, "0"), F.lpad(F.hex(F.col(b) + 1), 16, "0")))


def match_lengths(blocks: DataFrame, cap: int = model.DEFAULT.cap_symbols, report: list | None = None) -> DataFrame:
    """(seq_id, pos, m): longest match of every position. ``report`` gets the residual's size per round."""
    blocks = materialise(blocks, "blocks")
    symbols = alphabet(blocks)
    unit = 1 if len(symbols) <= FEW_SYMBOLS else 4
    sorted_once = ordered(_keys(blocks, cap, symbols), unit * cap, unit)
    base = materialise(sorted_once, "capped", free=True)
    discard(sorted_once)
    best = F.greatest("low", "high", F.lit(0))
    resolved = base.filter(best < cap).select("seq_id", "pos", best.alias("m"))
    level = materialise(base.filter(best == cap).select("seq_id", "pos", "rank"), "residual")
    everything = base.select("seq_id", "pos", "rank")
    residual = level.count()
    if report is not None:
        report.append(residual)
    if not residual:
        return resolved
    levels, rounds, final, current, step = [level], [], None, level, cap
    while residual:
        moved = current.withColumn("on", F.col("pos") + step)
        far = everything.select("seq_id", F.col("pos").alias("on"), F.col("rank").alias("r0"))
        near = current.select("seq_id", F.col("pos").alias("on"), F.col("rank").alias("r1"))
        if final is not None:
            near = near.union(final.select("seq_id", F.col("pos").alias("on"), F.col("rank").alias("r1")))
        second = moved.join(far, ["seq_id", "on"], "left").join(near, ["seq_id", "on"], "left").select("seq_id", "pos", "rank", F.coalesce("r1", "r0", F.lit(-1)).alias("second"))
        sorted_again = ordered(second.select("seq_id", "pos", _pair_key("rank", "second").alias("key")), 16, 16)
        # the place among all residual rows, brought to the place inside of the old group
        ranked = sorted_again.join(second.select("seq_id", "pos", F.col("rank").alias("old")), ["seq_id", "pos"])
        lowest = ranked.groupBy("old").agg(F.min("rank").alias("zero"))
        ranked = materialise(ranked.join(lowest, "old").select("seq_id", "pos", (F.col("old") + F.col("rank") - F.col("zero")).alias("rank"), ((F.col("low") == 1) | (F.col("high") == 1)).alias("shared")), "round", free=True)
        discard(sorted_again)
        rounds.append(ranked)
        done = ranked.filter("NOT shared").select("seq_id", "pos", "rank")
        final = done if final is None else final.union(done)
        current = materialise(ranked.filter("shared").select("seq_id", "pos", "rank"), "residual")
        residual = current.count()
        if report is not None:
            report.append(residual)
        if residual:
            levels.append(current)
        step *= 2
    final = materialise(final, "final")
    discard(*rounds)
    group = level.select("seq_id", "pos", F.col("rank").alias("g"))
    placed = final.join(group, ["seq_id", "pos"])
    i, j = placed.alias("i"), placed.alias("j")
    pairs = i.join(j, (F.col("i.rank") + 1 == F.col("j.rank")) & (F.col("i.g") == F.col("j.g"))).select(F.col("i.seq_id").alias("seq_id"), F.col("i.pos").alias("i"), F.col("j.pos").alias("j"), F.lit(0).cast("long").alias("l"))
    for h in range(len(levels) - 1, -1, -1):
        a = levels[h].select("seq_id", F.col("pos").alias("pi"), F.col("rank").alias("ri"))
        b = levels[h].select("seq_id", F.col("pos").alias("pj"), F.col("rank").alias("rj"))
        tested = pairs.withColumn("pi", F.col("i") + F.col("l")).withColumn("pj", F.col("j") + F.col("l")).join(a, ["seq_id", "pi"], "left").join(b, ["seq_id", "pj"], "left")
        deeper = materialise(tested.select("seq_id", "i", "j", (F.col("l") + F.when(F.col("ri") == F.col("rj"), cap << h).otherwise(0)).alias("l")), "prefix", free=True)
        discard(pairs)
        pairs = deeper
    size = blocks.agg(F.max(F.length("text"))).first()[0]
    haloed = with_halo(blocks, cap).select("seq_id", "block_id", "first_pos", F.concat("text", "halo").alias("text"))
    for side in ("i", "j"):
        at = F.col(side) + F.col("l")
        piece = F.col("text").substr((at - F.col("first_pos") + 1).cast("int"), F.lit(cap))
        pairs = pairs.withColumn("block_id", F.floor((at - 1) / size).cast("long")).join(haloed, ["seq_id", "block_id"], "left").withColumn(f"k{side}", F.coalesce(piece, F.lit(""))).drop("text", "first_pos", "block_id")
    shorter = F.least(F.length("ki"), F.length("kj"))
    same = F.size(F.filter(F.sequence(F.lit(1), F.lit(cap)), lambda x: (x <= shorter) & (F.col("ki").substr(F.lit(1), x) == F.col("kj").substr(F.lit(1), x))))
    found = pairs.select("seq_id", "i", "j", (F.col("l") + same).alias("m"))
    rest = found.select("seq_id", F.explode(F.array("i", "j")).alias("pos"), "m").groupBy("seq_id", "pos").agg(F.max("m").alias("m"))
    return resolved.union(rest)


def forward_windows(blocks: DataFrame, cap: int = model.DEFAULT.cap_symbols, report: list | None = None) -> DataFrame:
    """(seq_id, start, stop, len) of the forward windows that exist."""
    ends = blocks.groupBy("seq_id").agg(F.max("n_total").alias("n_total"))  # a row per sequence
    return match_lengths(blocks, cap, report).join(ends, "seq_id").filter("pos + m <= n_total").select("seq_id", F.col("pos").alias("start"), (F.col("pos") + F.col("m")).alias("stop"), (F.col("m") + 1).alias("len"))


def kernels(forward: DataFrame, block_symbols: int) -> DataFrame:
    """Kernels from forward windows: the next start's stops later or is absent. Blocks get their successor's first start."""
    block = F.floor((F.col("start") - 1) / block_symbols).cast("long")
    own = forward.withColumn("block", block)
    seam = own.filter((F.col("start") - 1) % block_symbols == 0).withColumn("block", F.col("block") - 1)
    following = F.lead(F.struct("start", "stop")).over(Window.partitionBy("seq_id", "block").orderBy("start"))
    rows = own.union(seam).withColumn("f", following).filter(F.col("block") == block)
    return rows.filter((F.col("f").isNull()) | (F.col("f.start") > F.col("start") + 1) | (F.col("f.stop") > F.col("stop"))).select("seq_id", "start", "stop", "len")


def _kernel_lists(kernel_rows: DataFrame, blocks: DataFrame, block_symbols: int) -> DataFrame:
    """(seq_id, block, lo, hi, first, last): each block's positions lo to hi, and the kernels that decide their answers."""
    b = block_symbols
    k = materialise(kernel_rows.select("seq_id", "start", "stop"), "kernels")
    frame = blocks.select("seq_id", F.col("block_id").alias("block"), F.col("first_pos").alias("lo"), (F.col("first_pos") + F.length("text") - 1).alias("hi"))
    inside = k.withColumn("block", F.explode(F.sequence(F.floor((F.col("start") - 1) / b), F.floor((F.col("stop") - 1) / b))))
    # one summary row per block: the last kernel that stops in it, the first that starts in it
    stops = k.groupBy("seq_id", F.floor((F.col("stop") - 1) / b).cast("long").alias("block")).agg(F.max(F.struct("start", "stop")).alias("last"))
    starts = k.groupBy("seq_id", F.floor((F.col("start") - 1) / b).cast("long").alias("block")).agg(F.min(F.struct("start", "stop")).alias("first"))
    summary = frame.join(stops, ["seq_id", "block"], "left").join(starts, ["seq_id", "block"], "left")
    order = Window.partitionBy("seq_id").orderBy("block")
    carried = summary.select(
        "seq_id", "block",
        F.last("last", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1)).alias("before"),
        F.first("first", ignorenulls=True).over(order.rowsBetween(1, Window.unboundedFollowing)).alias("after"),
    )
    extra = carried.select("seq_id", "block", F.explode(F.array("before", "after")).alias("w")).filter("w IS NOT NULL").select("seq_id", "w.start", "w.stop", "block")
    sides = inside.select("seq_id", "start", "stop", "block").unionByName(extra).distinct()
    lists = sides.groupBy("seq_id", "block").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("k"))
    return frame.join(lists, ["seq_id", "block"]).select("seq_id", "block", "lo", "hi", F.transform("k", lambda x: x["start"]).alias("first"), F.transform("k", lambda x: x["stop"]).alias("last"))


def answers(kernel_rows: DataFrame, blocks: DataFrame, block_symbols: int) -> DataFrame:
    """Leftmost answers of every position: (seq_id, pos, start, stop, len, kind)."""
    work = _kernel_lists(kernel_rows, blocks, block_symbols).drop("block")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for df in frames:
            for seq, lo, hi, first, last in df.itertuples(index=False):
                at = np.arange(lo, hi + 1)
                wide = np.full(len(at), 1 << 60)
                start, stop, kind = matches.Answers(np.asarray(first), np.asarray(last), at, np.zeros(len(at), np.int64), wide).leftmost()
                yield pd.DataFrame({"seq_id": seq, "pos": at, "start": start, "stop": stop, "len": stop - start + 1, "kind": np.array(model.KINDS)[kind]})

    return work.mapInPandas(run, model.ANSWERS)


def depth(kernel_rows: DataFrame, blocks: DataFrame, block_symbols: int) -> DataFrame:
    """(seq_id, pos, depth): covering kernels by a difference count inside of each block."""
    b = block_symbols
    parts = kernel_rows.withColumn("block", F.explode(F.sequence(F.floor((F.col("start") - 1) / b), F.floor((F.col("stop") - 1) / b))))
    low, high = F.col("block") * b + 1, (F.col("block") + 1) * b
    steps = parts.select("seq_id", "block", F.explode(F.array(F.struct(F.greatest("start", low).alias("pos"), F.lit(1).alias("d")), F.struct((F.least("stop", high) + 1).alias("pos"), F.lit(-1).alias("d")))).alias("s"))
    every = blocks.select("seq_id", F.col("block_id").alias("block"), F.explode(F.sequence(F.col("first_pos"), F.col("first_pos") + F.length("text") - 1)).alias("pos"), F.lit(0).alias("d"), F.lit(True).alias("real"))
    change = steps.select("seq_id", "block", "s.pos", "s.d", F.lit(False).alias("real")).filter(F.col("pos") <= high).unionByName(every)
    change = change.groupBy("seq_id", "block", "pos").agg(F.sum("d").alias("d"), F.max("real").alias("real"))
    along = Window.partitionBy("seq_id", "block").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return change.withColumn("depth", F.sum("d").over(along).cast("long")).filter("real").select("seq_id", "pos", "depth")


def _framed(blocks: DataFrame, size: int) -> DataFrame:
    """(seq_id, block_id, first_pos, ahead, text, halo): blocks with the symbol before and ``size`` symbols after, a space where the sequence ends."""
    tails = blocks.select("seq_id", (F.col("block_id") + 1).alias("block_id"), F.col("text").substr(F.length("text"), F.lit(1)).alias("ahead"))
    return with_halo(blocks, size).join(tails, ["seq_id", "block_id"], "left").select("seq_id", "block_id", "first_pos", F.coalesce("ahead", F.lit(" ")).alias("ahead"), "text", F.rpad("halo", size, " ").alias("halo"))


def keyword_points(blocks: DataFrame, keywords: list[str]) -> DataFrame:
    """(seq_id, block, pos, word): first symbol of every whole-word occurrence; words stand between single spaces."""
    longest = max(map(len, keywords))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for seq, block, first, ahead, text, halo in zip(*(batch.column(i).to_pylist() for i in range(6)), strict=True):
                codes, n = code_points(ahead + text + halo), len(text)
                at, word = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
                opened = np.flatnonzero(codes[:n] == SPACE)
                for k, keyword in enumerate(keywords):
                    found = opened if SPACE not in code_points(keyword) else opened[:0]
                    for j, c in enumerate([*code_points(keyword), SPACE]):
                        found = found[codes[found + 1 + j] == c]
                    at.append(found)
                    word.append(np.full(len(found), k))
                pos = np.concatenate(at) + first
                cols = [pa.array(np.full(len(pos), seq)), pa.array(np.full(len(pos), block)), pa.array(pos), pa.array(keywords, pa.string()).take(pa.array(np.concatenate(word)))]
                yield pa.RecordBatch.from_arrays(cols, ["seq_id", "block", "pos", "word"])

    return _framed(blocks, longest + 1).mapInArrow(run, "seq_id long, block long, pos long, word string")


def word_counts(blocks: DataFrame, places: DataFrame, block_symbols: int) -> DataFrame:
    """(seq_id, pos, upto, inside) of ``places`` (seq_id, pos): words that begin in the sequence up to there, and 1 where a word is, 0 at a space."""
    framed = _framed(blocks, 1).select("seq_id", "block_id", "ahead", "text")

    def begins(ahead: str, text: str) -> tuple[np.ndarray, np.ndarray]:
        letter = code_points(ahead + text) != SPACE
        return letter[1:], letter[1:] & ~letter[:-1]

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = [int(begins(a, t)[1].sum()) for a, t in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64())], ["seq_id", "block_id", "n"])

    ahead = Window.partitionBy("seq_id").orderBy("block_id").rowsBetween(Window.unboundedPreceding, -1)
    before = framed.mapInArrow(total, "seq_id long, block_id long, n long").select("seq_id", "block_id", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("before"))  # a row per block
    asked = places.distinct().groupBy("seq_id", F.floor((F.col("pos") - 1) / block_symbols).cast("long").alias("block_id")).agg(F.collect_list("pos").alias("pos"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r, (seq, block, ahead, text, before) in enumerate(zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True)):
                pos = batch.column(5)[r].values.to_numpy(zero_copy_only=False)
                letter, new = begins(ahead, text)
                at = pos - block * block_symbols - 1
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(pos), seq)), pa.array(pos), pa.array(before + np.cumsum(new)[at]), pa.array(letter[at].astype(np.int64))], ["seq_id", "pos", "upto", "inside"])

    return framed.join(before, ["seq_id", "block_id"]).join(asked, ["seq_id", "block_id"]).select("seq_id", "block_id", "ahead", "text", "before", "pos").mapInArrow(run, "seq_id long, pos long, upto long, inside long")


def word_contexts(blocks: DataFrame, keywords: list[str], block_symbols: int, cap: int = model.DEFAULT.cap_symbols) -> DataFrame:
    """``windows.word_contexts`` of sequences in blocks, without snippets: (seq_id, pos, word, start, stop, len, n_words)."""
    blocks = materialise(blocks, "blocks")
    lists = _kernel_lists(kernels(forward_windows(blocks, cap), block_symbols), blocks, block_symbols)
    asked = keyword_points(blocks, keywords).groupBy("seq_id", "block").agg(F.collect_list("pos").alias("pos"), F.collect_list("word").alias("word"))
    work = lists.join(asked, ["seq_id", "block"]).select("seq_id", "first", "last", "pos", "word")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for df in frames:
            for seq, first, last, pos, word in df.itertuples(index=False):
                wide = np.full(len(pos), 1 << 60)
                start, stop, _ = matches.Answers(np.asarray(first), np.asarray(last), np.asarray(pos), np.zeros(len(pos), np.int64), wide).leftmost()
                yield pd.DataFrame({"seq_id": seq, "pos": pos, "word": word, "start": start, "stop": stop, "len": stop - start + 1})

    found = materialise(work.mapInPandas(run, "seq_id long, pos long, word string, start long, stop long, len long"), "contexts", free=True)
    ends = found.select("seq_id", F.explode(F.array("start", "stop")).alias("pos"))
    counts = materialise(word_counts(blocks, ends, block_symbols), "word-counts")
    first = counts.select("seq_id", F.col("pos").alias("start"), (F.col("upto") - F.col("inside")).alias("_before"))
    last = counts.select("seq_id", F.col("pos").alias("stop"), "upto")
    return found.join(first, ["seq_id", "start"]).join(last, ["seq_id", "stop"]).select("seq_id", "pos", "word", "start", "stop", "len", (F.col("upto") - F.col("_before")).alias("n_words"))


def with_snippets(found: DataFrame, blocks: DataFrame, block_symbols: int) -> DataFrame:
    """``found`` (seq_id, start, stop, ...) and the text of each window; of few rows, as the windows' blocks are joined to them."""
    b = block_symbols
    spans = F.sequence(F.floor((F.col("start") - 1) / b), F.floor((F.col("stop") - 1) / b))
    parts = found.select("seq_id", "start", "stop").distinct().withColumn("block_id", F.explode(spans)).join(blocks, ["seq_id", "block_id"])
    low, high = F.greatest("start", "first_pos"), F.least("stop", F.col("first_pos") + F.length("text") - 1)
    piece = F.col("text").substr((low - F.col("first_pos") + 1).cast("int"), (high - low + 1).cast("int"))
    whole = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("block_id", piece.alias("p")))), lambda x: x["p"]), "")
    return found.join(parts.groupBy("seq_id", "start", "stop").agg(whole.alias("snippet")), ["seq_id", "start", "stop"]).select(*found.columns, "snippet")
