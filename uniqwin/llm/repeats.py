"""Repeated windows of a fixed length over all documents, exactly and without pairs.

Every window of L units (bytes or words) chooses one of the anchors (k-grams) inside of it:
the one with the smallest rolling hash, the last of equals. Equal windows choose the same anchor
at the same place, so repeats can be found anchor by anchor. The windows that choose one
occurrence of an anchor are neighbours; together they make its *phrase*, a text of at most
2L - k units. Per document there is about one phrase in (L - k) / 2 units.

1. ``scan``: the parse, (seed, reach, doc_id, n): how often each phrase is in each document. Only anchors that the
   corpus has twice go on.
2. ``dictionary``: the distinct phrases with their frequency. Phrases that recur whole decide
   all of their windows.
3. Where an anchor has several phrases, their texts meet, one row per distinct phrase, and are compared in full: by a
   suffix order (bytes) or by extension from the anchor (words), see ``suffix_dedup`` and ``substring_dedup``. A task takes
   anchors of up to ``GROUP`` phrases; an anchor with more has its phrases cut into windows, whose hashes are
   counted with partial sums, so that no anchor is ever one task.
4. The texts that have any such phrase or window are read again and marked. Texts are joined twice with what is asked of
   them instead of being written in between, and each table goes once its last reader is done.

Rows of an anchor are as many as its distinct phrases, never pairs. Whole phrases are equal by the hashes of
anchor and phrase, of 61 bits each, modulo a prime; parts of phrases by their text. All decisions are by content, so repeated rows of a document agree. A null doc_id counts as the largest.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm import rolling
from uniqwin.llm.common import discard, doc_texts, lean, materialise

#: Phrases of an anchor up to which one task compares them (some 20 MB of bytes), and bytes of phrases that a task compares at once.
GROUP, SLICE = 1 << 15, 1 << 19
#: The doc_id that stands for null.
NULL_ID = (1 << 63) - 1

LOW32 = rolling.U64(0xFFFF_FFFF)


@dataclass
class Units:
    """The units of the texts of a slice: row and symbol of each, hashes of ranges, and a maker of independent ones."""

    rows: np.ndarray
    symbols: np.ndarray
    first: rolling.Prefix
    second: Callable[[], rolling.Prefix]
    starts: np.ndarray | None = None
    stops: np.ndarray | None = None


def byte_units(buf: np.ndarray, offsets: np.ndarray) -> Units:
    rows = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    return Units(rows, rolling.BYTE_SYMBOLS[buf], rolling.byte_prefix(buf, 0), lambda: rolling.byte_prefix(buf, 1))


def word_units(buf: np.ndarray, offsets: np.ndarray) -> Units:
    starts, stops, rows = rolling.words(buf, offsets)
    symbols = rolling.names(buf, starts, stops, 0)
    return Units(rows, symbols, rolling.Prefix(symbols, 0), lambda: rolling.Prefix(rolling.names(buf, starts, stops, 1), 1), starts, stops)


@dataclass
class Reaches:
    row: np.ndarray
    first: np.ndarray  # first and last window start
    last: np.ndarray
    seed: np.ndarray  # hash of the anchor
    key: np.ndarray  # hash of the whole phrase
    place: np.ndarray  # of the anchor in the phrase


def _no_reaches() -> Reaches:
    none = np.zeros(0, dtype=np.int64)
    return Reaches(none, none, none, none.view(rolling.U64), none.view(rolling.U64), none)


def reaches(units: Units, length: int, k: int) -> Reaches:
    n = len(units.rows)
    if n < length:
        return _no_reaches()
    at = np.arange(n - k + 1)
    seeds = rolling.choice(units.symbols, k)
    chosen = rolling.sliding_min((seeds & ~LOW32) | (LOW32 - at.astype(rolling.U64)), length - k + 1)
    whole = np.flatnonzero(units.rows[: n - length + 1] == units.rows[length - 1 :])
    seed_at = (LOW32 - (chosen[whole] & LOW32)).astype(np.int64)
    new = np.ones(len(whole), dtype=bool)
    new[1:] = seed_at[1:] != seed_at[:-1]
    begin = np.flatnonzero(new)
    if not len(begin):
        return _no_reaches()
    first, last = whole[begin], whole[np.append(begin[1:], len(whole)) - 1]
    seed_at = seed_at[begin]
    return Reaches(units.rows[first], first, last, units.first.of(seed_at, seed_at + k), units.first.of(first, last + length), seed_at - first)


#: Texts of phrases, place of the anchor in each, anchor and document of each -> phrase, first and last + 1 of its windows that go.
Compare = Callable[[list[bytes], np.ndarray, np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]


@dataclass(frozen=True)
class Rule:
    """What repeats: ``length`` units found by anchors of ``k``; ``earlier``: only in a smaller doc_id, else anywhere else."""

    units: Callable[[np.ndarray, np.ndarray], Units]
    length: int
    k: int
    earlier: bool
    compare: Compare
    text: Callable[[np.ndarray, Units, int, int], bytes]  # of units a..b-1
    keep: bool  # whether the parse is small enough to be written; else it is made twice


def runs(goes: np.ndarray, owner: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(owner, first, last + 1) of the runs of neighbouring places that go, of places in order of owner."""
    owner, at = owner[goes], at[goes]
    if not len(owner):
        return owner, at, at
    new = np.append(True, (owner[1:] != owner[:-1]) | (at[1:] != at[:-1] + 1))
    begin = np.flatnonzero(new)
    return owner[begin], at[begin], at[np.append(begin[1:], len(at)) - 1] + 1


def _classes(*columns: np.ndarray) -> np.ndarray:
    """Numbers of the distinct combinations; -1 where a column has -1."""
    out = columns[0]
    for c in columns[1:]:
        valid = (out >= 0) & (c >= 0)
        new = np.full(len(out), -1, dtype=np.int32)
        new[valid] = np.unique(out[valid].astype(np.int64) * (int(c.max(initial=0)) + 1) + c[valid], return_inverse=True)[1]
        out = new
    return out


def extended(unit: Callable[[int], np.ndarray], place: np.ndarray, seed: np.ndarray, length: int, k: int, goes: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(phrase, first, last + 1) of the windows that go, by extension from the anchors.

    ``unit(j)``: the j-th unit of each phrase from its anchor's first on, as a small number, -1 outside of the phrase. Phrases that agree on i
    units to the left are one class of the i-th left extension, likewise to the right; i to the left and the rest to the right
    are a window. ``goes(class, phrase)`` says which of the phrases of such classes lose the window.
    """
    reach = length - k
    left = [_classes(np.unique(seed, return_inverse=True)[1], *(unit(j) for j in range(k)))]
    right = [left[0]]
    for i in range(1, reach + 1):
        left.append(_classes(left[-1], unit(-i)))
        right.append(_classes(right[-1], unit(k - 1 + i)))
    which, first = [], []
    for i in range(reach + 1):
        match = _classes(left[i], right[reach - i])
        at = np.flatnonzero(match >= 0)
        at = at[goes(match[at], at)]
        which.append(at)
        first.append(place[at] - i)
    which, first = np.concatenate(which), np.concatenate(first)
    order = np.lexsort((first, which))
    return runs(np.ones(len(which), dtype=bool), which[order], first[order])


def scan(texts: DataFrame, rule: Rule) -> DataFrame:
    """(seed, reach, doc_id, n): how often each reach is in each document row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for at, buf, offsets in rolling.slices(batch.column(1)):
                r = reaches(rule.units(buf, offsets), rule.length, rule.k)
                order = np.lexsort((r.key, r.row))
                row, key, seed = r.row[order], r.key[order], r.seed[order]
                new = np.ones(len(row), dtype=bool)
                new[1:] = (row[1:] != row[:-1]) | (key[1:] != key[:-1]) | (seed[1:] != seed[:-1])
                begin = np.flatnonzero(new)
                count = np.diff(np.append(begin, len(row)))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(rolling.signed(seed[begin])), pa.array(rolling.signed(key[begin])), pa.array(ids[at + row[begin]]), pa.array(count.astype(np.int32))], ["seed", "reach", "doc_id", "n"]
                )

    return texts.mapInArrow(lean(run), "seed long, reach long, doc_id long, n int")


def kinds(rows: DataFrame) -> DataFrame:
    """(seed, reach, freq, rep, last): the distinct phrases, how often, and in which first and last document."""
    return rows.groupBy("seed", "reach").agg(F.sum("n").alias("freq"), F.min("doc_id").alias("rep"), F.max("doc_id").alias("last"))


def dictionary(phrases: DataFrame, rule: Rule) -> DataFrame:
    """(seed, reach, rep, goes, compare, hot): distinct phrases whose anchor recurs.

    rep: smallest document; goes: all windows of the other documents go (or of all, if not ``earlier``); compare:
    the anchor has other phrases too; hot: more of them than one task takes.
    """
    recurs = F.min("rep") != F.max("last") if rule.earlier else F.sum("freq") > 1
    seeds = phrases.groupBy("seed").agg(F.count(F.lit(1)).alias("kinds"), recurs.alias("recurs")).filter("recurs")
    goes = F.col("last") > F.col("rep") if rule.earlier else F.col("freq") > 1
    return phrases.join(seeds.hint("merge"), "seed").select("seed", "reach", "rep", goes.alias("goes"), (F.col("kinds") > 1).alias("compare"), (F.col("kinds") > GROUP).alias("hot"))


def phrase_texts(asked: DataFrame, rule: Rule) -> DataFrame:
    """(seed, reach, doc_id, place, hot, content) of the phrases to compare; ``asked``: (doc_id, text, compare, hot)."""
    schema = "seed long, reach long, doc_id long, place int, hot boolean, content binary"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for at, buf, offsets in rolling.slices(batch.column(1)):
                units = rule.units(buf, offsets)
                r = reaches(units, rule.length, rule.k)
                which = np.flatnonzero(listed(r.row, r.key, batch.column(2), at))
                hot = listed(r.row, r.key, batch.column(3), at)
                which = which[np.unique(np.stack([r.row[which], rolling.signed(r.key[which])]), axis=1, return_index=True)[1]] if len(which) else which
                text = [rule.text(buf, units, int(a), int(b)) for a, b in zip(r.first[which], r.last[which] + rule.length, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(rolling.signed(r.seed[which])), pa.array(rolling.signed(r.key[which])), pa.array(ids[at + r.row[which]]), pa.array(r.place[which].astype(np.int32)), pa.array(hot[which]), pa.array(text, pa.binary())],
                    [c.split()[0] for c in schema.split(", ")],
                )

    return asked.select("doc_id", "text", "compare", "hot").mapInArrow(lean(run), schema)


MARKS = "doc_id long, reach long, first int, stop int"


def compared(contents: DataFrame, rule: Rule) -> DataFrame:
    """(doc_id, reach, first, stop): windows that go, of phrases whose anchors fit a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, last = [], 0, None

        def marks() -> pa.RecordBatch:
            seed, reach, ids, place = (np.array([h[i] for h in held], dtype=np.int64) for i in range(4))
            which, first, stop = rule.compare([h[4] for h in held], place, seed, ids)
            return pa.RecordBatch.from_arrays([pa.array(ids[which]), pa.array(reach[which]), pa.array(first.astype(np.int32)), pa.array(stop.astype(np.int32))], ["doc_id", "reach", "first", "stop"])

        for batch in batches:
            for row in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
                if size > SLICE and row[0] != last:
                    yield marks()
                    held, size = [], 0
                held.append(row)
                size += len(row[4])
                last = row[0]
        if held:
            yield marks()

    return contents.filter("NOT hot").select("seed", "reach", "doc_id", "place", "content").repartition("seed").sortWithinPartitions("seed").mapInArrow(lean(run), MARKS)


def counted(contents: DataFrame, rule: Rule) -> DataFrame:
    """The same of anchors with more phrases: windows by hash, counted by partial sums."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            reach, ids = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            for at, buf, offsets in rolling.slices(batch.column(2)):
                units = rule.units(buf, offsets)
                start = np.flatnonzero(units.rows[: max(0, len(units.rows) - rule.length + 1)] == units.rows[rule.length - 1 :])
                row = units.rows[start]
                one, two = units.first.of(start, start + rule.length), units.second().of(start, start + rule.length)
                place = start - np.searchsorted(units.rows, row)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(rolling.signed(one)), pa.array(rolling.signed(two)), pa.array(ids[at + row]), pa.array(reach[at + row]), pa.array(place.astype(np.int32))], ["window", "window2", "doc_id", "reach", "first"]
                )

    schema = "window long, window2 long, doc_id long, reach long, first int"
    windows = contents.filter("hot").select("reach", "doc_id", "content").mapInArrow(lean(run), schema)
    windows = materialise(windows, "hot-windows")
    same = windows.groupBy("window", "window2").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("least")).filter("n > 1")
    found = windows.join(same.hint("merge"), ["window", "window2"])
    if rule.earlier:
        found = found.filter("least < doc_id")
    return found.select("doc_id", "reach", "first", (F.col("first") + 1).alias("stop"))


def listed(row: np.ndarray, key: np.ndarray, lists: pa.Array, at: int) -> np.ndarray:
    """Whether each (row, key) is in the list of its row; rows are counted from ``at``."""
    out = np.zeros(len(row), dtype=bool)
    edges = np.flatnonzero(np.diff(row)) + 1 if len(row) else np.zeros(0, dtype=np.int64)
    for part in np.split(np.arange(len(row)), edges):
        if len(part):
            cell = lists[int(at + row[part[0]])]
            if cell.is_valid and len(cell.values):
                out[part] = np.isin(rolling.signed(key[part]), cell.values.to_numpy(zero_copy_only=False))
    return out


def covered(units: Units, rule: Rule, whole: pa.Array, marks: pa.Array, at: int) -> np.ndarray:
    """Whether each unit of the slice is in a window that goes."""
    n = len(units.rows)
    change = np.zeros(n + 1, dtype=np.int64)
    r = reaches(units, rule.length, rule.k)
    hit = listed(r.row, r.key, whole, at)
    np.add.at(change, r.first[hit], 1)
    np.add.at(change, r.last[hit] + rule.length, -1)
    cut = np.flatnonzero(np.append(True, r.row[1:] != r.row[:-1])) if len(r.row) else np.zeros(0, dtype=np.int64)
    for a, b in zip(cut, np.append(cut[1:], len(r.row)), strict=True):
        cell = marks[int(at + r.row[a])]
        if not cell.is_valid or not len(cell.values):
            continue
        reach, first, stop = (cell.values.field(i).to_numpy(zero_copy_only=False) for i in range(3))
        order = np.argsort(reach, kind="stable")
        key = rolling.signed(r.key[a:b])
        low, high = np.searchsorted(reach[order], key, "left"), np.searchsorted(reach[order], key, "right")
        which = np.repeat(np.arange(a, b), high - low)
        mark = order[np.repeat(low - np.append(0, np.cumsum(high - low)[:-1]), high - low) + np.arange(int((high - low).sum()))]
        np.add.at(change, r.first[which] + first[mark], 1)
        np.add.at(change, r.first[which] + stop[mark] - 1 + rule.length, -1)
    return np.cumsum(change[:-1]) > 0


def marked(docs: DataFrame, rule: Rule, write: Callable[[bytes, np.ndarray, Units, int, int], tuple], schema: str) -> DataFrame:
    """Rows that ``write`` makes of each document that has a window that goes.

    ``write`` gets the bytes of the text, the marks of its units, the slice's units and the
    text's first unit and byte in it, and returns the values of ``schema`` after doc_id.
    """
    texts = doc_texts(docs).withColumn("doc_id", F.coalesce("doc_id", F.lit(NULL_ID)))
    parse = scan(texts, rule)
    if rule.keep:
        parse = materialise(parse, "parse")
    again = parse.groupBy("seed").agg(F.sum("n").alias("times")).filter("times > 1").select("seed")
    rows = materialise(parse.join(again.hint("merge"), "seed"), "recurring", free=True)
    discard(parse)
    phrases = materialise(kinds(rows), "phrases", free=True)
    found = materialise(dictionary(phrases, rule), "dictionary", free=True)
    discard(phrases)
    whole = rows.join(found.filter("goes").select("seed", "reach", "rep").hint("merge"), ["seed", "reach"])
    whole = whole.filter("doc_id > rep") if rule.earlier else whole
    ask = found.filter("compare").select(F.col("rep").alias("doc_id"), "reach", F.lit(False).alias("whole"), "hot")
    lists = whole.select("doc_id", "reach", F.lit(True).alias("whole"), F.lit(False).alias("hot")).unionByName(ask).groupBy("doc_id").agg(
        *(F.collect_list(F.when(c, F.col("reach"))).alias(n) for n, c in (("whole", F.col("whole")), ("compare", ~F.col("whole")), ("hot", F.col("hot"))))
    )
    lists = materialise(lists, "lists", free=True)
    discard(rows, found)
    asked = texts.join(lists.filter("size(compare) > 0").select("doc_id", "compare", "hot").hint("merge"), "doc_id")
    contents = materialise(phrase_texts(asked, rule), "phrase-texts", free=True)
    marks = compared(contents, rule).unionByName(counted(contents, rule)).groupBy("doc_id").agg(F.collect_list(F.struct("reach", "first", "stop")).alias("marks"))
    found = materialise(lists.filter("size(whole) > 0").select("doc_id", "whole").join(marks.hint("merge"), "doc_id", "full"), "marks", free=True)
    discard(lists, contents)
    ready = texts.join(found.hint("merge"), "doc_id").select("doc_id", "text", "whole", "marks")
    names = [c.split()[0] for c in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, buf, offsets in rolling.slices(batch.column(1)):
                units = rule.units(buf, offsets)
                marks = covered(units, rule, batch.column(2), batch.column(3), at)
                cut = rolling.ends(units.rows, len(offsets) - 1)
                rows = [write(buf[offsets[i] : offsets[i + 1]].tobytes(), marks[cut[i] : cut[i + 1]], units, int(cut[i]), int(offsets[i])) for i in range(len(offsets) - 1)]
                cols = [pa.array([r[c] for r in rows]) if rows else pa.array([], pa.int64()) for c in range(len(names) - 1)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(rows)), *cols], names)

    return ready.mapInArrow(lean(run), schema)
