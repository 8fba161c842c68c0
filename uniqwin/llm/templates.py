"""Benchmark decontamination by template canonicalisation.

A text becomes a template: lower-cased words, with numbers (and a unit after
one) and names (capitalised words that don't begin a sentence) replaced by typed
placeholders, neighbouring placeholders of one type being one. Windows of ``WINDOW``
template tokens of the benchmark are hash-joined with all windows of all documents. The equal
windows of an item and a document must agree on one assignment of values: wherever the item has
one value twice, so has the document, and the same for names the other way round. A window
that contradicts the assignment is left out, the others count, on whatever diagonal they lie, so
an inserted, deleted or changed word costs its own windows only; a token of either side is
counted once. Windows without a changed value always agree. An assignment that changes values is begun
by the windows of one diagonal, and if some of these contradict it, it stands only if more slots repeat
a value as they should than break it, for otherwise nothing shows that values were replaced. A
document is contaminated by an item if agreeing windows cover at least ``COVER`` of its
template tokens, or the whole item if that is shorter. That finds verbatim passages as
well as re-parameterised ones.

The benchmark is the hash join's build side. It is taken in blocks of at most ``BLOCK``
windows, so that what each task gets has a fixed bound however large the benchmark is.

Null and empty texts match nothing; items without tokens can't be matched; items of fewer
than ``WINDOW`` tokens are one window of their own length, those of fewer than
``LEAST`` tokens are left out as too common to tell anything. Repeated item or document
rows give their pairs once per document row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm import rolling
from uniqwin.llm.common import doc_texts, lean, table

WINDOW, COVER, LEAST = 8, 13, 4
BLOCK = 500_000

NUMBER, NAME = rolling.U64(0x1111_0001), rolling.U64(0x1111_0002)
#: Units that belong to the number before them (fixed values).
UNITS = "mm cm m km in ft yd mi mile miles meter meters metre metres inch inches foot feet yard yards g kg mg lb lbs oz gram grams kilogram kilograms pound pounds ounce ounces ton tons l ml liter liters litre litres gallon gallons s sec secs second seconds min mins minute minutes h hr hrs hour hours day days week weeks month months year years percent dollar dollars cent cents euro euros usd eur gbp degree degrees celsius fahrenheit mph kmh hz khz mhz ghz w kw mw v kb mb gb tb".split()


def _unit_hashes() -> np.ndarray:
    raw = "\0".join(UNITS).encode()
    buf = np.frombuffer(raw, dtype=np.uint8)
    stops = np.append(np.flatnonzero(buf == 0), len(buf))
    return np.sort(rolling.names(buf, np.append(0, stops[:-1] + 1), stops))


UNIT_HASHES = _unit_hashes()
UPPER = np.zeros(256, dtype=bool)
UPPER[65:91] = True
DIGIT = np.zeros(256, dtype=bool)
DIGIT[48:58] = True
STOP = rolling.lookup(b".!?:;\n")


class Template:
    """Template tokens of the texts of a slice: code, row, and the source bytes each came from."""

    def __init__(self, buf: np.ndarray, offsets: np.ndarray):
        lower = rolling.LOWER[buf]
        starts, stops, rows = rolling.words(lower, offsets, rolling.NON_WORD)
        n = len(starts)
        first = np.ones(n, dtype=bool)  # of its text
        first[1:] = rows[1:] != rows[:-1]
        self.plain = rolling.names(lower, starts, stops)
        digits = np.concatenate([[0], np.cumsum(DIGIT[buf])])
        number = digits[stops] > digits[starts]
        after = np.zeros(n, dtype=bool)
        after[1:] = number[:-1] & ~first[1:]
        at = np.minimum(np.searchsorted(UNIT_HASHES, self.plain), len(UNIT_HASHES) - 1)
        number |= after & (UNIT_HASHES[at] == self.plain)
        breaks = np.concatenate([[0], np.cumsum(STOP[buf])])
        begins = first.copy()
        begins[1:] |= breaks[starts[1:]] > breaks[stops[:-1]]
        high = buf[starts] == 0xC3  # À to Þ
        capital = UPPER[buf[starts]] if n else np.zeros(0, dtype=bool)
        if n:
            second = buf[np.minimum(starts + 1, len(buf) - 1)]
            capital = capital | (high & (second >= 0x80) & (second <= 0x9E) & (second != 0x97))
        name = capital & ~begins & ~number
        code = np.where(number, NUMBER, np.where(name, NAME, self.plain))
        slot = number | name
        again = np.zeros(n, dtype=bool)
        again[1:] = slot[1:] & (code[1:] == code[:-1]) & ~first[1:]
        keep = np.flatnonzero(~again)
        self.code, self.rows, self.slot = code[keep], rows[keep], slot[keep]
        self.start = starts[keep]
        self.stop = stops[np.append(keep[1:], n) - 1] if n else starts
        self.buf = lower

    def value(self, i: int) -> bytes:
        return self.buf[self.start[i] : self.stop[i]].tobytes()


class Index:
    """Windows of a block of benchmark items, sorted by hash, with what the slot check needs."""

    def __init__(self, items: list[tuple[int, str]]):
        texts = pa.array([t or "" for _, t in items], pa.large_string())
        self.ids = np.array([i for i, _ in items], dtype=np.int64)
        self.codes: list[np.ndarray] = []
        self.slots: list[dict[int, bytes]] = []
        hashes, owner, place, length = [], [], [], []
        for at, buf, offsets in rolling.slices(texts):
            t = Template(buf, offsets)
            cut = rolling.ends(t.rows, len(offsets) - 1)
            for k in range(len(offsets) - 1):
                a, b = int(cut[k]), int(cut[k + 1])
                self.codes.append(t.code[a:b])
                self.slots.append({i - a: t.value(i) for i in range(a, b) if t.slot[i]})
                width = min(WINDOW, b - a)
                if b - a >= LEAST:
                    s = np.arange(a, b - width + 1)
                    hashes.append(rolling.grams(t.code, s, width))
                    owner.append(np.full(len(s), at + k))
                    place.append(s - a)
                    length.append(np.full(len(s), width))
        cat = lambda x, t: np.concatenate(x).astype(t) if x else np.zeros(0, dtype=t)
        h = cat(hashes, rolling.U64)
        order = np.argsort(h, kind="stable")
        self.hashes, self.owner, self.place = h[order], cat(owner, np.int64)[order], cat(place, np.int64)[order]
        self.widths = sorted({int(x) for x in np.unique(cat(length, np.int64))})
        self.bitmap = np.zeros(1 << 20, dtype=bool)
        self.bitmap[(self.hashes & rolling.U64((1 << 20) - 1)).astype(np.int64)] = True

    def hits(self, t: Template) -> Iterator[tuple[int, int, int]]:
        """(token of the slice, item number, token of the item) of every equal window."""
        for width in self.widths:
            if len(t.code) < width:
                continue
            s = np.flatnonzero(t.rows[: len(t.rows) - width + 1] == t.rows[width - 1 :])
            h = rolling.grams(t.code, s, width)
            may = np.flatnonzero(self.bitmap[(h & rolling.U64((1 << 20) - 1)).astype(np.int64)])
            lo, hi = np.searchsorted(self.hashes, h[may], "left"), np.searchsorted(self.hashes, h[may], "right")
            for i in np.flatnonzero(hi > lo):
                for j in range(lo[i], hi[i]):
                    yield int(s[may[i]]), int(self.owner[j]), int(self.place[j])

    def matches(self, buf: np.ndarray, offsets: np.ndarray) -> list[tuple[int, int, int, int, bool]]:
        """(row, item_id, covered tokens, item's tokens, verbatim) of the consistent windows of each row and item."""
        t = Template(buf, offsets)
        chains: dict[tuple[int, int], dict[int, list[int]]] = {}
        for at, item, place in self.hits(t):
            code = self.codes[item]
            width = min(WINDOW, len(code))
            if np.array_equal(t.code[at : at + width], code[place : place + width]):
                chains.setdefault((int(t.rows[at]), item), {}).setdefault(at - place, []).append(place)
        out = []
        for (row, item), diagonals in sorted(chains.items()):
            covered, verbatim = self.best(t, item, diagonals)
            if covered:
                out.append((row, int(self.ids[item]), covered, len(self.codes[item]), verbatim))
        return out

    def best(self, t: Template, item: int, diagonals: dict[int, list[int]]) -> tuple[int, bool]:
        """Most tokens of an item that one assignment of values covers, and whether it changes no value.

        ``diagonals``: places in the item of the equal windows, by the shift to the document.
        """
        size, kinds, values = len(self.codes[item]), self.codes[item], self.slots[item]
        width = min(WINDOW, size)
        tokens = {shift: {p for place in places for p in range(place, place + width)} for shift, places in diagonals.items()}
        chains = {}
        for shift in sorted(tokens, key=lambda s: (-len(tokens[s]), s)):
            places = sorted(set(diagonals[shift]))
            there = {p: t.value(shift + p) for p in tokens[shift] if p in values}
            chains[shift] = [(place, [(p, int(kinds[p]), values[p], there[p]) for p in range(place, place + width) if p in values]) for place in places]
        same = Assignment(width)
        for shift, windows in chains.items():
            for place, slots in windows:
                if all(a == b for _, _, a, b in slots):
                    same.add(shift, place, slots)
        found = (len(same.item), True)
        done: set[int] = set()
        for seed in chains:
            if found[0] == size:
                break
            if seed in done:
                continue
            taken = Assignment(width)
            for place, slots in chains[seed]:
                taken.add(seed, place, slots)
            if not taken.stands():
                continue
            for shift, windows in chains.items():
                if shift != seed and all([taken.add(shift, place, slots) for place, slots in windows]):
                    done.add(shift)
            found = max(found, (len(taken.item), taken.verbatim))
        return found


class Assignment:
    """Windows that agree on one value of the document for each value of the item, and the tokens they pair."""

    def __init__(self, width: int):
        self.width = width
        self.there: dict[tuple[int, bytes], bytes] = {}
        self.back: dict[bytes, bytes] = {}
        self.item: set[int] = set()
        self.document: set[int] = set()
        self.first: dict[tuple[int, bytes], int] = {}
        self.kept: set[int] = set()
        self.broken: set[int] = set()
        self.verbatim = True

    def add(self, shift: int, place: int, slots: list[tuple[int, int, bytes, bytes]]) -> bool:
        """Takes a window unless its slots (token, placeholder, item's value, document's value) contradict those taken."""
        there, back = dict(self.there), dict(self.back)
        wrong = [p for p, kind, a, b in slots if there.setdefault((kind, a), b) != b or (kind == int(NAME) and back.setdefault(b, a) != a)]
        if wrong:
            self.broken.update(wrong)
            return False
        self.there, self.back = there, back
        for p, kind, a, b in slots:
            if self.first.setdefault((kind, a), p) != p:
                self.kept.add(p)
            self.verbatim &= a == b
        for p in range(place, place + self.width):  # a token of either side is paired once
            if p not in self.item and shift + p not in self.document:
                self.item.add(p)
                self.document.add(shift + p)
        return True

    def stands(self) -> bool:
        """Nothing contradicts it, or fewer slots do than repeat a value as they should."""
        return not self.broken or len(self.kept) > len(self.broken)


SCHEMA = "doc_id long, item_id long, covered_tokens long, item_tokens long, verbatim boolean"


def template_matches(docs: DataFrame, benchmark: DataFrame, cover: int = COVER, block: int = BLOCK) -> DataFrame:
    """(doc_id, item_id, covered_tokens, item_tokens, verbatim) of every contaminated document and item."""
    items = benchmark_items(benchmark)
    rows = doc_texts(docs)

    def side(index: Index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = batch.column(0).to_pylist()
                found = [(ids[at + r], *rest) for at, buf, offsets in rolling.slices(batch.column(1)) for r, *rest in index.matches(buf, offsets)]
                found = [x for x in found if x[2] >= min(cover, x[3])]
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.bool_())
                yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], kind) for i, kind in enumerate(kinds)], ["doc_id", "item_id", "covered_tokens", "item_tokens", "verbatim"])

        return rows.mapInArrow(lean(run), SCHEMA)

    parts = [side(Index(held)) for held in blocks(items, block)] or [side(Index([]))]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


def blocks(items: DataFrame, block: int) -> Iterator[list[tuple[int, str]]]:
    """The items in lists of at most about ``block`` windows; the driver holds one list at a time."""
    held, size = [], 0
    for item in items.orderBy("item_id", "text").toLocalIterator():
        held.append((item["item_id"], item["text"]))
        size += 1 + len(item["text"]) // 2
        if size >= block:
            yield held
            held, size = [], 0
    if held:
        yield held


def benchmark_items(benchmark: DataFrame) -> DataFrame:
    return benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).distinct()


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, cover: int = COVER, block: int = BLOCK) -> DataFrame:
    """The rows of ``docs``, all columns, that hold no benchmark item; one narrow pass per block of items."""
    place = docs.columns.index("text")

    def side(docs: DataFrame, index: Index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                keep = np.ones(batch.num_rows, dtype=bool)
                for at, buf, offsets in rolling.slices(batch.column(place)):
                    for row, _, covered, size, _ in index.matches(buf, offsets):
                        if covered >= min(cover, size):
                            keep[at + row] = False
                yield batch.filter(pa.array(keep))

        return docs.mapInArrow(lean(run), docs.schema)

    for held in blocks(benchmark_items(benchmark), block):
        docs = side(docs, Index(held))
    return docs


def op6_template_decontamination(spark, sf_dir):
    """Contaminated documents of the whole table with the benchmark items they hold."""
    return template_matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).withColumn("contaminated", F.lit(True))
