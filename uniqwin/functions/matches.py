"""Longest matches and what follows from them, for whole batches at once.

The longest match of a position is the length of the longest string that starts there and
occurs more than ``max_occ`` times in its sequence. Suffixes are ranked by up to eight symbols
packed in one key, then by doubling: those that agree share a rank, and only they are sorted again. The ranks
of all levels are kept, so that the common prefix of two neighbours in the final order is found by
descending the levels. All sequences of a batch are ranked together, apart by their row.
"""

from __future__ import annotations

import numpy as np

from uniqwin.functions.sequences import Batch


def _regroup(rank: np.ndarray, at: np.ndarray, second: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions ``at``, which share ranks, in order of (rank, second), and their new ranks: the place of the first of their equals.

    ``second`` is at least -1 and below ``limit``; the two fit one 64-bit key.
    """
    key = rank[at] * (limit + 1) + (second + 1)
    order = np.argsort(key)
    at, key = at[order], key[order]
    old = rank[at]
    place = np.arange(len(at))
    head = np.ones(len(at), dtype=bool)
    head[1:] = old[1:] != old[:-1]
    split = np.ones(len(at), dtype=bool)
    split[1:] = key[1:] != key[:-1]
    first_old = np.maximum.accumulate(np.where(head, place, 0))
    first_new = np.maximum.accumulate(np.where(split, place, 0))
    return at, old + first_new - first_old


def _packed(batch: Batch) -> tuple[np.ndarray, int, int]:
    """Keys of the next ``size`` symbols of every position, ``bits`` each, 0 beyond the end of the row; size is a power of two."""
    _, code = np.unique(batch.codes, return_inverse=True)
    code = code.astype(np.int64) + 1
    bits = int(code.max()).bit_length()
    room = 62 - len(batch.offsets).bit_length()
    size = 8
    while size > 1 and size * bits > room:
        size //= 2
    key, n, left = code.copy(), batch.n, batch.ends - np.arange(batch.n)
    have = 1
    while have < size:
        shifted = np.zeros(n, dtype=np.int64)
        shifted[: max(n - have, 0)] = key[have:]
        shifted[left <= have] = 0
        key = (key << (bits * have)) | shifted
        have *= 2
    return key, size, bits


def suffix_ranks(batch: Batch) -> tuple[np.ndarray, list[np.ndarray], tuple[np.ndarray, int, int]]:
    """Positions in order of (row, suffix), the ranks of each level (level h tells apart by size * 2**h symbols), and the packed keys."""
    n, ends = batch.n, batch.ends
    packed, size, bits = _packed(batch)
    # rows are in order, so the row's number sorts like its first place
    order = np.argsort((batch.rows << (size * bits)) | packed)
    split = np.ones(n, dtype=bool)
    split[1:] = (packed[order][1:] != packed[order][:-1]) | (batch.rows[order][1:] != batch.rows[order][:-1])
    rank = np.empty(n, dtype=np.int64)
    rank[order] = np.maximum.accumulate(np.where(split, np.arange(n), 0))
    levels, step = [rank], size
    at = np.arange(n)
    while True:
        count = np.bincount(rank[at], minlength=n) if len(at) < n else np.bincount(rank, minlength=n)
        at = at[count[rank[at]] > 1]
        if not len(at):
            break
        after = at + step
        second = np.where(after < ends[at], rank[np.minimum(after, n - 1)], -1)
        at, new = _regroup(rank, at, second, n)
        rank = rank.copy()
        rank[at] = new
        levels.append(rank)
        step *= 2
    place = np.empty(n, dtype=np.int64)
    place[rank] = np.arange(n)
    return place, levels, (packed, size, bits)


def neighbour_prefixes(batch: Batch, order: np.ndarray, levels: list[np.ndarray], keys: tuple[np.ndarray, int, int]) -> np.ndarray:
    """Common prefix of each suffix in ``order`` with the one before it; 0 for the first and between rows."""
    packed, size, bits = keys
    i, j = order[:-1], order[1:]
    end_i, end_j, last = batch.ends[i], batch.ends[j], batch.n - 1
    length = np.zeros(len(i), dtype=np.int64)
    together = batch.rows[i] == batch.rows[j]
    live = np.flatnonzero(together & (levels[0][i] == levels[0][j]))  # only these share a whole packed key
    for h in range(len(levels) - 1, -1, -1):
        a, b = i[live] + length[live], j[live] + length[live]
        same = (a < end_i[live]) & (b < end_j[live]) & (levels[h][np.minimum(a, last)] == levels[h][np.minimum(b, last)])
        length[live[same]] += size << h
    a, b = i + length, j + length
    inside = together & (a < end_i) & (b < end_j)
    differ = packed[np.minimum(a, last)] ^ packed[np.minimum(b, last)]
    for k in range(size):
        length += inside & ((differ >> (bits * (size - 1 - k))) == 0)
    return np.append(0, length)


def match_lengths(batch: Batch, max_occ: int = 1) -> np.ndarray:
    n = batch.n
    if not n:
        return np.zeros(0, dtype=np.int64)
    order, levels, keys = suffix_ranks(batch)
    prefix = neighbour_prefixes(batch, order, levels, keys)
    # a string with more than max_occ occurrences fills max_occ + 1 neighbours, so max_occ steps between them
    low = np.full(n + 2 * max_occ, 0, dtype=np.int64)
    low[max_occ : max_occ + n - 1] = prefix[1:]
    least = low.copy()
    for k in range(1, max_occ):
        least[: len(low) - k] = np.minimum(least[: len(low) - k], low[k:])
    best = np.zeros(n, dtype=np.int64)
    for k in range(max_occ + 1):  # windows of steps that have the suffix at place k
        best = np.maximum(best, least[max_occ - k : max_occ - k + n])
    out = np.empty(n, dtype=np.int64)
    out[order] = best
    return out


#: Stop of a window that doesn't exist.
NONE = -1


def forward_stops(batch: Batch, max_occ: int = 1) -> np.ndarray:
    """Stop (flat index) of the shortest window from each position that occurs at most ``max_occ`` times, or NONE."""
    stop = np.arange(batch.n) + match_lengths(batch, max_occ)
    return np.where(stop < batch.ends, stop, NONE)


def kernel_starts(batch: Batch, stops: np.ndarray) -> np.ndarray:
    """Positions whose forward window is a kernel: the next position's stops later, or doesn't exist."""
    at = np.flatnonzero(stops != NONE)
    following = np.append(stops[1:], NONE)
    last = at + 1 == batch.ends[at]
    return at[last | (following[at] == NONE) | (stops[at] < following[at])]


def backward_starts(batch: Batch, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Start of the shortest window that stops at each position, from the kernels [first, last], or NONE."""
    if not len(first):
        return np.full(batch.n, NONE, dtype=np.int64)
    k = np.searchsorted(last, np.arange(batch.n), side="right") - 1
    start = first[np.maximum(k, 0)]
    return np.where((k >= 0) & (start >= batch.begins), start, NONE)


class RangeMin:
    """Position of the smallest value of any range, by a sparse table."""

    def __init__(self, values: np.ndarray):
        self.values = values
        self.table = [np.arange(len(values))]
        while 2 << (len(self.table) - 1) <= len(values):
            half = 1 << (len(self.table) - 1)
            a, b = self.table[-1][:-half], self.table[-1][half:]
            self.table.append(np.where(values[b] < values[a], b, a))

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """For ranges start <= i < stop that aren't empty; the first of equals."""
        out = np.zeros(len(start), dtype=np.int64)
        size = np.frexp((stop - start).astype(np.float64))[1] - 1
        for h in np.unique(size):
            at = np.flatnonzero(size == h)
            a, b = self.table[h][start[at]], self.table[h][stop[at] - (1 << int(h))]
            out[at] = np.where(self.values[b] < self.values[a], b, a)
        return out


class Answers:
    """The shortest windows around every position, in closed form.

    Kernels sorted by start are sorted by stop, so those that cover a position are a contiguous
    run. The candidates are the shortest of the run, the last kernel before the
    position stretched to it, and the first kernel after it stretched back.
    """

    def __init__(self, first: np.ndarray, last: np.ndarray, at: np.ndarray, begins: np.ndarray, ends: np.ndarray):
        """Kernels [first, last]; positions ``at``, each with where its sequence begins and ends (end exclusive)."""
        self.first, self.last = first, last
        p = self.at = at
        self.low = np.searchsorted(last, p, side="left")
        self.high = np.searchsorted(first, p, side="right")
        k = len(first)
        far = np.int64(1) << 40
        before, after = self.low - 1, self.high
        has_before = (before >= 0) & (first[np.maximum(before, 0)] >= begins) if k else np.zeros(len(p), bool)
        has_after = (after < k) & (last[np.minimum(after, k - 1)] < ends) if k else np.zeros(len(p), bool)
        self.left_start = np.where(has_before, first[np.maximum(before, 0)], NONE) if k else np.full(len(p), NONE)
        self.right_stop = np.where(has_after, last[np.minimum(after, k - 1)], NONE) if k else np.full(len(p), NONE)
        self.left_len = np.where(has_before, p - self.left_start + 1, far)
        self.right_len = np.where(has_after, self.right_stop - p + 1, far)
        self.run_len = np.full(len(p), far)
        self.run = np.zeros(len(p), dtype=np.int64)
        full = np.flatnonzero(self.high > self.low)
        if len(full):
            self.run[full] = RangeMin(last - first + 1).of(self.low[full], self.high[full])
            self.run_len[full] = (last - first + 1)[self.run[full]]
        self.length = np.minimum(np.minimum(self.left_len, self.right_len), self.run_len)

    @classmethod
    def of(cls, batch: Batch, first: np.ndarray, last: np.ndarray) -> Answers:
        return cls(first, last, np.arange(batch.n), batch.begins, batch.ends)

    def leftmost(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, stop and kind (0 kernel, 1 stretched right, 2 stretched left) of the leftmost answer of each position.

        Stretched to the right starts before any covering kernel does, and those before the position.
        """
        kind = np.where(self.left_len == self.length, 1, np.where(self.run_len == self.length, 0, 2))
        start = np.where(kind == 1, self.left_start, self.at)
        if len(self.first):
            start = np.where(kind == 0, self.first[np.minimum(self.run, len(self.first) - 1)], start)
        return start, start + self.length - 1, kind

    def all(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(index into at, start, stop) of every answer, by position and start."""
        size = self.high - self.low
        which = np.repeat(np.arange(len(self.at)), size)
        kernel = np.repeat(self.low - np.append(0, np.cumsum(size)[:-1]), size) + np.arange(size.sum())
        short = (self.last[kernel] - self.first[kernel] + 1) == self.length[which]
        left, right = np.flatnonzero(self.left_len == self.length), np.flatnonzero(self.right_len == self.length)
        who = np.concatenate([left, which[short], right])
        start = np.concatenate([self.left_start[left], self.first[kernel[short]], self.at[right]])
        order = np.lexsort((start, who))
        who, start = who[order], start[order]
        return who, start, start + self.length[who] - 1


def depths(batch: Batch, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Number of kernels that cover each position."""
    p = np.arange(batch.n)
    return np.searchsorted(first, p, side="right") - np.searchsorted(last, p, side="left")
