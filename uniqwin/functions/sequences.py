"""Batches of symbol sequences as flat arrays."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa

from uniqwin.functions import heap

heap.reuse()

#: Symbols that a kernel call takes at once, but for longer single sequences; so few that its arrays stay in the CPU's caches.
SLICE_SYMBOLS = 60_000


@dataclass
class Batch:
    """``codes`` of all sequences behind one another; sequence r is codes[offsets[r] : offsets[r + 1]]."""

    codes: np.ndarray
    offsets: np.ndarray

    @property
    def n(self) -> int:
        return len(self.codes)

    @cached_property
    def rows(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.offsets) - 1), np.diff(self.offsets))

    @cached_property
    def ends(self) -> np.ndarray:
        """For each symbol, where its sequence ends."""
        return np.repeat(self.offsets[1:], np.diff(self.offsets))

    @cached_property
    def begins(self) -> np.ndarray:
        return np.repeat(self.offsets[:-1], np.diff(self.offsets))

    def reverse(self) -> Batch:
        """Every sequence backwards."""
        at = self.begins + self.ends - 1 - np.arange(self.n)
        return Batch(self.codes[at], self.offsets)

    def parts(self) -> Iterator[np.ndarray]:
        for a, b in zip(self.offsets[:-1], self.offsets[1:], strict=True):
            yield self.codes[a:b]


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.int64)


def of(sequences: Sequence) -> Batch:
    """A batch of strings, or of arrays of integers; None is an empty sequence."""
    parts = [code_points(s) if isinstance(s, str) else np.asarray([] if s is None else s, dtype=np.int64) for s in sequences]
    offsets = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype(np.int64)
    return Batch(np.concatenate(parts) if parts else np.zeros(0, dtype=np.int64), offsets)


def slices(column: pa.Array, limit: int = SLICE_SYMBOLS) -> Iterator[tuple[int, Batch]]:
    """(first row, batch) for runs of rows of a string or array<int> column, cut by their numbers of symbols."""
    held, at, size = [], 0, 0
    for i, cell in enumerate(column):
        value = cell.as_py() if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else (cell.values.to_numpy(zero_copy_only=False) if cell.is_valid else None)
        if held and size + (0 if value is None else len(value)) > limit:
            yield at, of(held)
            held, at, size = [], i, 0
        held.append(value)
        size += 0 if value is None else len(value)
    if held:
        yield at, of(held)
