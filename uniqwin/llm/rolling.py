"""Vectorised text machinery on UTF-8 bytes: words, prefix hashes of any byte or word range, sliding minima.

Batches of an Arrow string column are cut into runs of whole texts of about ``SLICE``
bytes (a longer text is a run of its own), so that memory follows the slice, not the batch.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE = 1 << 18
U64 = np.uint64

# Arrays of a slice come from the heap and go back to it; fresh pages for each of them would take most of the time.
# (glibc's M_MMAP_THRESHOLD and M_TRIM_THRESHOLD; a worker trims its heap after each partition, see common.lean.)
if _mallopt := getattr(ctypes.CDLL(None), "mallopt", None):
    _mallopt(-3, 32 << 20)
    _mallopt(-1, 128 << 20)

#: Modulus of the prefix hashes, a prime of 61 bits, and their two bases (fixed values).
PRIME = (1 << 61) - 1
BASES = (0x1E3779B97F4A7C15, 0x16E8FEB86659FD93)
_P, _LOW29, _LOW32 = U64(PRIME), U64((1 << 29) - 1), U64((1 << 32) - 1)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values, so that their order is as good as random."""
    x = x.astype(U64, copy=True)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x ^= x >> U64(shift)
        x *= U64(factor)
    x ^= x >> U64(31)
    return x


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def reduced(x: np.ndarray) -> np.ndarray:
    """64-bit values modulo the prime."""
    x = (x & _P) + (x >> U64(61))
    return np.where(x >= _P, x - _P, x)


def times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Products modulo the prime, by halves of 29 and 32 bits, as 2**61 counts as 1."""
    ah, al, bh, bl = a >> U64(32), a & _LOW32, b >> U64(32), b & _LOW32
    middle = ah * bl
    middle += al * bh
    ah *= bh
    ah <<= U64(3)
    al *= bl
    ah += middle >> U64(29)
    ah += (middle & _LOW29) << U64(32)
    ah += al & _P
    ah += al >> U64(61)
    return reduced(ah)


#: Symbols of bytes: 29 bits, so that a product has fewer parts.
_BYTES = [mix(np.arange(1 + 1000 * k, 257 + 1000 * k, dtype=U64)) >> U64(35) for k in range(2)]
BYTE_SYMBOLS = mix(np.arange(1, 257, dtype=U64))
_POWERS: dict[tuple[int, bool], np.ndarray] = {}


def powers(n: int, which: int, inverse: bool = False) -> np.ndarray:
    """base**0 .. base**(n-1) modulo the prime, or of the base's inverse. Those of a slice are kept, at most 8 MB in all."""
    have = _POWERS.get((which, inverse))
    if have is None or len(have) < n:
        base = BASES[which] if not inverse else pow(BASES[which], -1, PRIME)
        size = max(n, SLICE + 4096)
        have = np.ones(1, dtype=U64)
        while len(have) < size:
            step = U64(pow(base, len(have), PRIME))
            have = np.concatenate([have, times(have, np.broadcast_to(step, have.shape))])
        have = have[:size].copy()
        if n <= SLICE + 4096:
            _POWERS[which, inverse] = have
    return have[:n]


class Prefix:
    """Hashes of ranges of a sequence of 64-bit symbols, each in constant time: a polynomial modulo a prime.

    (Modulo a power of two, whole families of strings collide for every base.)
    """

    def __init__(self, symbols: np.ndarray, which: int = 0, small: bool = False):
        """``small``: the symbols are below 2**29."""
        n = len(symbols)
        self.which = which
        if small:
            weight = powers(n, which)
            middle, terms = (weight >> U64(32)) * symbols, (weight & _LOW32) * symbols
            terms += middle >> U64(29)
            terms += (middle & _LOW29) << U64(32)
        else:
            terms = times(reduced(symbols), powers(n, which))
        high, low = np.cumsum(terms >> U64(32), dtype=U64), np.cumsum(terms & _LOW32, dtype=U64)
        self.sums = np.zeros(n + 1, dtype=U64)
        self.sums[1:] = reduced((high >> U64(29)) + ((high & _LOW29) << U64(32)) + reduced(low))

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        inverse = powers(len(self.sums), self.which, True)
        value = times(reduced(self.sums[stop] + (_P - self.sums[start])), inverse[start])
        return mix(value + ((stop - start).astype(U64) << U64(40)))


def byte_prefix(buf: np.ndarray, which: int = 0) -> Prefix:
    return Prefix(_BYTES[which][buf], which, True)


_CHOICE = 0x9E3779B97F4A7C15
_WEIGHTS: list[np.ndarray] = []


def choice(symbols: np.ndarray, k: int) -> np.ndarray:
    """A value of every k-gram to choose one by. Equal k-grams have equal values; it is no name, as unlike ones can have them too."""
    n = len(symbols)
    if not _WEIGHTS or len(_WEIGHTS[0]) < n:
        size = max(n, SLICE + 4096)
        made = []
        for base in (_CHOICE, pow(_CHOICE, -1, 1 << 64)):
            w = np.full(size, base, dtype=U64)
            w[0] = 1
            made.append(np.multiply.accumulate(w))
        if n <= SLICE + 4096:
            _WEIGHTS[:] = made
    else:
        made = _WEIGHTS
    sums = np.zeros(n + 1, dtype=U64)
    np.cumsum(symbols * made[0][:n], out=sums[1:])
    return mix((sums[k:] - sums[:-k]) * made[1][: n - k + 1])


_MASKS = np.array([(1 << (8 * i)) - 1 for i in range(9)], dtype=U64)


def eights(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from every place on as one number, zeros after the end."""
    padded = np.concatenate([buf, np.zeros(8, dtype=np.uint8)])
    return np.ndarray((len(buf) + 1,), dtype="<u8", buffer=padded.data, strides=(1,))


def names(buf: np.ndarray, starts: np.ndarray, stops: np.ndarray, which: int = 0) -> np.ndarray:
    """A 64-bit hash of each byte range, whatever its length: the sum of its scrambled eights, each with its place, scrambled."""
    size = stops - starts
    count = (size + 7) >> 3
    cut = np.append(0, np.cumsum(count))
    block = np.arange(cut[-1]) - np.repeat(cut[:-1], count)
    at = np.repeat(starts, count) + 8 * block
    value = eights(buf)[at] & _MASKS[np.minimum(8, np.repeat(stops, count) - at)]
    total = np.zeros(cut[-1] + 1, dtype=U64)
    np.cumsum(mix(value + mix(block.astype(U64) + U64(0x51_7C_C1B7 + 0x2722_0A94 * which))), out=total[1:])
    return mix(total[cut[1:]] - total[cut[:-1]] + (size.astype(U64) << U64(20)))


def grams(symbols: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """A hash of the k symbols from each place on, for a small k."""
    total = np.full(len(at), k, dtype=U64)
    for j in range(k):
        total += mix(symbols[at + j] + U64(0x9E37_79B9_7F4A_7C15 * (j + 1) % (1 << 64)))
    return mix(total)


def short_ranges(buf: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
    """A hash of each byte range of at most 32 bytes."""
    eight, size = eights(buf), stops - starts
    total = mix(eight[starts] & _MASKS[np.minimum(8, size)])
    for j in range(8, int(size.max(initial=0)), 8):
        more = np.flatnonzero(size > j)
        total[more] = mix(total[more] * U64(0x9E37_79B9_7F4A_7C15) + (eight[starts[more] + j] & _MASKS[np.minimum(8, size[more] - j)]))
    return mix(total + size.astype(U64))


def slices(column: pa.Array, limit: int = SLICE) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(first row, bytes, offsets of the rows in them) for runs of whole rows; nulls are empty."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    if not n:
        return
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(column.buffers()[2] or b"", dtype=np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1)
        yield at, data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def lookup(separators: bytes) -> np.ndarray:
    table = np.zeros(256, dtype=bool)
    table[list(separators)] = True
    return table


#: Space and \x09-\x0D.
BLANKS = lookup(b"\x20\x09\x0a\x0b\x0c\x0d")
#: Every ASCII character that is neither letter nor digit.
NON_WORD = lookup(bytes(b for b in range(128) if not chr(b).isalnum()))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def words(buf: np.ndarray, offsets: np.ndarray, separators: np.ndarray = BLANKS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, stops and row of each word; words never cross rows."""
    if not len(buf):
        none = np.zeros(0, dtype=np.int64)
        return none, none, none
    inside = ~separators[buf]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    edges = offsets[1:-1]
    edges = edges[edges < len(buf)]
    first[edges] = inside[edges]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    edges = edges[edges > 0]
    last[edges - 1] = inside[edges - 1]
    starts = np.flatnonzero(first)
    stops = np.flatnonzero(last) + 1
    return starts, stops, np.searchsorted(offsets, starts, side="right") - 1


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of x[i : i + width] for every i with a whole window, by doubling."""
    if len(x) < width:
        return x[:0]
    out, have = x, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[: len(out) - step], out[step:])
        have += step
    return out


def ends(rows: np.ndarray, n: int) -> np.ndarray:
    """Offsets of rows 0..n-1 in a sorted array of row numbers."""
    return np.searchsorted(rows, np.arange(n + 1))
