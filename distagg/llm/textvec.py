"""Words, lines and their hashes for whole Arrow columns of text, in numpy.

A text is hashed by prefix sums: byte i of a slice weighs P**i modulo 2**64, so
the hash of any byte range is one subtraction and one product with the inverse
power of its start.  Hashes go through a finaliser that also takes the length.
No Python object is made per word.  A column is worked through in slices of
about ``SLICE`` bytes, each of whole texts, which bounds the memory used; one
text longer than that is a slice of its own, and is then worked through in blocks
of that size, so that what is held beside its bytes grows with its words only.
"""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa

SLICE = 1 << 20
_P = 0x9E3779B97F4A7C15 | 1
_INV = pow(_P, -1, 1 << 64)
_powers: list[np.ndarray] = []
_libc = ctypes.CDLL(None)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """P**i and its inverse for i up to n; kept up to the size of a slice."""
    if _powers and len(_powers[0]) > n:
        return _powers[0], _powers[1]
    size = max(n + 1, SLICE + (SLICE >> 2))
    pair = []
    for base in (_P, _INV):
        steps = np.full(size, base, dtype=np.uint64)
        steps[0] = 1
        pair.append(np.cumprod(steps))
    if size <= 2 * SLICE:
        _powers[:] = pair
    return pair[0], pair[1]


def finalise(h: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit values (the finaliser of a public generator)."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of a string column and the n + 1 offsets of its texts; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    ends = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    whole = np.frombuffer(data, np.uint8) if data is not None else np.empty(0, np.uint8)
    return whole[ends[0] : ends[-1]], ends - ends[0]


def slices(offsets: np.ndarray, most: int = SLICE) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``most`` bytes together."""
    at, n = 0, len(offsets) - 1
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + most, side="right")) - 1
        to = min(n, max(to, at + 1))
        yield at, to
        at = to


def lower_ascii(data: np.ndarray) -> np.ndarray:
    """A-Z to a-z, all other bytes as they are."""
    out = data.copy()
    for lo in range(0, len(out), SLICE):
        part = out[lo : lo + SLICE]
        part += ((part >= 65) & (part <= 90)).astype(np.uint8) << 5
    return out


def portions(batches: Iterator[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """The rows of a stream in small batches."""
    for batch in batches:
        for lo in range(0, batch.num_rows, rows):
            yield batch.slice(lo, rows)


def lean(run):
    """A function over a stream that hands freed memory back when a task ends.

    Workers live on between tasks, so what they keep is missed by other stages.
    """

    def over(batches):
        yield from run(batches)
        give_back()

    return over


def give_back() -> None:
    """Return freed memory of this process to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if hasattr(_libc, "malloc_trim"):
        _libc.malloc_trim(0)


class Ranges:
    """Hashes of byte ranges of one slice."""

    def __init__(self, data: np.ndarray):
        self.data = data
        self.whole = len(data) <= 2 * SLICE
        if self.whole:
            up, self.down = powers(len(data))
            self.sums = np.zeros(len(data) + 1, np.uint64)
            np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=self.sums[1:])

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        if not self.whole:
            return self._by_blocks(start, end)
        h = (self.sums[end] - self.sums[start]) * self.down[start]
        return finalise(h + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))

    def _by_blocks(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """The hash of a range does not depend on its place, so neighbours are hashed within their block."""
        if (start[1:] < start[:-1]).any():
            order = np.argsort(start, kind="stable")
            out = np.empty(len(start), np.uint64)
            out[order] = self._by_blocks(start[order], end[order])
            return out
        out, k = np.empty(len(start), np.uint64), 0
        while k < len(start):
            lo = int(start[k])
            to = max(k + 1, int(np.searchsorted(start, lo + SLICE // 2)))
            inside = end[k:to] <= lo + SLICE
            block = Ranges(self.data[lo : lo + SLICE])
            out[k:to][inside] = block.hash(start[k:to][inside] - lo, end[k:to][inside] - lo)
            for i in (np.flatnonzero(~inside) + k).tolist():
                out[i] = self._long(int(start[i]), int(end[i]))
            k = to
        return out

    def _long(self, start: int, end: int) -> np.uint64:
        """The hash of one range that is longer than a block, or sticks out of its block."""
        up, _ = powers(SLICE)
        total = 0
        for lo in range(start, end, SLICE):
            part = self.data[lo : min(end, lo + SLICE)].astype(np.uint64) + np.uint64(1)
            total += pow(_P, lo - start, 1 << 64) * int((part * up[: len(part)]).sum(dtype=np.uint64))
        h = np.array([(total + (end - start) * 0xD6E8FEB86659FD93) & (2**64 - 1)], np.uint64)
        return finalise(h)[0]


def spans(data: np.ndarray, offsets: np.ndarray, wanted: Callable[[np.ndarray], np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Runs of wanted bytes, cut at texts: starts, ends, and first run of each text."""
    if not len(data):
        return np.empty(0, np.int64), np.empty(0, np.int64), np.zeros(len(offsets), np.int64)
    inner = offsets[(offsets > 0) & (offsets < len(data))]
    starts, stops, last = [], [], False
    for lo in range(0, len(data), SLICE):
        here = wanted(data[lo : lo + SLICE])
        before = np.append(last, here[:-1])
        first = np.zeros(len(here), bool)
        first[inner[np.searchsorted(inner, lo) : np.searchsorted(inner, lo + len(here))] - lo] = True
        starts.append(np.flatnonzero(here & (~before | first)) + lo)
        stops.append(np.flatnonzero(before & (~here | first)) + lo)
        last = bool(here[-1])
    if last:
        stops.append(np.array([len(data)]))
    starts = np.concatenate(starts)
    return starts, np.concatenate(stops), np.searchsorted(starts, offsets)


def word_spans(data: np.ndarray, offsets: np.ndarray):
    """Words are runs of anything but space and tab to carriage return."""
    return spans(data, offsets, lambda d: ~((d == 32) | ((d >= 9) & (d <= 13))))


def grams(values: np.ndarray, k: int) -> np.ndarray:
    """Hashes of k values in a row; shorter input gives none."""
    n = len(values) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = h * np.uint64(0xD1342543DE82EF95) + values[i : i + n]
    return finalise(h)
