"""Vectorised work on the UTF-8 bytes of many texts at once: words, word hashes, windows, minimisers.

Texts come as Arrow binary columns and are cut into chunks of whole texts, so memory is bounded by one chunk (or one text).
"""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Any odd multiplier gives an exact rolling hash modulo 2**64; this one is the 64-bit golden ratio, made odd.
BASE = np.uint64(0x9E3779B97F4A7C15)
CHUNK = 1 << 19
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """Finalizer of splitmix64: spreads the bits of a 64-bit value."""
    x = x.astype(np.uint64)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Powers:
    """BASE**i and its inverse, as far as they have been asked for."""

    def __init__(self):
        self.up, self.down = np.ones(1, np.uint64), np.ones(1, np.uint64)

    def upto(self, n: int) -> None:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            inverse = np.uint64(pow(int(BASE), -1, 1 << 64))
            for name, step in (("up", BASE), ("down", inverse)):
                x = np.full(size, step, np.uint64)
                x[0] = 1
                setattr(self, name, np.multiply.accumulate(x))


POWERS = Powers()


class Chunk:
    """Some whole texts: data (bytes), begin and end of each, and the number of the first in its batch."""

    def __init__(self, data: np.ndarray, bounds: np.ndarray, first: int):
        self.data, self.begin, self.end, self.first = data, bounds[:-1], bounds[1:], first
        self._sums = None

    def __len__(self) -> int:
        return len(self.begin)

    def sums(self) -> np.ndarray:
        if self._sums is None:
            POWERS.upto(len(self.data) + 1)
            self._sums = np.zeros(len(self.data) + 1, np.uint64)
            np.cumsum((self.data.astype(np.uint64) + np.uint64(1)) * POWERS.up[: len(self.data)], out=self._sums[1:])
        return self._sums

    def range_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """A hash of the bytes of each range that depends on these bytes only."""
        s = self.sums()
        return mix64((s[end] - s[start]) * POWERS.down[start])

    def window_hash(self, width: int) -> np.ndarray:
        """The hash of the `width` bytes from each place on (across texts too: mask those)."""
        s, n = self.sums(), len(self.data) - width + 1
        return mix64((s[width:] - s[:-width]) * POWERS.down[:n]) if n > 0 else np.zeros(0, np.uint64)

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """start, end and text number of each word."""
        n = len(self.data)
        if not n:
            return (np.zeros(0, np.int64),) * 3
        ink = ~SPACE[self.data]
        opens = ink.copy()
        opens[1:] &= ~ink[:-1]
        some = self.begin[self.begin < self.end]
        opens[some] = ink[some]
        closes = ink.copy()
        closes[:-1] &= ~ink[1:]
        closes[some[1:] - 1] |= ink[some[1:] - 1]
        start, end = np.flatnonzero(opens), np.flatnonzero(closes) + 1
        return start, end, np.searchsorted(self.end, start, side="right")


def chunks(column: pa.Array, most: int = CHUNK) -> Iterator[Chunk]:
    """Chunks of a binary (or string) column without nulls."""
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1)
        yield Chunk(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], lo)
        lo = hi


def sliding_argmin(keys: np.ndarray, width: int) -> np.ndarray:
    """For each window of `width` keys, the place of its least key, the leftmost of equal ones. Only 40 bits of a key count."""
    n = len(keys) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    if len(keys) >= 1 << 24:  # a very long text: in overlapping parts
        step = (1 << 23) - width
        parts = [sliding_argmin(keys[lo : lo + step + width - 1], width) + lo for lo in range(0, n, step)]
        return np.concatenate(parts)[:n]
    packed = (keys & np.uint64(0xFFFFFFFFFF000000)) | np.arange(len(keys), dtype=np.uint64)
    pad = -len(packed) % width
    blocks = np.concatenate([packed, np.full(pad, np.iinfo(np.uint64).max, np.uint64)]).reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return (np.minimum(back[:n], ahead[width - 1 : width - 1 + n]) & np.uint64(0xFFFFFF)).astype(np.int64)


def tidied(run):
    """A batch function that gives a worker's unused memory back when it ends: workers live on and share their executor's memory."""

    def whole(batches):
        try:
            yield from run(batches)
        finally:
            if len(POWERS.up) > 2 * CHUNK + 2:
                POWERS.__init__()
            pa.default_memory_pool().release_unused()
            gc.collect()
            with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
                ctypes.CDLL(None).malloc_trim(0)

    return whole


def column_of(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def longs(values: np.ndarray) -> pa.Array:
    """uint64 values as signed longs with the same bits."""
    return pa.array(np.ascontiguousarray(values).view(np.int64) if values.dtype == np.uint64 else values.astype(np.int64), pa.int64())
