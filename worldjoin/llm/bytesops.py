"""Whole-batch hashing of words and byte strings with numpy, straight from Arrow buffers."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

#: Bytes hashed at a time; a longer text is a chunk of its own.
CHUNK = 1 << 20
U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: shifts and odd multipliers."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def mix1(x: int) -> np.uint64:
    return mix(np.array([x], U))[0]


class Roll:
    """Hash of any span of a sequence as a difference of prefix sums of value * base^i, modulo 2^64."""

    def __init__(self, base: int):
        self.base, self.up, self.down = base | 1, np.ones(1, U), np.ones(1, U)

    def _grow(self, n: int) -> None:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            inverse = pow(self.base, -1, 1 << 64)
            self.up = np.concatenate([np.ones(1, U), np.cumprod(np.full(size - 1, self.base, U))])
            self.down = np.concatenate([np.ones(1, U), np.cumprod(np.full(size - 1, inverse, U))])

    def prefix(self, values: np.ndarray) -> np.ndarray:
        self._grow(len(values) + 1)
        out = np.zeros(len(values) + 1, U)
        np.cumsum(values * self.up[: len(values)], out=out[1:])
        return out

    def spans(self, prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((prefix[ends] - prefix[starts]) * self.down[starts])

    def windows(self, values: np.ndarray, width: int) -> np.ndarray:
        """Hash of every run of width values."""
        n = len(values) - width + 1
        if n <= 0:
            return np.zeros(0, U)
        p = self.prefix(values)
        return mix((p[width:] - p[:n]) * self.down[:n])


BYTE_ROLL, WORD_ROLL, CHECK_ROLL = Roll(0x9E3779B97F4A7C15), Roll(0xD6E8FEB86659FD93), Roll(0xA0761D6478BD642F)
BYTE_VALUE = mix(np.arange(1, 257, dtype=U) * U(0x632BE59BD9B4E019))
IS_WHITE = np.zeros(256, bool)
IS_WHITE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()  # views: a batch of texts is not copied
    offsets = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if offsets is not None else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(offsets: np.ndarray, most: int = CHUNK):
    """Row ranges of at most `most` bytes, or of one row."""
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, "right")) - 1)
        yield lo, min(hi, n)
        lo = min(hi, n)


class Words:
    """Words of some texts: 64-bit hash, start and end byte, and row of each; `first` has each row's first word."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, breaks: np.ndarray = IS_WHITE, lower: bool = False, hashed: bool = True):
        if lower:
            data = LOWER[data]
        word = ~breaks[data]
        before = np.concatenate([[False], word[:-1]]) if len(word) else word
        after = np.concatenate([word[1:], [False]]) if len(word) else word
        if len(word):
            inner = offsets[1:-1]
            inner = inner[inner < len(word)]
            before = before.copy()
            before[inner] = False
            inner = inner[inner > 0]
            after = after.copy()
            after[inner - 1] = False
        self.start = np.flatnonzero(word & ~before)
        self.end = np.flatnonzero(word & ~after) + 1
        self.first = np.searchsorted(self.start, offsets)
        self.row = np.repeat(np.arange(len(offsets) - 1), np.diff(self.first))
        self.data = data
        if hashed:
            p = BYTE_ROLL.prefix(BYTE_VALUE[data])
            self.hash = BYTE_ROLL.spans(p, self.start, self.end)
        self.count = np.diff(self.first)


def ranges(counts: np.ndarray) -> np.ndarray:
    """0..c-1 for each count c, one after the other."""
    total = int(counts.sum())
    return np.arange(total) - np.repeat(np.cumsum(counts) - counts, counts)


def group_starts(sorted_values: np.ndarray) -> np.ndarray:
    """Where each run of equal values begins."""
    if not len(sorted_values):
        return np.zeros(0, np.int64)
    return np.flatnonzero(np.concatenate([[True], sorted_values[1:] != sorted_values[:-1]]))
