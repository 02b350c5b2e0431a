"""Vectorised passes over the UTF-8 bytes of an Arrow string column.

Nothing here builds a Python object per character or per word: words are byte
spans, word hashes come from prefix sums of a polynomial modulo 2^64.  Working
memory is bounded by ``WINDOW`` bytes of text (or the longest single word).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text that one vectorised pass works on.
WINDOW = 1 << 20

_BASE = 0x9E3779B97F4A7C15
_INV = pow(_BASE, -1, 1 << 64)
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 9, 10, 11, 12, 13]] = True
_LETTER = np.array([chr(i).isalpha() and i < 128 for i in range(256)])
_MARK = np.array([0x20 < i < 0x7F and not chr(i).isalnum() for i in range(256)])
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power_tables(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        for i, base in enumerate((_BASE, _INV)):
            table = np.full(max(n, WINDOW), base, np.uint64)
            table[0] = 1
            _powers[i] = np.cumprod(table, dtype=np.uint64)
    return _powers


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every input bit."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The column's bytes and the n+1 offsets of its rows; null rows are empty."""
    if not pa.types.is_large_string(column.type):
        column = column.cast(pa.large_string())
    if column.null_count:
        column = column.fill_null("")
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, at - at[0]


def windows(raw: np.ndarray, offsets: np.ndarray, size: int = 0) -> Iterator[tuple[int, int]]:
    """Byte ranges of about ``size`` bytes that end at a row's end or at white space."""
    size = size or WINDOW
    at, end = 0, len(raw)
    while at < end:
        stop = min(at + size, end)
        if stop < end:
            row_end = int(offsets[np.searchsorted(offsets, stop, "right") - 1])
            if row_end > at:
                stop = row_end
            else:  # inside one long row
                spaces = np.flatnonzero(_SPACE[raw[at:stop]])
                while not len(spaces) and stop < end:
                    stop = min(stop + size, end)
                    spaces = np.flatnonzero(_SPACE[raw[stop - size : stop]]) + (stop - size - at)
                if len(spaces) and stop < end:
                    stop = at + int(spaces[-1]) + 1
                next_row = int(offsets[np.searchsorted(offsets, at, "right")])
                if at < next_row < stop:
                    stop = next_row
        yield at, stop
        at = stop


class Words:
    """Words of all rows in order: ``start``/``end`` byte spans, ``hash``; row r owns words first[r]:first[r+1]."""

    __slots__ = ("raw", "offsets", "start", "end", "hash", "first")

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, lower: bool = False, punctuation: bool = False):
        """lower: hash A-Z as a-z.  punctuation: also part words where ASCII punctuation follows an ASCII letter."""
        self.raw, self.offsets = raw, offsets
        starts, ends, hashes = [], [], []
        for a, b in windows(raw, offsets):
            part = raw[a:b]
            if lower:
                part = part + ((part >= 0x41) & (part <= 0x5A)).astype(np.uint8) * np.uint8(0x20)
            blank = _SPACE[part]
            opens, closes = ~blank, ~blank
            row = offsets[np.searchsorted(offsets, a, "right") : np.searchsorted(offsets, b, "left")] - a
            brk = np.zeros(len(part), bool)
            brk[0] = True
            brk[row] = True
            if punctuation:
                brk[1:] |= _LETTER[part[:-1]] & _MARK[part[1:]]
            opens[1:] &= blank[:-1] | brk[1:]
            closes[:-1] &= blank[1:] | brk[1:]
            s, e = np.flatnonzero(opens), np.flatnonzero(closes) + 1
            up, down = _power_tables(len(part) + 1)
            prefix = np.zeros(len(part) + 1, np.uint64)
            np.cumsum((part.astype(np.uint64) + np.uint64(1)) * up[: len(part)], out=prefix[1:])
            hashes.append(mix((prefix[e] - prefix[s]) * down[s] + (e - s).astype(np.uint64)))
            starts.append(s + a)
            ends.append(e + a)
        self.start = np.concatenate(starts) if starts else np.zeros(0, np.int64)
        self.end = np.concatenate(ends) if ends else np.zeros(0, np.int64)
        self.hash = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        self.first = np.searchsorted(self.start, offsets, "left")


def row_sums(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sum of values[first[r]:first[r+1]] for each row r, along the first axis."""
    total = np.zeros((len(values) + 1, *values.shape[1:]), np.float64 if values.dtype.kind == "f" else values.dtype)
    np.cumsum(values, axis=0, out=total[1:])
    return total[first[1:]] - total[first[:-1]]


def slices(batch: pa.RecordBatch, column: str, size: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """The batch in runs of whole rows of about ``size`` text bytes each."""
    if batch.num_rows == 0:
        return
    _, at = text_bytes(batch.column(batch.schema.get_field_index(column)))
    row = 0
    while row < batch.num_rows:
        stop = max(row + 1, int(np.searchsorted(at, at[row] + size, "right")) - 1)
        yield batch.slice(row, stop - row)
        row = stop
