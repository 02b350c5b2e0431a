"""Cutting texts where no token can cross, so that each distinct piece is tokenised once per batch.

A piece is a word with the white space before it; white space at a row's end is
a piece of its own.  Byte spans tile every row exactly.
"""

from __future__ import annotations

from collections.abc import Callable
from hashlib import blake2b

import numpy as np
import pyarrow as pa

from keytree.llm import arrays


class Pieces:
    """``start``/``end`` spans in row order, ``first`` bounds per row, ``index`` of one span per distinct piece, ``inverse``.

    ``opening`` pieces (at a row's start) are told apart from equal ones elsewhere.
    """

    def __init__(self, column: pa.Array, punctuation: bool = False):
        """punctuation: also cut where ASCII punctuation follows an ASCII letter."""
        self.raw, self.offsets = raw, offsets = arrays.text_bytes(column)
        words = arrays.Words(raw, offsets, punctuation=punctuation)
        row_of = np.repeat(np.arange(len(offsets) - 1), np.diff(words.first))
        begin = np.concatenate([[0], words.end[:-1]]) if len(words.end) else words.end
        begin = np.maximum(begin, offsets[row_of])
        last = np.where(np.diff(words.first) > 0, words.end[np.maximum(words.first[1:] - 1, 0)] if len(words.end) else 0, offsets[:-1])
        tails = np.flatnonzero(last < offsets[1:])
        start = np.concatenate([begin, last[tails]])
        end = np.concatenate([words.end, offsets[tails + 1]])
        row = np.concatenate([row_of, tails])
        gap = np.concatenate([words.start - begin, offsets[tails + 1] - last[tails]])
        # what stands before the word: nothing, one blank, one line feed, or other bytes by their hash
        lead = raw[np.minimum(start, len(raw) - 1)] if len(raw) else np.zeros(0, np.uint8)
        kind = np.where(gap == 0, 0, np.where(gap == 1, 1 + lead.astype(np.int64), -1))
        for i in np.flatnonzero(kind < 0):
            kind[i] = 300 + int.from_bytes(blake2b(raw[start[i] : start[i] + gap[i]].tobytes(), digest_size=5).digest(), "little")
        opening = start == offsets[row]
        body = np.concatenate([words.hash, np.full(len(tails), 0x7A11, np.uint64)])
        key = body ^ arrays.mix((kind * 2 + opening + 1).astype(np.uint64))
        order = np.argsort(start, kind="stable")
        self.start, self.end, self.opening = start[order], end[order], opening[order]
        self.first = np.searchsorted(row[order], np.arange(len(offsets)))
        self.key, self.index, self.inverse = np.unique(key[order], return_index=True, return_inverse=True)

    def distinct(self, which: np.ndarray | slice = slice(None)) -> list[bytes]:
        at = self.index[which]
        return [self.raw[a:b].tobytes() for a, b in zip(self.start[at], self.end[at])]

    def gather(self, flat: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all rows and their n+1 bounds, from the ids of the distinct pieces."""
        size = np.diff(bounds)[self.inverse]
        upto = np.concatenate([[0], np.cumsum(size)])
        at = np.arange(upto[-1]) + np.repeat(bounds[:-1][self.inverse] - upto[:-1], size)
        return flat[at], upto[self.first]


class Memo:
    """Ids of pieces seen before in this process, by 64-bit key; starts afresh beyond ``limit`` pieces."""

    def __init__(self, limit: int = 1 << 19):
        self.limit = limit
        self._clear()

    def _clear(self) -> None:
        self.key, self.bounds, self.flat = np.zeros(0, np.uint64), np.zeros(1, np.int64), np.zeros(0, np.uint32)

    def ids(self, pieces: Pieces, encode: Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids and bounds of the distinct pieces; ``encode`` gets the numbers of those not seen before."""
        at = np.searchsorted(self.key, pieces.key)
        known = np.zeros(len(at), bool)
        inside = at < len(self.key)
        known[inside] = self.key[at[inside]] == pieces.key[inside]
        new = np.flatnonzero(~known)
        if len(new):
            flat, bounds = encode(new)
            if len(self.key) + len(new) > self.limit:
                self._clear()
                if len(new) < len(pieces.key):
                    return self.ids(pieces, encode)
            key = np.concatenate([self.key, pieces.key[new]])
            size = np.concatenate([np.diff(self.bounds), np.diff(bounds)])
            begin = np.concatenate([self.bounds[:-1], bounds[:-1] + len(self.flat)])
            flat = np.concatenate([self.flat, flat.astype(np.uint32)])
            order = np.argsort(key, kind="stable")
            self.key = key[order]
            self.flat, self.bounds = _take(flat, begin[order], size[order])
            at = np.searchsorted(self.key, pieces.key)
        return _take(self.flat, self.bounds[at], self.bounds[at + 1] - self.bounds[at])


def _take(flat: np.ndarray, begin: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    bounds = np.concatenate([[0], np.cumsum(size)])
    return flat[np.arange(bounds[-1]) + np.repeat(begin - bounds[:-1], size)], bounds


def rows_with(raw: np.ndarray, offsets: np.ndarray, marks: list[bytes]) -> list[int]:
    """Rows that hold any of the byte strings."""
    data, found = raw.tobytes() if marks else b"", set()
    for mark in marks:
        at = data.find(mark)
        while at >= 0:
            r = int(np.searchsorted(offsets, at, "right")) - 1
            found.add(r)
            at = data.find(mark, int(offsets[r + 1]))
    return sorted(found)
