"""Words and shingles of whole texts as 64-bit numbers, by whole-array operations on an Arrow column's bytes.

A word's number is a polynomial of its bytes modulo 2**64: running sums give it for all words of a batch at once. Texts
are worked in pieces of a few MB, so that memory follows the piece; a text longer than a piece is a piece of its own.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_M = np.uint64
_R = _M(0x9E3779B97F4A7C15 | 5)  # odd: it has an inverse modulo 2**64
_RINV = _M(pow(int(_R), -1, 1 << 64))
_Q = [_M(x) for x in (0xD6E8FEB86659FD93, 0xA5CB9243F1ED0E5B, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5)]
PIECE = 1_000_000


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection that spreads the bits of each number."""
    x = (x ^ (x >> _M(30))) * _M(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _M(27))) * _M(0x94D049BB133111EB)
    return x ^ (x >> _M(31))


class Words:
    """Reads words from bytes. ``blank`` says which bytes part words; A-Z count as a-z."""

    def __init__(self, blank: np.ndarray | None = None) -> None:
        if blank is None:
            blank = np.zeros(256, bool)
            blank[[0x20, *range(0x09, 0x0E)]] = True
        self.blank = blank
        low = np.arange(256)
        low[0x41:0x5B] += 0x20
        self.table = mix64(low.astype(_M) * _M(0x9E3779B97F4A7C15) + _M(0x1234567))
        self.pow = self.inv = np.ones(1, _M)

    def _powers(self, n: int) -> None:
        if len(self.pow) < n:
            n = max(n, PIECE)
            self.pow, self.inv = (np.concatenate((np.ones(1, _M), np.cumprod(np.full(n - 1, r, _M)))) for r in (_R, _RINV))

    def __call__(self, data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of all words of the texts that begin at ``starts``, and each word's text (by position)."""
        n = len(data)
        if n == 0:
            return np.empty(0, _M), np.empty(0, np.int64)
        self._powers(n)
        word = ~self.blank[data]
        begins = np.empty(n, bool)
        begins[0], begins[1:] = True, ~word[:-1]
        begins[starts[starts < n]] = True
        ends = np.empty(n, bool)
        ends[-1], ends[:-1] = True, begins[1:] | ~word[1:]
        first, last = np.flatnonzero(begins & word), np.flatnonzero(ends & word)
        sums = np.empty(n + 1, _M)
        sums[0] = 0
        np.cumsum(self.table[data] * self.pow[:n], out=sums[1:])
        out = (sums[last + 1] - sums[first]) * self.inv[first]
        return mix64(out + (last - first + 1).astype(_M) * _Q[0]), np.searchsorted(starts, first, "right") - 1


def pieces(column: pa.Array, size: int = PIECE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """``(from, to, bytes, starts)`` of runs of rows; a null has no bytes."""
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    n = len(column)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1] if n else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if n and column.buffers()[2] is not None else np.empty(0, np.uint8)
    a = 0
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + size, "right")) - 1)
        yield a, b, data[offsets[a] : offsets[b]], offsets[a:b] - offsets[a]
        a = b


def bounds(owner: np.ndarray, n: int) -> np.ndarray:
    """Where each of ``n`` texts begins and ends in an array sorted by text."""
    return np.searchsorted(owner, np.arange(n + 1))


def shingles(words: np.ndarray, owner: np.ndarray, n: int, width: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """All windows of ``width`` words as numbers, and each one's text. A text with fewer words, but some, has one window,
    the whole of it."""
    if len(words) >= width:
        acc = np.zeros(len(words) - width + 1, _M)
        for k in range(width):
            acc += mix64(words[k : len(words) - width + 1 + k] + _Q[k])* _Q[(k + 1) % 5]
            acc = (acc << _M(7)) | (acc >> _M(57))
        inside = owner[: len(acc)] == owner[width - 1 :]
        acc, of = mix64(acc[inside]), owner[: len(inside)][inside]
    else:
        acc, of = np.empty(0, _M), np.empty(0, np.int64)
    at = bounds(owner, n)
    few = np.flatnonzero((np.diff(at) > 0) & (np.diff(at) < width))
    if len(few):
        mask = (1 << 64) - 1
        whole = []
        for i in few:
            h = int(at[i + 1] - at[i])
            for x in words[at[i] : at[i + 1]].tolist():
                h = ((h * 0x100000001B3) ^ x) & mask
            whole.append(h)
        acc, of = np.concatenate((acc, mix64(np.array(whole, _M) + _Q[4]))), np.concatenate((of, few))
        order = np.argsort(of, kind="stable")
        acc, of = acc[order], of[order]
    return acc, of
