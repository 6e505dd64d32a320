"""Vectorised scanning of UTF-8 text columns: words, lines and 64-bit hashes in numpy.

A column of texts arrives as one Arrow buffer with offsets. Everything here works on slices of a few megabytes of
whole texts, so that memory does not depend on the batch size that Spark chose. Null texts count as empty.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text that are scanned at once; a longer text is a slice of its own.
SLICE_BYTES = 1 << 20

_U = np.uint64
_STEP = 0x9E3779B97F4A7C15 | 1
_STEP_INV = pow(_STEP, -1, 1 << 64)
_powers = [np.ones(1, dtype=_U), np.ones(1, dtype=_U)]


#: Entries of the power tables that a process keeps; those for a longer text go with it.
POWERS_KEPT = 1 << 22


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) >= n:
        return _powers[0], _powers[1]
    size = 1 << int(n - 1).bit_length()
    made = []
    for base in (_STEP, _STEP_INV):
        a = np.full(size, base, dtype=_U)
        a[0] = 1
        made.append(np.cumprod(a, dtype=_U, out=a))
    if size <= POWERS_KEPT:
        _powers[:] = made
    return made[0], made[1]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x ^= x >> _U(33)
    x = x * _U(0xC4CEB9FE1A85EC53)
    x ^= x >> _U(33)
    return x


_BYTE = mix64(np.arange(1, 257, dtype=_U) * _U(0xD1342543DE82EF95))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Separators of words: the space and the bytes 9 to 13.
SPACE = np.zeros(256, dtype=bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: Characters outside words in the looser sense: everything in ASCII but letters, digits and the apostrophe.
LOOSE = np.array([c < 128 and not (chr(c).isalnum() or c == 39) for c in range(256)])


def slices(texts: pa.Array | pa.ChunkedArray, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of consecutive slices; offsets start at 0 and have one entry more than rows."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if len(texts) == 0:
        return
    if texts.null_count:
        texts = texts.fill_null("")
    texts = texts.cast(pa.large_string())
    _, off, data = texts.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[texts.offset : texts.offset + len(texts) + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, dtype=np.uint8)
    a = 0
    while a < len(texts):
        b = int(np.searchsorted(offsets, offsets[a] + limit, side="right")) - 1
        b = min(max(b, a + 1), len(texts))
        yield a, b, raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]
        a = b


class Runs:
    """The words of a slice: first and end byte of each, its text's number, and where each text's words begin."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, separators: np.ndarray = SPACE):
        n = len(data)
        self.data, self.offsets, self.rows = data, offsets, len(offsets) - 1
        inside = ~separators[data]
        edge = np.zeros(n + 1, dtype=bool)
        edge[offsets] = True
        opens, closes = inside.copy(), inside.copy()
        opens[1:] &= ~inside[:-1] | edge[1:n]
        closes[:-1] &= ~inside[1:] | edge[1:n]
        self.start = np.flatnonzero(opens)
        self.end = np.flatnonzero(closes) + 1
        self.first = np.searchsorted(self.start, offsets)
        self.count = np.diff(self.first)
        self.row = np.repeat(np.arange(self.rows), self.count)
        self._sums: np.ndarray | None = None
        self._down: np.ndarray | None = None

    @classmethod
    def covering(cls, data: np.ndarray, offsets: np.ndarray, start: np.ndarray) -> Runs:
        """Words without gaps between them: each goes to the next one's first byte; every text that is not empty begins one."""
        self = cls.__new__(cls)
        self.data, self.offsets, self.rows = data, offsets, len(offsets) - 1
        self.start, self.end = start, np.append(start[1:], len(data))[: len(start)]
        self.first = np.searchsorted(start, offsets)
        self.count = np.diff(self.first)
        self.row = np.repeat(np.arange(self.rows), self.count)
        self._sums = self._down = None
        return self

    def sums(self, fold: np.ndarray | None = None) -> np.ndarray:
        """Prefix sums of the byte values times powers of an odd step; a difference, scaled back, hashes a range of bytes."""
        if self._sums is None:
            up, self._down = _power_tables(len(self.data) + 1)
            out = np.zeros(len(self.data) + 1, dtype=_U)
            np.cumsum((_BYTE if fold is None else _BYTE[fold])[self.data] * up[: len(self.data)], out=out[1:])
            self._sums = out
        return self._sums

    def hashes(self, start: np.ndarray, end: np.ndarray, fold: np.ndarray | None = None) -> np.ndarray:
        s, down = self.sums(fold), self._down
        return mix64((s[end] - s[start]) * down[start] + (end - start).astype(_U) * _U(0xA24BAED4963EE407))

    def words(self, fold: np.ndarray | None = None) -> np.ndarray:
        return self.hashes(self.start, self.end, fold)


def windows(values: np.ndarray, first: np.ndarray, count: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of ``width`` consecutive values inside each text and the place of each window's first value."""
    n = len(values)
    if n < width:
        return np.zeros(0, dtype=_U), np.zeros(0, dtype=np.int64)
    ok = np.ones(n, dtype=bool)
    ok[n - width + 1 :] = False
    for k in range(1, width):
        back = first[1:] - k
        back = back[(back >= first[:-1]) & (back < n)]
        ok[back] = False
    at = np.flatnonzero(ok)
    out = np.zeros(len(at), dtype=_U)
    for k in range(width):
        out = out * _U(0x9FB21C651E98DF25) + values[at + k]
    return mix64(out), at
