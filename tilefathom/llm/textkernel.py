"""Vectorised text primitives on Arrow string buffers: word bounds, 64-bit word and n-gram hashes, winnowing minima.

All functions work on whole texts. A batch is cut into slices of about SLICE_BYTES (a longer text is a slice of its own), so the
temporary arrays of a slice stay near 20 times that size whatever the length of the batch.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 19
_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15 | 5)
_INVERSE = _U(pow(int(_BASE), -1, 1 << 64))
_BYTE_CODES = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * _U(2) + _U(1)

#: Byte classes as tables of 256 flags.
SPACES = np.zeros(256, bool)
SPACES[[0x20, *range(0x09, 0x0E)]] = True
#: bytes of a word that is a run of anything but ASCII white space
NON_SPACE = ~SPACES
#: bytes of a word made of ASCII digits, letters and all bytes of non-ASCII characters
ALPHANUMERIC = np.zeros(256, bool)
ALPHANUMERIC[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x41, 0x5B), *range(0x80, 0x100)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit integers, so that minima and low bits are as good as random."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


class _Powers:
    """Powers of the hash base and of its inverse, grown on demand."""

    up = np.ones(1, np.uint64)
    down = np.ones(1, np.uint64)

    @classmethod
    def need(cls, n: int) -> None:
        if len(cls.up) < n:
            size = 1 << (n - 1).bit_length()
            with np.errstate(over="ignore"):
                cls.up = np.cumprod(np.concatenate([[_U(1)], np.full(size - 1, _BASE)]), dtype=np.uint64)
                cls.down = np.cumprod(np.concatenate([[_U(1)], np.full(size - 1, _INVERSE)]), dtype=np.uint64)


def lowered_codes(lower: bool) -> np.ndarray:
    codes = _BYTE_CODES.copy()
    if lower:
        codes[0x41:0x5B] = codes[0x61:0x7B]
    return codes


_CODES = {False: lowered_codes(False), True: lowered_codes(True)}


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, lower: bool = False) -> np.ndarray:
    """64-bit hash of each byte range [start, end) of data; ranges may overlap. Starts ascend."""
    if len(data) > 4 * SLICE_BYTES and len(start) > 1:  # a part at a time, which bounds the tables of powers
        cut = np.unique(np.searchsorted(start, np.arange(0, len(data), SLICE_BYTES)))
        cut = np.append(cut[cut < len(start)], len(start))
        parts = []
        for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            low, high = int(start[i]), int(end[i:j].max())
            own = data[low:high]
            parts.append(_span_hashes(own, start[i:j] - low, end[i:j] - low, lower))
        return np.concatenate(parts)
    return _span_hashes(data, start, end, lower)


def _span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, lower: bool) -> np.ndarray:
    _Powers.need(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(_CODES[lower][data] * _Powers.up[: len(data)], out=sums[1:])
    return mix((sums[end] - sums[start]) * _Powers.down[start])


def gram_hashes(items: np.ndarray, k: int) -> np.ndarray:
    """Hash of each run of k consecutive item hashes; len(items) - k + 1 of them, none if there are fewer items."""
    n = len(items) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    if k <= 8:
        total = items[:n].copy()
        for j in range(1, k):
            total = total * _BASE + items[j : j + n]
        return mix(total + _U(k))
    _Powers.need(len(items) + 1)
    sums = np.zeros(len(items) + 1, np.uint64)
    np.cumsum(items * _Powers.up[: len(items)], out=sums[1:])
    return mix((sums[k:] - sums[:n]) * _Powers.down[:n] + _U(k))


def run_hashes(items: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of each run [start, end) of item hashes."""
    _Powers.need(len(items) + 1)
    sums = np.zeros(len(items) + 1, np.uint64)
    np.cumsum(items * _Powers.up[: len(items)], out=sums[1:])
    return mix((sums[end] - sums[start]) * _Powers.down[start] + (end - start).astype(np.uint64))


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, by doubling."""
    n = len(x) - w + 1
    if n <= 0:
        return x[:0]
    have, best = 1, x
    while have * 2 <= w:
        best = np.minimum(best[: len(best) - have], best[have:])
        have *= 2
    return np.minimum(best[:n], best[w - have : w - have + n])


@dataclass
class Words:
    """Words of a slice: byte ranges in data, and for each text i the words first[i] to first[i + 1]."""

    data: np.ndarray
    offsets: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray

    @property
    def owner(self) -> np.ndarray:
        """The text of each word."""
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    def hashes(self, lower: bool = False) -> np.ndarray:
        return span_hashes(self.data, self.start, self.end, lower)

    def grams_inside(self, k: int) -> np.ndarray:
        """For each start of a k-gram over the slice's words: does it lie within one text?"""
        n = len(self.start) - k + 1
        if n <= 0:
            return np.zeros(0, bool)
        owner = self.owner
        return owner[:n] == owner[k - 1 :]


def words_of(data: np.ndarray, offsets: np.ndarray, members: np.ndarray = NON_SPACE) -> Words:
    """Maximal runs of member bytes that don't cross the ends of texts."""
    inside = members[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    start = inside.copy()
    start[1:] &= ~inside[:-1] | edge[1:-1]
    end = inside.copy()
    end[:-1] &= ~inside[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
    return Words(data, offsets, starts, ends, np.searchsorted(starts, offsets))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, offsets, is null) of a string column; a null counts as an empty text."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    missing = np.asarray(column.is_null().to_numpy(zero_copy_only=False), bool)
    if missing.any():
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + n + 1] if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offs[0] : offs[-1]], offs - offs[0], missing


def slices(offsets: np.ndarray, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about limit bytes each, one text at least."""
    n, i = len(offsets) - 1, 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(n, max(i + 1, j))
        yield i, j
        i = j


def word_slices(column: pa.Array, members: np.ndarray = NON_SPACE, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, Words]]:
    """(first text, end text, words) of each slice of a string column."""
    data, offsets, _ = text_buffers(column)
    for i, j in slices(offsets, limit):
        yield i, j, words_of(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], members)


def ragged(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """Indices start[i], start[i] + 1, ... of length[i] each, one after the other."""
    total = int(length.sum())
    if not total:
        return np.zeros(0, np.int64)
    before = np.cumsum(length) - length
    return np.repeat(start - before, length) + np.arange(total)
