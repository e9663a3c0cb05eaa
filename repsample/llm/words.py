"""Vectorised words, lines and hashes over Arrow text columns.

Every operator of this subpackage that looks at words sees them through this module, so
"word" means one thing: a maximal run of bytes outside ``0x20`` and ``0x09-0x0D``.  A batch of
texts is handled as one byte buffer; a word, a line or a window of words becomes one unsigned
64-bit number, computed for the whole buffer at once.  No step looks at one word at a time in
Python.  Memory is about forty bytes for each byte of the largest slice that is handled; a
slice is at most ``SLICE_BYTES`` unless one text alone is longer.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 20
_MULT = np.uint64(0x9E3779B97F4A7C15 | 1)
_MULT_INV = np.uint64(pow(int(_MULT), -1, 1 << 64))

SEPARATOR = np.zeros(256, dtype=bool)
SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (the public splitmix step)."""
    x = np.asarray(x, dtype=np.uint64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def pair_hash(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """An ordered hash of two 64-bit hashes."""
    with np.errstate(over="ignore"):
        return mix(np.asarray(a, np.uint64) * np.uint64(0xD1342543DE82EF95) + np.asarray(b, np.uint64) + np.uint64(0x632BE59BD9B4E019))


_BYTES = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xA24BAED4963EE407))
_BYTES_LOWER = _BYTES.copy()
_BYTES_LOWER[65:91] = _BYTES[97:123]

_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse, at least n of each."""
    if len(_powers[0]) < n:
        size = max(n, 1 << 16)
        for k, base in enumerate((_MULT, _MULT_INV)):
            table = np.full(size, base, np.uint64)
            table[0] = 1
            _powers[k] = np.multiply.accumulate(table)
    return _powers[0], _powers[1]


@dataclass
class Texts:
    """A slice of texts as bytes: text i is ``data[offsets[i]:offsets[i + 1]]``."""

    data: np.ndarray
    offsets: np.ndarray
    first: int

    def __len__(self) -> int:
        return len(self.offsets) - 1

    def starts_flag(self) -> np.ndarray:
        flag = np.zeros(len(self.data) + 1, dtype=bool)
        flag[self.offsets] = True
        return flag

    def word_mask(self) -> np.ndarray:
        return ~SEPARATOR[self.data]

    def words(self, mask: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, end and text index of every word, in order."""
        mask = self.word_mask() if mask is None else mask
        flag = self.starts_flag()
        before = np.empty_like(mask)
        before[:1] = False
        before[1:] = mask[:-1]
        begins = np.flatnonzero(mask & (~before | flag[:-1]))
        after = np.empty_like(mask)
        after[-1:] = False
        after[:-1] = mask[1:]
        ends = np.flatnonzero(mask & (~after | flag[1:])) + 1
        return begins, ends, np.searchsorted(self.offsets, begins, side="right") - 1

    def prefix_hash(self, lower: bool) -> np.ndarray:
        power, _ = _power_tables(len(self.data) + 1)
        total = np.zeros(len(self.data) + 1, np.uint64)
        with np.errstate(over="ignore"):
            np.cumsum((_BYTES_LOWER if lower else _BYTES)[self.data] * power[: len(self.data)], out=total[1:])
        return total

    def span_hash(self, prefix: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """One hash for each span of bytes; equal spans have equal hashes wherever they stand."""
        _, inverse = _power_tables(len(self.data) + 1)
        with np.errstate(over="ignore"):
            return mix((prefix[ends] - prefix[begins]) * inverse[begins] + (ends - begins).astype(np.uint64))

    def sums(self, flags: np.ndarray) -> np.ndarray:
        """For each text the number of set flags, one flag for each byte."""
        total = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=total[1:])
        return total[self.offsets[1:]] - total[self.offsets[:-1]]


def slices(column: pa.Array | pa.ChunkedArray, limit: int = SLICE_BYTES) -> Iterator[Texts]:
    """The texts of a string column in slices of about ``limit`` bytes; null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return
    buffers = column.buffers()
    offsets = np.frombuffer(buffers[1], np.int64, n + 1 + column.offset)[column.offset :]
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None and buffers[2].size else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + limit, side="right")) - 1
        to = min(n, max(at + 1, to))
        yield Texts(data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at], at)
        at = to


def word_hashes(texts: Texts, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Hash and text index of every word of a slice, in order."""
    begins, ends, doc = texts.words()
    return texts.span_hash(texts.prefix_hash(lower), begins, ends), doc


def windows(hashes: np.ndarray, doc: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and first position of every run of n words that stays within one text."""
    if len(hashes) < n:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    at = np.flatnonzero(doc[: len(doc) - n + 1] == doc[n - 1 :])
    out = hashes[at]
    for k in range(1, n):
        out = pair_hash(out, hashes[at + k])
    return out, at
