"""Vectorised text kernels over Arrow string columns.

Whole texts are walked as UTF-8 bytes. A word is a maximal run of characters other than
0x20 and 0x09-0x0D, so splitting bytes and splitting code points agree. Work goes in chunks
of about a megabyte, or one document where that is longer, so memory follows the longest text.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 1 << 20
_TABLE_OFFSETS = 64


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    x = np.asarray(x, dtype=np.uint64).copy()
    with np.errstate(over="ignore"):
        x ^= x >> np.uint64(30)
        x *= np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(27)
        x *= np.uint64(0x94D049BB133111EB)
        x ^= x >> np.uint64(31)
    return x


@lru_cache(1)
def _byte_table() -> np.ndarray:
    return mix64(np.arange(_TABLE_OFFSETS * 256, dtype=np.uint64) + np.uint64(0x9E3779B97F4A7C15))


@lru_cache(1)
def word_byte() -> np.ndarray:
    table = np.ones(256, dtype=bool)
    table[[0x20, *range(0x09, 0x0E)]] = False
    return table


@lru_cache(1)
def lower_byte() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[65:91] += 32
    return table


def strings(column: pa.Array | pa.ChunkedArray) -> pa.Array:
    """The column as large binary without nulls; a null text is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if pa.types.is_null(column.type):
        column = column.cast(pa.string())
    return column.fill_null("").cast(pa.large_binary())


def raw(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a string column and the n + 1 offsets of its rows."""
    column = strings(column)
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    return np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8), offsets


def chunks(column: pa.Array | pa.ChunkedArray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets from 0) of runs of rows of at most ``most`` bytes, or of one row."""
    data, offsets = raw(column)
    n, row = len(offsets) - 1, 0
    while row < n:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + most, "right")) - 1)
        end = min(end, n)
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def runs(member: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and first-of-row index of the maximal runs of true bytes, cut at rows."""
    n = len(member)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before, after = np.empty(n, dtype=bool), np.empty(n, dtype=bool)
    before[0], before[1:] = False, member[:-1]
    after[-1], after[:-1] = False, member[1:]
    start = np.flatnonzero(member & (~before | edge[:-1]))
    end = np.flatnonzero(member & (~after | edge[1:])) + 1
    return start, end, np.searchsorted(start, offsets)


def run_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each run of bytes: position-dependent byte codes, summed and mixed with the length."""
    if not len(start):
        return np.zeros(0, np.uint64)
    size = end - start
    first = np.zeros(len(size), np.int64)
    np.cumsum(size[:-1], out=first[1:])
    within = np.arange(int(size.sum())) - np.repeat(first, size)
    code = buf[within + np.repeat(start, size)].astype(np.int64)
    code += within << 8
    if int(size.max()) <= _TABLE_OFFSETS:
        value = _byte_table()[code]
    else:
        value = mix64(code.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    with np.errstate(over="ignore"):
        return mix64(np.add.reduceat(value, first) + size.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def window_hashes(words: np.ndarray, width: int) -> np.ndarray:
    """Hashes of all windows of ``width`` successive words; windows over a row's end are the caller's to skip."""
    if len(words) < width:
        return np.zeros(0, np.uint64)
    # odd factors without a common pattern: those of a progression would make repeated words collide
    factors = mix64(np.arange(1, width + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
    with np.errstate(over="ignore"):
        total = np.zeros(len(words) - width + 1, np.uint64)
        for k in range(width):
            total += words[k : len(words) - width + 1 + k] * factors[k]
    return mix64(total + np.uint64(width))


def sequence_hash(words: np.ndarray) -> np.uint64:
    """The hash of one short sequence of words, apart from that of a window unless of the same length."""
    return window_hashes(words, len(words))[0]


def code_points(buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Code points before each byte offset given: a prefix count of bytes that begin a character."""
    begun = np.zeros(len(buf) + 1, np.int64)
    np.cumsum((buf & 0xC0) != 0x80, out=begun[1:])
    return begun[offsets]


def per_row(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of ``values`` over rows whose values begin at ``first[i]`` and end at ``first[i + 1]``."""
    total = np.zeros(len(values) + 1, np.result_type(values.dtype, np.int64))
    np.cumsum(values, out=total[1:])
    return total[first[1:]] - total[first[:-1]]
