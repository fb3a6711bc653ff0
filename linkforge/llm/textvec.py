"""Vectorised work on the bytes of Arrow string columns: words, their 64-bit hashes, shingles, cut points.

All of it runs on slices of about SLICE bytes, so memory stays bounded whatever the batch; a single longer
text makes a slice of its own. Hashes are polynomials modulo 2^64 over a table of random byte values, taken
from one running sum a slice, and mixed at the end.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE = 1 << 20

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_rng = np.random.default_rng(20240229)
_BYTE_VALUES = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * _U(2) + _U(1)
_STEP_VALUES = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * _U(2) + _U(1)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_LOWER_VALUES = _BYTE_VALUES[LOWER]


def byte_class(*ranges: tuple[int, int]) -> np.ndarray:
    """A table of 256 truth values, true outside the given inclusive byte ranges."""
    table = np.ones(256, dtype=bool)
    for lo, hi in ranges:
        table[lo : hi + 1] = False
    return table


#: Word bytes: not white space; and letters, digits or anything beyond ASCII.
NOT_SPACE = byte_class((0x20, 0x20), (0x09, 0x0D))
ALNUM = byte_class((0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F))

_powers = {"up": np.ones(1, dtype=np.uint64), "down": np.ones(1, dtype=np.uint64)}


def _power_table(which: str, base: int, n: int) -> np.ndarray:
    table = _powers[which]
    if len(table) < n:
        table = np.full(max(n, SLICE + 4096), base, dtype=np.uint64)
        table[0] = 1
        np.multiply.accumulate(table, out=table)
        _powers[which] = table
    return table[:n]


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective finaliser of 64-bit values."""
    x = x + _U((seed * 0xD1B54A32D192ED03 + 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF)
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary array; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    buffers = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offsets = np.frombuffer(buffers[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(column: pa.Array, most: int = SLICE) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets) of runs of rows of about `most` bytes together."""
    data, offsets = string_buffers(column)
    at, n = 0, len(offsets) - 1
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1
        to = min(max(to, at + 1), n)
        yield at, to, data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def word_spans(data: np.ndarray, offsets: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, first word of each text and one past the last): maximal runs of bytes in the class, within texts."""
    inside = np.zeros(len(data) + 2, dtype=np.int8)
    inside[1:-1] = table[data]
    change = np.diff(inside)
    starts, ends = np.flatnonzero(change == 1), np.flatnonzero(change == -1)
    edge = np.unique(offsets[1:-1])
    edge = edge[(edge > 0) & (edge < len(data))]
    edge = edge[(inside[edge] & inside[edge + 1]) == 1]
    if len(edge):
        starts, ends = np.sort(np.concatenate([starts, edge])), np.sort(np.concatenate([ends, edge]))
    return starts, ends, np.searchsorted(starts, offsets)


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool = False) -> np.ndarray:
    """A 64-bit hash of each span's bytes, A-Z taken as a-z if lower."""
    sums = np.zeros(len(data) + 1, dtype=np.uint64)
    values = (_LOWER_VALUES if lower else _BYTE_VALUES)[data]
    values *= _power_table("up", _BASE, len(data))
    np.cumsum(values, out=sums[1:])
    h = sums[ends] - sums[starts]
    h *= _power_table("down", _INVERSE, len(data) + 1)[starts]
    return mix(h ^ ((ends - starts).astype(np.uint64) << _U(48)))


def shingles(words: np.ndarray, n: int) -> np.ndarray:
    """The hash of each n consecutive words; empty if there are fewer."""
    if len(words) < n:
        return np.zeros(0, dtype=np.uint64)
    total = np.zeros(len(words) - n + 1, dtype=np.uint64)
    for k in range(n):
        total += words[k : len(words) - n + 1 + k] * _STEP_VALUES[k]
    return mix(total)


def whole(words: np.ndarray) -> np.ndarray:
    """One hash of a short sequence of words as a whole, never that of a shingle of the same words."""
    total = (words * _STEP_VALUES[np.arange(len(words)) % 64]).sum(dtype=np.uint64) + _U(len(words))
    return mix(np.array([total], dtype=np.uint64), seed=77)


def text_shingle_sets(column: pa.Array, n: int, table: np.ndarray = NOT_SPACE) -> Iterator[tuple[int, np.ndarray]]:
    """(row, its sorted distinct shingle hashes); fewer than n words make one shingle, none make none."""
    for at, to, data, offsets in slices(column):
        starts, ends, first = word_spans(data, offsets, table)
        h = span_hashes(data, starts, ends, lower=True)
        s = shingles(h, n)
        for k in range(to - at):
            a, b = first[k], first[k + 1]
            if b - a >= n:
                u = np.sort(s[a : b - n + 1])
                keep = np.empty(len(u), dtype=bool)
                keep[0] = True
                np.not_equal(u[1:], u[:-1], out=keep[1:])
                yield at + k, u[keep]
            else:
                yield at + k, whole(h[a:b]) if b > a else np.zeros(0, dtype=np.uint64)
