"""Vectorised text kernels over Arrow string columns: words, XXH64, window hashes.

A word is a maximal run of bytes other than space and the controls 0x09-0x0D; as no UTF-8
continuation byte is among them, splitting bytes equals splitting code points. Nulls and empty
texts have no words. Work goes in slices of about ``SLICE_BYTES``, so memory follows the slice
or the longest single text, never the Arrow batch.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 19

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True

# The five primes of the published XXH64 definition.
_P1 = np.uint64(0x9E3779B185EBCA87)
_P2 = np.uint64(0xC2B2AE3D27D4EB4F)
_P3 = np.uint64(0x165667B19E3779F9)
_P4 = np.uint64(0x85EBCA77C2B2AE63)
_P5 = np.uint64(0x27D4EB2F165667C5)


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, row offsets into bytes) of each slice of a string column."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    buffers = column.buffers()
    if n == 0:
        return
    offsets = np.frombuffer(buffers[1], dtype=kind)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], dtype=np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), n)
        yield lo, hi, data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


class Words:
    """Words of the rows of one slice, in one buffer where consecutive words of a row are one byte apart."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, lower: bool = False):
        rows = len(offsets) - 1
        solid = ~_SPACE[data]
        begin, finish = solid.copy(), solid.copy()
        if len(data):
            begin[1:] &= ~solid[:-1]
            finish[:-1] &= ~solid[1:]
            edge = offsets[:-1][np.diff(offsets) > 0]
            begin[edge] = solid[edge]
            edge = offsets[1:][np.diff(offsets) > 0] - 1
            finish[edge] = solid[edge]
        starts = np.flatnonzero(begin)
        #: first word of each row; the last entry is the number of words
        self.first = np.searchsorted(starts, offsets).astype(np.int64)
        keep = solid
        if len(data):
            keep = solid.copy()
            keep[1:] |= solid[:-1]
        place = np.cumsum(keep) - 1
        buf = data[keep]
        buf = np.where(_SPACE[buf], np.uint8(32), buf)
        if lower:
            buf = np.where((buf >= 65) & (buf <= 90), buf | np.uint8(32), buf)
        self.buf = buf
        self.start = place[starts].astype(np.int64) if len(data) else starts
        self.end = place[np.flatnonzero(finish)].astype(np.int64) + 1 if len(data) else starts
        self.rows = rows
        self.count = np.diff(self.first)

    def row_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.rows), self.count)

    def hashes(self, seed: int = 0) -> np.ndarray:
        return xxh64(self.buf, self.start, self.end - self.start, seed)

    def windows(self, k: int) -> np.ndarray:
        """Index of the first word of each window of k words that lies in one row."""
        left = np.repeat(self.first[1:], self.count) - np.arange(len(self.start))
        return np.flatnonzero(left >= k)


def _rotl(x: np.ndarray, r: int) -> np.ndarray:
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


def xxh64(buf: np.ndarray, start: np.ndarray, length: np.ndarray, seed: int = 42) -> np.ndarray:
    """XXH64 of many byte ranges of one buffer at once, equal to the scalar hash of each."""
    n = len(start)
    if n == 0:
        return np.zeros(0, np.uint64)
    padded = np.concatenate([buf, np.zeros(40, np.uint8)])
    size = len(padded) - 7
    eight = np.ascontiguousarray(np.ndarray((size,), "<u8", padded.tobytes(), 0, (1,)))
    seed64 = np.uint64(seed)
    at = start.astype(np.int64).copy()
    left = length.astype(np.int64).copy()
    with np.errstate(over="ignore"):
        h = np.full(n, seed64 + _P5, np.uint64)
        long = np.flatnonzero(left >= 32)
        if len(long):
            lanes = [np.full(len(long), seed64 + v, np.uint64) for v in (_P1 + _P2, _P2, np.uint64(0), np.uint64(0) - _P1)]
            busy = np.arange(len(long))
            while len(busy):
                rows = long[busy]
                for lane, shift in zip(lanes, (0, 8, 16, 24), strict=True):
                    lane[busy] = _rotl(lane[busy] + eight[at[rows] + shift] * _P2, 31) * _P1
                at[rows] += 32
                left[rows] -= 32
                busy = busy[left[rows] >= 32]
            mixed = _rotl(lanes[0], 1) + _rotl(lanes[1], 7) + _rotl(lanes[2], 12) + _rotl(lanes[3], 18)
            for lane in lanes:
                mixed = (mixed ^ (_rotl(lane * _P2, 31) * _P1)) * _P1 + _P4
            h[long] = mixed
        h += length.astype(np.uint64)
        rows = np.flatnonzero(left >= 8)
        while len(rows):
            h[rows] = _rotl(h[rows] ^ (_rotl(eight[at[rows]] * _P2, 31) * _P1), 27) * _P1 + _P4
            at[rows] += 8
            left[rows] -= 8
            rows = rows[left[rows] >= 8]
        rows = np.flatnonzero(left >= 4)
        if len(rows):
            h[rows] = _rotl(h[rows] ^ ((eight[at[rows]] & np.uint64(0xFFFFFFFF)) * _P1), 23) * _P2 + _P3
            at[rows] += 4
            left[rows] -= 4
        rows = np.flatnonzero(left > 0)
        while len(rows):
            h[rows] = _rotl(h[rows] ^ (padded[at[rows]].astype(np.uint64) * _P5), 11) * _P1
            at[rows] += 1
            left[rows] -= 1
            rows = rows[left[rows] > 0]
        h ^= h >> np.uint64(33)
        h *= _P2
        h ^= h >> np.uint64(29)
        h *= _P3
        h ^= h >> np.uint64(32)
    return h


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every input bit."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Ranges:
    """Hash of any range of a sequence of 64-bit values in constant time: sums of x[i] * base**i modulo 2**64."""

    _tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def __init__(self, values: np.ndarray, base: int = 0x2545F4914F6CDD1D):
        self.base, n = base, len(values) + 1
        power, inverse = self._powers(n)
        with np.errstate(over="ignore"):
            self.sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * power[: n - 1], dtype=np.uint64)])
        self.inverse = inverse

    def _powers(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        have = self._tables.get(self.base)
        if have is None or len(have[0]) < n:
            size = max(n, 1 << 18)
            with np.errstate(over="ignore"):
                table = []
                for b in (self.base, pow(self.base, -1, 1 << 64)):
                    steps = np.full(size, np.uint64(b), np.uint64)
                    steps[0] = 1
                    table.append(np.cumprod(steps, dtype=np.uint64))
            self._tables[self.base] = have = (table[0], table[1])
        return have

    def hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return mix((self.sums[end] - self.sums[start]) * self.inverse[start] + (end - start).astype(np.uint64))


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
