"""Order statistics of ranges: codes in order of time, asked for very many ranges of places at once.

Rows are split by the highest bit of their codes, those without it first, each part in its order, then by the next bit.
The number of rows without the bit before a place tells where a range's rows go, so all ranges go down together. A
range costs a few look-ups per bit, however long it is.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


def _upto(x: np.ndarray) -> np.ndarray:
    """Running sums, 0 first."""
    return np.concatenate([np.zeros(1, np.int64), np.cumsum(x, dtype=np.int64)])


def _by_bit(code: np.ndarray, weight: np.ndarray | None, top: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(bit, rows without it before each place, their weight), from the highest bit of top on; each after rows were split by the one before."""
    for bit in range(int(top).bit_length() - 1, -1, -1):
        one = (code >> bit & 1).astype(bool)
        rows = _upto(~one)
        yield bit, rows, rows if weight is None else _upto(np.where(one, 0, weight))
        code = np.concatenate([code[~one], code[one]])
        weight = None if weight is None else np.concatenate([weight[~one], weight[one]])


def smallest(code: np.ndarray, weight: np.ndarray, lo: np.ndarray, hi: np.ndarray, k: np.ndarray) -> np.ndarray:
    """The code at rank k (from 0) of the places [lo, hi), each as often as its weight; k must be below the range's weight."""
    found = np.zeros(len(k), np.int64)
    for bit, rows, sums in _by_bit(code, weight, code.max(initial=0)):
        a, b, zeros = rows[lo], rows[hi], sums[hi] - sums[lo]
        one = k >= zeros
        found |= one.astype(np.int64) << bit
        k = np.where(one, k - zeros, k)
        lo, hi = np.where(one, rows[-1] + lo - a, a), np.where(one, rows[-1] + hi - b, b)
    return found


def fewer(code: np.ndarray, hi: np.ndarray, x: np.ndarray) -> np.ndarray:
    """How many of the first hi places hold a code below x."""
    found, lo = np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
    for bit, rows, _ in _by_bit(code, None, max(code.max(initial=0), x.max(initial=0))):
        a, b = rows[lo], rows[hi]
        one = (x >> bit & 1).astype(bool)
        found += np.where(one, b - a, 0)
        lo, hi = np.where(one, rows[-1] + lo - a, a), np.where(one, rows[-1] + hi - b, b)
    return found


def frame_medians(t: np.ndarray, load: np.ndarray, there: np.ndarray, count: np.ndarray, begin: int, window_s: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(seconds from begin on, median, whether there is one, number) of rows in order of t.

    A row stands for count readings, and for none in the median where there is no load.
    """
    ends = np.flatnonzero(np.append(t[1:] != t[:-1], True)[: len(t)]) + 1
    ends = ends[t[ends - 1] >= begin]
    seconds = t[ends - 1]
    first = np.searchsorted(t, seconds - window_s + 1)
    values, code = np.unique(load, return_inverse=True)
    weight = np.where(there, count, 0)
    n, m = _upto(count), _upto(weight)
    n, m = n[ends] - n[first], m[ends] - m[first]
    some, even = m > 0, (m > 0) & (m % 2 == 0)
    ask = lambda x: np.concatenate([x[some], x[even]])
    k = np.concatenate([(m[some] - 1) // 2, m[even] // 2])
    got = values[smallest(code, weight, ask(first), ask(ends), k)] if len(k) else np.zeros(0)
    low, high = np.full(len(m), np.nan), np.full(len(m), np.nan)
    low[some] = got[: some.sum()]
    high[even] = got[some.sum() :]
    with np.errstate(invalid="ignore"):
        median = np.where(even & (low != high), low * 0.5 + high * 0.5, low)
    return seconds, median, some, n


def held_above(since: np.ndarray, until: np.ndarray, x: np.ndarray, at: np.ndarray, limit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each at and its limit: of the intervals [since, until) that hold it, those with x above the limit, and all.

    Counted are those that have begun, less those that have ended.
    """
    values, code = np.unique(x, return_inverse=True)
    least = np.searchsorted(values, limit, side="right")
    out, n = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
    for sign, moves in ((1, since), (-1, until)):
        order = np.argsort(moves, kind="stable")
        upto = np.searchsorted(moves[order], at, side="right")
        n += sign * upto
        out += sign * (upto - fewer(code[order], upto, least))
    return out, n
