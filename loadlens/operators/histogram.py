"""Median structures without Spark: a running exact median and an adaptive-bin histogram with deletes."""

from __future__ import annotations

from bisect import bisect_left, bisect_right, insort
from heapq import heappush, heappushpop


class RunningMedian:
    """Exact median of all values so far: lower half, upper half, and a middle one if their number is odd."""

    def __init__(self) -> None:
        self.low: list[float] = []
        self.high: list[float] = []
        self.middle: float | None = None

    def __len__(self) -> int:
        return len(self.low) + len(self.high) + (self.middle is not None)

    def insert(self, x: float) -> None:
        if self.middle is None:
            if self.low and x < -self.low[0]:
                x = -heappushpop(self.low, -x)
            elif self.high and x > self.high[0]:
                x = heappushpop(self.high, x)
            self.middle = x
        else:
            a, b = min(x, self.middle), max(x, self.middle)
            heappush(self.low, -a)
            heappush(self.high, b)
            self.middle = None

    def median(self) -> float | None:
        if self.middle is not None:
            return self.middle
        return (self.high[0] - self.low[0]) / 2 if self.low else None


class SortedMedian:
    """Exact median with inserts and deletes, on a sorted list."""

    def __init__(self) -> None:
        self.values: list[float] = []

    def insert(self, x: float) -> None:
        insort(self.values, x)

    def delete(self, x: float) -> None:
        del self.values[bisect_left(self.values, x)]

    def median(self) -> float | None:
        n = len(self.values)
        if not n:
            return None
        return self.values[n // 2] if n % 2 else (self.values[n // 2 - 1] + self.values[n // 2]) / 2


class AdaptiveHistogram:
    """Approximate median under inserts and deletes with at most ``max_bins`` bins.

    The first ``max_bins`` different values are kept as they are (the median is exact) and then become the
    edges of half-open bins; values outside fall into the end bins, which reach to the least and greatest
    value seen. A bin over ``split_factor`` times the mean count is halved at its middle, an emptied one
    is dropped, and above the cap the adjacent pair with the least joint count is merged. The bin of the
    median and the count up to it are kept, so reading is constant time. After a split the halves are
    estimates: a delete that meets an empty bin takes from the nearest one that isn't (``borrowed``).
    """

    def __init__(self, max_bins: int = 1200, split_factor: float = 2.0, within_bin: str = "linear"):
        if max_bins < 2:
            raise ValueError("at least two bins")
        self.max_bins, self.split_factor, self.within_bin = max_bins, split_factor, within_bin
        self.n = self.borrowed = self.splits = self.merges = self.drops = 0
        self.low, self.high = float("inf"), float("-inf")
        self.first: dict[float, int] | None = {}
        self.sorted: list[float] = []
        self.edges: list[float] = []
        self.counts: list[int] = []
        self.at = self.upto = 0

    # -- the first values

    def seed(self, values) -> None:
        for x in values:
            self.insert(x)

    def _build(self) -> None:
        values = sorted(self.first)
        self.edges = values
        self.counts = [self.first[v] for v in values[:-1]]
        self.counts[-1] += self.first[values[-1]]
        self.first, self.sorted = None, []
        self.at, self.upto = 0, self.counts[0]
        self._settle()

    # -- changes

    def _bin(self, x: float) -> int:
        return min(max(bisect_right(self.edges, x) - 1, 0), len(self.counts) - 1)

    def insert(self, x: float) -> None:
        self.n += 1
        self.low, self.high = min(self.low, x), max(self.high, x)
        if self.first is not None:
            if x not in self.first:
                insort(self.sorted, x)
            self.first[x] = self.first.get(x, 0) + 1
            if len(self.first) >= self.max_bins:
                self._build()
            return
        i = self._bin(x)
        self.counts[i] += 1
        if i <= self.at:
            self.upto += 1
        if self.counts[i] > max(2, self.split_factor * self.n / len(self.counts)):
            self._split(i)
        self._settle()

    def delete(self, x: float) -> None:
        if not self.n:
            raise ValueError("delete from an empty histogram")
        self.n -= 1
        if self.first is not None:
            self.first[x] -= 1
            if not self.first[x]:
                del self.first[x]
                del self.sorted[bisect_left(self.sorted, x)]
            return
        i = self._bin(x)
        if not self.counts[i]:
            self.borrowed += 1
            i = self._nearest_full(i)
        self.counts[i] -= 1
        if i <= self.at:
            self.upto -= 1
        if not self.counts[i] and len(self.counts) > 1:
            self._drop(i)
        self._settle()

    def _nearest_full(self, i: int) -> int:
        for step in range(1, len(self.counts)):
            for j in (i - step, i + step):
                if 0 <= j < len(self.counts) and self.counts[j]:
                    return j
        return i

    def _span(self, i: int) -> tuple[float, float]:
        a = self.edges[i] if i else min(self.edges[0], self.low)
        b = self.edges[i + 1] if i + 1 < len(self.counts) else max(self.edges[-1], self.high)
        return a, b

    def _split(self, i: int) -> None:
        a, b = self._span(i)
        middle = a + (b - a) / 2
        if not a < middle < b:
            return
        self.splits += 1
        if i == 0:
            self.edges[0] = a
        if i == len(self.counts) - 1:
            self.edges[-1] = b
        right = self.counts[i] // 2
        self.counts[i : i + 1] = [self.counts[i] - right, right]
        self.edges.insert(i + 1, middle)
        if i < self.at:
            self.at += 1
        elif i == self.at:
            self.upto -= right
        if len(self.counts) > self.max_bins:
            self._merge_lightest()

    def _merge(self, i: int) -> None:
        """Bins i and i + 1 become one."""
        if i == self.at:
            self.upto += self.counts[i + 1]
        elif i < self.at:
            self.at -= 1
        self.counts[i : i + 2] = [self.counts[i] + self.counts[i + 1]]
        del self.edges[i + 1]

    def _drop(self, i: int) -> None:
        self.drops += 1
        self._merge(i - 1 if i else 0)

    def _merge_lightest(self) -> None:
        self.merges += 1
        c = self.counts
        self._merge(min(range(len(c) - 1), key=lambda i: c[i] + c[i + 1]))

    def _settle(self) -> None:
        """Move the kept bin to the one that holds the lower middle value."""
        if not self.n:
            self.at, self.upto = 0, self.counts[0]
            return
        rank = (self.n - 1) // 2
        while self.upto <= rank:
            self.at += 1
            self.upto += self.counts[self.at]
        while self.upto - self.counts[self.at] > rank:
            self.upto -= self.counts[self.at]
            self.at -= 1

    # -- reading

    def median(self) -> float | None:
        if not self.n:
            return None
        if self.first is not None:
            return self._exact()
        a, b = self._span(self.at)
        if self.within_bin == "lower":
            return a
        if self.within_bin == "midpoint":
            return a + (b - a) / 2
        inside = (self.n / 2 - (self.upto - self.counts[self.at])) / self.counts[self.at]
        return a + (b - a) * min(max(inside, 0.0), 1.0)

    def _exact(self) -> float:
        left, right = (self.n - 1) // 2, self.n // 2
        seen, low = 0, None
        for v in self.sorted:
            seen += self.first[v]
            if low is None and seen > left:
                low = v
            if seen > right:
                return (low + v) / 2
        raise AssertionError("counts do not add up")
