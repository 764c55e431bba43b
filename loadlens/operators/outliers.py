"""Outlier plugs: those whose median over a sliding window is above the global one, as a share of their house."""

from __future__ import annotations

import math
from bisect import bisect_left, bisect_right, insort
from collections import deque
from collections.abc import Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType
from pyspark.sql.window import Window

from ..functions.columns import floor_div, outlier_pct
from ..schema import OUTLIER_COLUMNS, WINDOWS
from .histogram import AdaptiveHistogram, SortedMedian
from .ranges import held_above
from .sliding import by_runs, global_medians, plug_median_intervals, runs_of, sliding_adaptive_median, sliding_median_binned, window_medians


# ---- per second of time, as joins -------------------------------------------------------------------


def match_intervals(intervals: DataFrame, instants: DataFrame, window_s: int, bucket_s: int = 86400, readings: DataFrame | None = None) -> DataFrame:
    """(t, house_id, n_out, n_plugs) for houses with an active plug at t, by the intervals of all plugs: for comparison with ranks.

    A house and a bucket of time are one piece of work, which counts the intervals that hold each instant and, by their
    medians' ranks, those above g; no rows of a plug and an instant are made. readings, if given, tell which houses
    are asked when; else the intervals do.
    """
    keys = ["house_id", *(["peer"] if "peer" in intervals.columns and "peer" in instants.columns else [])]
    bucket = lambda c: floor_div(c, bucket_s)
    spread = intervals.select(*keys, "t", "until", "median").withColumn("block", F.explode(F.sequence(bucket(F.col("t")), bucket(F.col("until") - 1))))
    active = spread.select(*keys, "block").distinct() if readings is None else active_blocks(readings, window_s, bucket_s, keys)
    both, schema = _asked(spread, instants, active, keys, bucket_s)

    def work(table: pa.Table) -> pa.Table:
        cuts, rows, out = runs_of(table, [*keys, "block"]).tolist(), [], ([], [])
        asks = table.column("asks").to_numpy()
        t, median = table.column("t").to_numpy(), table.column("median").to_numpy()
        until = pa.compute.fill_null(table.column("until"), 0).to_numpy()
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            a, b = lo + np.flatnonzero(asks[lo:hi]), lo + np.flatnonzero(~asks[lo:hi])
            n_out, n = held_above(t[b], until[b], median[b], t[a], median[a])
            rows.append(a[n > 0])
            for x, y in zip(out, (n_out, n), strict=True):
                x.append(y[n > 0])
        take = pa.array(np.concatenate(rows), pa.int64())
        return pa.table([*[table.column(c).take(take) for c in (*keys, "t")], *[pa.array(np.concatenate(x), pa.int64()) for x in out]], names=[*keys, "t", "n_out", "n_plugs"])

    return by_runs(both, [*keys, "block"], [], work, schema).select("t", *keys, "n_out", "n_plugs")


def _asked(spread: DataFrame, instants: DataFrame, active: DataFrame, keys: Sequence[str], block_s: int) -> tuple[DataFrame, StructType]:
    """Intervals and, marked by asks with g as their median, the instants that active houses are asked at; and the schema of counts."""
    asked = instants.withColumn("block", floor_div(F.col("t"), block_s)).join(active, [*keys[1:], "block"]).select(*keys, "block", F.lit(True).alias("asks"), "t", F.lit(None).cast("long").alias("until"), F.col("g").alias("median"))
    both = spread.select(*keys, "block", F.lit(False).alias("asks"), "t", "until", "median").unionByName(asked)
    return both, both.select(*keys, "t").schema.add("n_out", "long").add("n_plugs", "long")


def _ranked(since: np.ndarray, until: np.ndarray, median: np.ndarray, at: np.ndarray, g: np.ndarray, changes: bool) -> tuple[list, list, list]:
    """(t, plugs above g, plugs) at the instants in order; with changes, only the first one and those that differ from the one before."""
    moves = np.concatenate([since, until])
    order = np.lexsort([np.concatenate([np.ones(len(since), np.int8), np.zeros(len(until), np.int8)]), moves])
    times, which = moves[order].tolist(), order.tolist()
    medians, come = np.concatenate([median, median]).tolist(), len(since)
    held: list[float] = []
    out, i, size, last = ([], [], []), 0, len(times), None
    sort = np.argsort(at, kind="stable")
    for t, x in zip(at[sort].tolist(), g[sort].tolist(), strict=True):
        while i < size and times[i] <= t:
            k = which[i]
            if k < come:
                insort(held, medians[k])
            else:
                del held[bisect_left(held, medians[k])]
            i += 1
        n = len(held)
        now = n - bisect_right(held, x), n
        if (n and not changes) or (changes and now != last):
            out[0].append(t)
            out[1].append(now[0])
            out[2].append(n)
        last = now
    return out


def active_blocks(readings: DataFrame, window_s: int, block_s: int, keys: Sequence[str] = ("house_id",), then: bool = False) -> DataFrame:
    """(keys, block): the blocks of time in which a house has an active plug; with then, also the next one that has
    an instant, where a house may be seen to fall silent."""
    block = lambda c: floor_div(c, block_s)
    seen = readings.select(*keys, block(F.col("t")).alias("a"), block(F.col("t") + (window_s - 1)).alias("b")).distinct()
    active = seen.select(*keys, F.explode(F.sequence("a", "b")).alias("block")).distinct()
    if not then:
        return active
    order = Window.partitionBy(*keys[1:]).orderBy("block")  # a row per block of time
    instants = readings.select(*keys[1:], block(F.col("t")).alias("block")).distinct().select(*keys[1:], "block", F.lead("block").over(order).alias("next"))
    return active.unionByName(active.join(instants.where("next IS NOT NULL"), [*keys[1:], "block"]).select(*keys, F.col("next").alias("block"))).distinct()


def ranked_outliers(readings: DataFrame, intervals: DataFrame, instants: DataFrame, window_s: int, block_s: int = 86400, changes: bool = False) -> DataFrame:
    """The same counts from a sorted array of a house's plug medians: a change moves one entry, a count is a bisection.

    A house and a block of time are one piece of work, so a house with very many plugs is many pieces. With
    changes, only instants whose counts differ from the one before are given, among them one without
    active plugs where a house falls silent, and the first of each block. readings are those of the intervals and
    tell which houses are asked when.
    """
    keys = ["house_id", *(["peer"] if "peer" in intervals.columns and "peer" in instants.columns else [])]
    block = lambda c: floor_div(c, block_s)
    spread = intervals.select(*keys, "t", "until", "median").withColumn("block", F.explode(F.sequence(block(F.col("t")), block(F.col("until") - 1))))
    active = active_blocks(readings, window_s, block_s, keys, changes)
    both, schema = _asked(spread, instants, active, keys, block_s)

    def work(table: pa.Table) -> pa.Table:
        cuts, rows, out = runs_of(table, [*keys, "block"]).tolist(), [], ([], [], [])
        asks = table.column("asks").to_numpy()
        t, median = table.column("t").to_numpy(), table.column("median").to_numpy()
        until = pa.compute.fill_null(table.column("until"), 0).to_numpy()
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            a, b = lo + np.flatnonzero(asks[lo:hi]), lo + np.flatnonzero(~asks[lo:hi])
            got = _ranked(t[b], until[b], median[b], t[a], median[a], changes)
            rows += [lo] * len(got[0])
            for x, y in zip(out, got, strict=True):
                x += y
        take = pa.array(rows, pa.int64())
        return pa.table([*[table.column(c).take(take) for c in keys], *[pa.array(x, pa.int64()) for x in out]], names=[*keys, "t", "n_out", "n_plugs"])

    return by_runs(both, [*keys, "block"], [], work, schema).select("t", *keys, "n_out", "n_plugs")


def house_percentages(matched: DataFrame, denominator: str = "active", readings: DataFrame | None = None) -> DataFrame:
    """matched with pct: of the plugs active in the window, or of those seen up to then."""
    if denominator == "active":
        return matched.withColumn("pct", outlier_pct(F.col("n_out"), F.col("n_plugs")))
    first = readings.groupBy("house_id", "plug_id").agg(F.min("t").alias("t")).groupBy("house_id", "t").agg(F.count("*").alias("new"))
    both = matched.withColumn("new", F.lit(0)).unionByName(first.select("t", "house_id", F.lit(None).cast("long").alias("n_out"), F.lit(None).cast("long").alias("n_plugs"), F.col("new").cast("int").alias("new")))
    seen = Window.partitionBy("house_id").orderBy("t").rangeBetween(Window.unboundedPreceding, 0)
    return both.withColumn("seen", F.sum("new").over(seen)).where("n_plugs IS NOT NULL").select("t", "house_id", "n_out", F.col("seen").alias("n_plugs"), outlier_pct(F.col("n_out"), F.col("seen")).alias("pct"))


def emit_changes(percentages: DataFrame, keys: Sequence[str] = ("window_s", "house_id"), order: Sequence[str] = ("t",)) -> DataFrame:
    """Only the rows whose share differs from the one before; every house starts at 0."""
    before = F.lag("pct", 1, 0.0).over(Window.partitionBy(*keys).orderBy(*order))
    return percentages.withColumn("_before", before).where(F.col("pct") != F.col("_before")).drop("_before")


def with_silent_houses(percentages: DataFrame, instants: DataFrame) -> DataFrame:
    """Adds rows of 0 where a house has no active plug: its first such instant after an active one is what matters.

    For each house, runs of active instants end at the next instant of all; that one gets the row.
    """
    numbered = instants.select("t").withColumn("_block", floor_div(F.col("t"), 86400))
    inside = Window.partitionBy("_block").orderBy("t")
    firsts = numbered.groupBy("_block").agg(F.min("t").alias("_first"))
    after_block = firsts.withColumn("_next_first", F.lead("_first").over(Window.orderBy("_block"))).select("_block", "_next_first")  # one row a day
    following = numbered.withColumn("_n", F.lead("t").over(inside)).join(after_block, "_block").select("t", F.coalesce("_n", "_next_first").alias("_next"))
    active = percentages.select("window_s", "house_id", "t").join(following, "t")
    ends = active.select("window_s", "house_id", F.col("_next").alias("t")).where("t IS NOT NULL").join(percentages.select("window_s", "house_id", "t"), ["window_s", "house_id", "t"], "left_anti")
    zero = ends.select("window_s", "t", "house_id", F.lit(0).cast("long").alias("n_out"), F.lit(0).cast("long").alias("n_plugs"), F.lit(0.0).alias("pct"))
    return percentages.select(*OUTLIER_COLUMNS).unionByName(zero)


def _instants(readings: DataFrame, window_s: int, median: str, block_s: int | None, global_of: str, global_stat: str, bins: int) -> DataFrame:
    if median == "adaptive":
        return sliding_adaptive_median(readings, window_s, max_bins=bins, block_s=block_s).select("t", F.col("approx").alias("g"), "n")
    if median == "binned":
        pane_s = math.gcd(window_s, 600)
        panes = sliding_median_binned(readings, window_s, pane_s, bins).select(floor_div(F.col("t"), pane_s).alias("pane"), F.col("approx").alias("g"), "n")
        return readings.select("t").distinct().withColumn("pane", floor_div(F.col("t"), pane_s)).join(panes, "pane").select("t", "g", "n")
    return global_medians(readings, window_s, block_s, global_of, global_stat)


#: readings of a block of time that a house's ranks should be kept for at once, about
BLOCK_READINGS = 2_000_000


def block_of(readings: DataFrame) -> int:
    """Seconds of a block of time for the ranks of a house: a day, and less (an hour at least) the denser the readings are."""
    seen = readings.agg(F.count("*").alias("n"), F.min("t").alias("a"), F.max("t").alias("b")).first()  # one row
    return 86400 if not seen["n"] else int(min(86400, max(3600, BLOCK_READINGS * (seen["b"] - seen["a"] + 1) // seen["n"])))


def outlier_percentages(readings: DataFrame, window_s: int, strategy: str = "ranked", median: str = "exact", block_s: int | None = 86400, global_of: str = "readings", global_stat: str = "median", denominator: str = "active", peer: bool = False, bins: int = 1200) -> DataFrame:
    """(window_s, t, house_id, n_out, n_plugs, pct) at every second with readings, for houses with an active plug then.

    median is of the global one: "exact" gathers what its panes need; "adaptive" holds a block's readings in one
    task; "binned" counts bins per pane of ten minutes, whose median stands for all its seconds. strategy "ranked" keeps a
    house's plug medians in order, "interval_join" counts among the intervals of all its plugs. peer compares a plug with the readings of its
    peer group, whose median is kept by one pass over the group.
    """
    intervals = plug_median_intervals(readings, window_s)
    if peer:
        instants = window_medians(readings, [window_s], ["peer"]).groupBy("peer", "t").agg(F.first(f"median_{window_s}").alias("g"))
        matched = match_intervals(intervals, instants, window_s, block_of(readings), readings) if strategy == "interval_join" else ranked_outliers(readings, intervals, instants, window_s, block_of(readings))
        return matched.select(F.lit(window_s).alias("window_s"), "t", "house_id", "peer", "n_out", "n_plugs", outlier_pct(F.col("n_out"), F.col("n_plugs")).alias("pct"))
    instants = _instants(readings, window_s, median, block_s, global_of, global_stat, bins)
    matched = match_intervals(intervals, instants, window_s, block_of(readings), readings) if strategy == "interval_join" else ranked_outliers(readings, intervals, instants, window_s, block_of(readings))
    return house_percentages(matched, denominator, readings).select(F.lit(window_s).alias("window_s"), "t", "house_id", "n_out", "n_plugs", "pct")


def detect_outliers(readings: DataFrame, windows: Sequence[int] = WINDOWS, strategy: str = "ranked", median: str = "exact", emit: str = "per_timestamp", **how) -> DataFrame:
    """Changes of each house's outlier share over each window.

    emit "per_timestamp" looks once a second with readings; "per_event" and "per_expiry" after each reading or each
    single expiry, which orders readings of one second and so runs as one sequence.
    """
    if emit != "per_timestamp":
        return sequential_outliers(readings, windows, median, emit)
    out, ranked = None, strategy == "ranked" and how.get("denominator", "active") == "active" and not how.get("peer")
    for w in windows:
        if ranked:
            instants = _instants(readings, w, median, how.get("block_s", 86400), how.get("global_of", "readings"), how.get("global_stat", "median"), how.get("bins", 1200))
            counted = ranked_outliers(readings, plug_median_intervals(readings, w), instants, w, block_of(readings), changes=True)
            shares = counted.select(F.lit(w).alias("window_s"), "t", "house_id", "n_out", "n_plugs", outlier_pct(F.col("n_out"), F.col("n_plugs")).alias("pct"))
        else:
            shares = with_silent_houses(outlier_percentages(readings, w, strategy, median, **how), readings.select("t").distinct())
        changes = emit_changes(shares)
        out = changes if out is None else out.unionByName(changes)
    return out


# ---- one reading at a time --------------------------------------------------------------------------


class ExpiryQueue:
    """Readings in order of time, kept once for the longest window; each window has its own left end."""

    def __init__(self, windows: Sequence[int]):
        self.windows = sorted(windows)
        self.held: deque = deque()
        self.start = 0
        self.left = {w: 0 for w in self.windows}

    def push(self, reading: tuple) -> None:
        self.held.append(reading)

    def expire(self, window_s: int, until_t: int):
        """Readings that leave the window, one at a time, up to second until_t."""
        while self.left[window_s] - self.start < len(self.held) and self.held[self.left[window_s] - self.start][0] <= until_t:
            reading = self.held[self.left[window_s] - self.start]
            self.left[window_s] += 1
            yield reading
        while self.start < min(self.left.values()):
            self.held.popleft()
            self.start += 1


class RankedMedians:
    """Sorted plug medians of one house: replacing one is a bisection and a shift, counting above a value a bisection."""

    def __init__(self) -> None:
        self.sorted: list[float] = []

    def __len__(self) -> int:
        return len(self.sorted)

    def replace(self, old: float | None, new: float | None) -> None:
        if old is not None:
            del self.sorted[bisect_left(self.sorted, old)]
        if new is not None:
            insort(self.sorted, new)

    def above(self, x: float | None) -> int:
        return 0 if x is None else len(self.sorted) - bisect_right(self.sorted, x)


class OutlierProcess:
    """State of the sequence: per window the global median, plug medians and ranks by house, and the last share of each."""

    def __init__(self, windows: Sequence[int] = WINDOWS, median: str = "exact", emit: str = "per_event", bins: int = 1200):
        self.emit, self.queue = emit, ExpiryQueue(windows)
        make = (lambda: AdaptiveHistogram(bins)) if median == "adaptive" else SortedMedian
        self.make = make
        self.all = {w: make() for w in windows}
        self.plugs: dict = {w: {} for w in windows}
        self.houses: dict = {w: {} for w in windows}
        self.share: dict = {w: {} for w in windows}

    def __getstate__(self) -> dict:
        return {k: v for k, v in self.__dict__.items() if k != "make"} | {"adaptive": isinstance(next(iter(self.all.values())), AdaptiveHistogram), "bins": getattr(next(iter(self.all.values())), "max_bins", 0)}

    def __setstate__(self, state: dict) -> None:
        bins = state.pop("bins")
        self.make = (lambda: AdaptiveHistogram(bins)) if state.pop("adaptive") else SortedMedian
        self.__dict__.update(state)

    def _change(self, w: int, reading: tuple, comes: bool) -> None:
        _, house, plug, load = reading
        own = self.plugs[w].setdefault((house, plug), self.make())
        old = own.median()
        for m in (self.all[w], own):
            m.insert(load) if comes else m.delete(load)
        self.houses[w].setdefault(house, RankedMedians()).replace(old, own.median())

    def _changed(self, w: int) -> list[tuple]:
        g, out = self.all[w].median(), []
        for house, ranks in self.houses[w].items():
            above = ranks.above(g)
            pct = 100.0 * above / len(ranks) if len(ranks) else 0.0
            if pct != self.share[w].get(house, 0.0):
                self.share[w][house] = pct
                out.append((house, above, len(ranks), pct))
        return out

    def read(self, seq: int, reading: tuple) -> list[tuple]:
        """Rows (window, t, seq, step, house, outliers, plugs, share) that this reading (t, house, plug, load) causes."""
        t, rows = reading[0], []
        self.queue.push(reading)
        for w in self.queue.windows:
            leaving = list(self.queue.expire(w, t - w))
            steps = max(len(leaving), 1)
            for i in range(steps):
                if i < len(leaving):
                    self._change(w, leaving[i], False)
                if i == steps - 1:
                    self._change(w, reading, True)
                if self.emit == "per_expiry" or i == steps - 1:
                    rows += [(w, t, seq, i, *x) for x in self._changed(w)]
        return rows


SEQUENTIAL = "window_s int, t long, seq long, step int, house_id long, n_out long, n_plugs long, pct double"


def sequential_outliers(readings: DataFrame, windows: Sequence[int] = WINDOWS, median: str = "exact", emit: str = "per_event", bins: int = 1200) -> DataFrame:
    """One ordered pass over all readings, the faithful single process; each window is a group of its own."""
    names = [x.split()[0] for x in SEQUENTIAL.split(", ")]
    grid = readings.select("seq", "t", "house_id", "plug_id", "load").withColumn("window_s", F.explode(F.array(*[F.lit(int(w)) for w in windows])))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["t", "seq"], kind="stable")
        process, rows = OutlierProcess([int(pdf["window_s"].iloc[0])], median, emit, bins), []
        for seq, *reading in zip(pdf["seq"], pdf["t"], pdf["house_id"], pdf["plug_id"], pdf["load"], strict=True):
            rows += process.read(seq, tuple(reading))
        return pd.DataFrame(rows, columns=names)

    return grid.groupBy("window_s").applyInPandas(run, SEQUENTIAL)
