"""Sliding-window medians over readings. A window of length w at second t holds the readings of [t - w + 1, t].

The global median is exact without one process for all readings: time is cut into panes, counts per pane and bin of
load tell between which bins a pane's medians can lie, and only the readings of those bins, and those that come or
leave during the pane, go to the pane's task. Medians of a key are kept by one pass over its readings in order.
"""

from __future__ import annotations

import math
from bisect import bisect_left, insort
from collections import deque
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import floor_div
from .histogram import AdaptiveHistogram, SortedMedian
from .ranges import frame_medians
from .slots import UNIT

#: readings that a pane should hold, about
PANE_READINGS = 50_000
#: panes of a window at most
MOST_PANES = 200


def window_bounds(readings: DataFrame, window_s: int, block_s: int = 86400) -> DataFrame:
    """For each second with readings: tau, the first second in the window that has any, and its leftmost reading."""
    seconds = readings.groupBy("t").agg(F.min("seq").alias("seq"), F.count("*").alias("c"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        t, seq, upto = (pdf[c].to_numpy() for c in ("t", "seq", "c"))
        upto = np.concatenate([[0], np.cumsum(upto)])
        own = np.flatnonzero(pdf["own"].to_numpy())
        first = np.searchsorted(t, t[own] - window_s + 1)
        return pd.DataFrame({"t": t[own], "tau": t[own] - window_s + 1, "first_t": t[first], "first_seq": seq[first], "n": upto[own + 1] - upto[first]})

    return halo_blocks(seconds, window_s, block_s).groupBy("block").applyInPandas(run, "t long, tau long, first_t long, first_seq long, n long")


def sliding_median_exact(readings: DataFrame, window_s: int, by: Sequence[str] = ()) -> DataFrame:
    """Exact median and count per key and second with readings of the key; every frame is computed anew."""
    frame = Window.partitionBy(*by).orderBy("t").rangeBetween(-(window_s - 1), 0)
    framed = readings.select(*by, "t", F.percentile("load", F.lit(0.5)).over(frame).alias("median"), F.count("*").over(frame).alias("n"))
    return framed.groupBy(*by, "t").agg(F.first("median").alias("median"), F.first("n").alias("n"))


def halo_blocks(readings: DataFrame, window_s: int, block_s: int) -> DataFrame:
    """Each reading in its own block of time and in those that its window reaches, marked by own."""
    mine = floor_div(F.col("t"), block_s)
    reach = floor_div(F.col("t") + (window_s - 1), block_s)
    return readings.withColumn("block", F.explode(F.sequence(mine, reach))).withColumn("own", F.col("block") == mine)


# ---- rows of one key after another ------------------------------------------------------------------


def by_runs(df: DataFrame, key: Sequence[str], order: Sequence[str], work, schema) -> DataFrame:
    """df dealt by key and sorted; work gets whole keys as Arrow tables, several at a time, and gives Arrow tables.

    A group of rows costs no call of its own, so very many small keys are as cheap as few large ones. Rows are dealt by a
    hash of the key, not by the key: where df is joined on it, Spark would leave out the shuffle by the key, and then break
    the keys up over tasks as it turns the join into a broadcast or splits a skewed partition.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            same = np.ones(batch.num_rows, bool)
            for c in key:
                column = batch.column(c)
                same &= pa.compute.fill_null(pa.compute.equal(column, column[-1]), False).to_numpy(zero_copy_only=False) | (pa.compute.is_null(column).to_numpy(zero_copy_only=False) & (not column[-1].is_valid))
            last = int(np.flatnonzero(~same)[-1]) + 1 if not same.all() else 0
            if last:
                yield from work(pa.Table.from_batches([*held, batch.slice(0, last)]).combine_chunks()).to_batches()
                held = []
            held.append(batch.slice(last))
        if held:
            yield from work(pa.Table.from_batches(held).combine_chunks()).to_batches()

    return df.repartition(F.xxhash64(*key)).sortWithinPartitions(*key, *order).mapInArrow(run, schema)


def runs_of(table: pa.Table, key: Sequence[str]) -> np.ndarray:
    """Where each key's rows begin, and the number of rows."""
    new = np.zeros(max(table.num_rows, 1), bool)
    for c in key:
        code = table.column(c).combine_chunks().dictionary_encode(null_encoding="encode")
        code = (code.combine_chunks() if isinstance(code, pa.ChunkedArray) else code).indices.to_numpy(zero_copy_only=False)
        new[1:] |= code[1:] != code[:-1]
    new[0] = True
    return np.append(np.flatnonzero(new[: table.num_rows]), table.num_rows)


# ---- the global median ------------------------------------------------------------------------------


def global_medians(readings: DataFrame, window_s: int, block_s: int | None = 86400, of: str = "readings", stat: str = "median", method: str = "panes", pane_s: int | None = None) -> DataFrame:
    """(t, g, n): median of the readings of all plugs at each second with a reading.

    method "panes" gathers for each pane only the readings between which its medians lie. The others are for
    comparison: "kernel" keeps one sorted list per block of block_s (None: one task), "frame" computes every frame anew,
    see ``sliding_median_frames``. of "plug_medians" takes the median of the plugs' own medians, stat "mean" the average.
    """
    if of == "plug_medians":
        return _median_of_medians(readings, window_s, stat)
    if stat == "median" and method == "panes":
        return sliding_median_panes(readings, window_s, pane_s)
    if stat == "median" and method == "kernel":
        return sliding_adaptive_median(readings, window_s, block_s=block_s, exact=True).select("t", F.col("approx").alias("g"), "n")
    if stat == "mean":
        return _sliding_mean(readings, window_s, block_s or 86400)
    return sliding_median_frames(readings, window_s, block_s)


#: rows that the frames of one task are looked up in at a time, besides those of the window before
FRAMES_ROWS = 500_000


def sliding_median_frames(readings: DataFrame, window_s: int, block_s: int | None, rows: int = FRAMES_ROWS) -> DataFrame:
    """(t, g, n): the median of every frame on its own, not from the frame before.

    Equal loads of one second are counted first. A block's task holds those of the block and of the window before it,
    and finds each frame's middle in steps as many as a load's rank has bits, whatever the window. block_s None is the
    baseline of one process: one task gets all rows in order of time and holds those of a window and as many again, rows
    at least; more machines do not shorten it. Readings without load count in n only; those without time are one
    frame, as in SQL.
    """
    thin = readings.select("t", F.col("load").cast("double").alias("load"))
    counted = thin.where("t IS NOT NULL").groupBy("t", "load").agg(F.count("*").alias("c"))
    timeless = thin.where("t IS NULL").groupBy("t").agg(F.percentile("load", F.lit(0.5)).alias("g"), F.count("*").alias("n"))

    def work(table: pa.Table) -> pa.Table:
        block, t, load, count = (table.column(c).to_numpy() for c in ("block", "t", "load", "c"))
        there, cuts = table.column("load").is_valid().to_numpy(), runs_of(table, ["block"])
        return _framed([frame_medians(t[lo:hi], load[lo:hi], there[lo:hi], count[lo:hi], int(block[lo]) * block_s, window_s) for lo, hi in zip(cuts, cuts[1:], strict=False)])

    def in_order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, due, begin = [], 0, rows, None

        def give(last: bool) -> pa.Table:
            nonlocal held, size, due, begin
            table = pa.Table.from_batches(held).combine_chunks()
            t, load, count = (table.column(c).to_numpy() for c in ("t", "load", "c"))
            upto = size if last else int(np.searchsorted(t, t[-1]))  # the last second may go on
            there = table.column("load").is_valid().to_numpy()
            done = frame_medians(t[:upto], load[:upto], there[:upto], count[:upto], int(t[0]) if begin is None else begin, window_s)
            if not last:
                first = int(np.searchsorted(t, t[-1] - window_s + 1))
                held, size, due, begin = table.slice(first).to_batches(), size - first, size - first + max(rows, size - first), int(t[-1])
            return _framed([done])

        for batch in batches:
            held.append(batch)
            size += batch.num_rows
            if size >= due:
                yield from give(False).to_batches()
        if size:
            yield from give(True).to_batches()

    if block_s:
        framed = by_runs(halo_blocks(counted, window_s, block_s).drop("own"), ["block"], ["t"], work, FRAMED)
    else:
        framed = counted.repartition(1).sortWithinPartitions("t").mapInArrow(in_order, FRAMED)
    return framed.unionByName(timeless)


FRAMED = "t long, g double, n long"


def _framed(parts: Sequence[tuple]) -> pa.Table:
    """Results of frame_medians as rows of FRAMED."""
    t, g, some, n = (np.concatenate(x) for x in zip(*parts, strict=True))
    return pa.table([pa.array(t, pa.int64()), pa.array(g, pa.float64(), mask=~some), pa.array(n, pa.int64())], names=["t", "g", "n"])


def _sliding_mean(readings: DataFrame, window_s: int, block_s: int) -> DataFrame:
    """Differences of running sums over the seconds of a block."""
    seconds = readings.groupBy("t").agg(F.sum("load_c").alias("s"), F.count("*").alias("c"))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        t, s, c = (pdf[x].to_numpy() for x in ("t", "s", "c"))
        s, c = (np.concatenate([[0], np.cumsum(x)]) for x in (s, c))
        own = np.flatnonzero(pdf["own"].to_numpy())
        first = np.searchsorted(t, t[own] - window_s + 1)
        n = c[own + 1] - c[first]
        return pd.DataFrame({"t": t[own], "g": (s[own + 1] - s[first]) / (n * 100.0), "n": n})

    return halo_blocks(seconds, window_s, block_s).groupBy("block").applyInPandas(run, "t long, g double, n long")


def walk(t: np.ndarray, load: np.ndarray, count: np.ndarray, begin: int, window_s: int, below: int = 0, above: int = 0) -> tuple[np.ndarray, list[float], list[int]]:
    """(seconds from begin on with an arrival, median, number) of rows in order of load.

    Rows before begin only fill the window. below and above are numbers of readings less and greater than all
    rows that are there throughout. One place in the sorted rows is kept: a change moves it past a few rows.
    """
    live = [0] * len(t)
    values, counts = load.tolist(), count.tolist()
    start = np.flatnonzero((t < begin) & (t > begin - window_s))
    for i in start.tolist():
        live[i] = counts[i]
    by_time = np.argsort(t, kind="stable")
    times = t[by_time]
    leaving, first_in = by_time.tolist(), int(np.searchsorted(times, begin))
    out_at = int(np.searchsorted(times, begin - window_s, side="right"))
    at, before, n = 0, below, below + above + int(count[start].sum())
    seconds = np.unique(times[first_in:])
    medians, numbers, come = [], [], first_in
    times_list = times.tolist()
    for now in seconds.tolist():
        while come < len(leaving) and times_list[come] <= now:
            i = leaving[come]
            c = counts[i]
            live[i] = c
            n += c
            if i < at:
                before += c
            come += 1
        old = now - window_s
        while times_list[out_at] <= old:
            i = leaving[out_at]
            c = live[i]
            live[i] = 0
            n -= c
            if i < at:
                before -= c
            out_at += 1
        low = (n - 1) // 2
        while before > low:
            at -= 1
            before -= live[at]
        while before + live[at] <= low:
            before += live[at]
            at += 1
        x = values[at]
        if not n % 2 and before + live[at] <= n // 2:
            j = at + 1
            while not live[j]:
                j += 1
            x = (x + values[j]) / 2
        medians.append(x)
        numbers.append(n)
    return seconds, medians, numbers


def listed(t: np.ndarray, load: np.ndarray, count: np.ndarray, begin: int, window_s: int) -> tuple[np.ndarray, list[float], list[int]]:
    """As walk(), by a sorted list of the readings of the window: for panes much longer than the window."""
    by_time = np.argsort(t, kind="stable")
    rows = list(zip(t[by_time].tolist(), load[by_time].tolist(), count[by_time].tolist(), strict=True))
    held, seconds, medians, numbers, out_at = [], [], [], [], 0
    for k, (now, x, c) in enumerate(rows):
        for _ in range(c):
            insort(held, x)
        if k + 1 < len(rows) and rows[k + 1][0] == now:
            continue
        while rows[out_at][0] <= now - window_s:
            for _ in range(rows[out_at][2]):
                del held[bisect_left(held, rows[out_at][1])]
            out_at += 1
        if now >= begin:
            n = len(held)
            seconds.append(now)
            medians.append(held[n // 2] if n % 2 else (held[n // 2 - 1] + held[n // 2]) / 2)
            numbers.append(n)
    return np.array(seconds, np.int64), medians, numbers


def pane_ranges(counts: DataFrame, window_s: int, pane_s: int, bins: int) -> DataFrame:
    """counts (pane, bin, c) to (pane, lo, hi, below, above): the bins of a pane's medians, and readings that stay
    throughout the pane in the bins below and above."""
    whole = window_s // pane_s
    reach = (pane_s + window_s - 2) // pane_s
    size = max(reach, 24)
    spread = counts.withColumn("block", F.explode(F.sequence(floor_div(F.col("pane"), size), floor_div(F.col("pane") + reach, size))))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        base = int(key[0]) * size - reach
        grid = np.zeros((size + reach, bins), np.int64)
        np.add.at(grid, (pdf["pane"].to_numpy() - base, pdf["bin"].to_numpy()), pdf["c"].to_numpy())
        upto = np.concatenate([np.zeros((1, bins), np.int64), np.cumsum(grid, axis=0)])
        rows = np.flatnonzero(grid[reach:].sum(axis=1)) + reach
        stay = upto[rows] - upto[rows - max(whole - 1, 0)]  # panes that are inside the window all the time
        edge = (upto[rows + 1] - upto[rows - reach]).sum(axis=1) - stay.sum(axis=1)
        cum = np.cumsum(stay, axis=1)
        m = cum[:, -1]
        low, high = (m - edge - 1) // 2 - 1, (m + edge + 1) // 2 + 1
        lo = np.where(low < 0, 0, (cum <= low[:, None]).sum(axis=1))
        hi = np.where(high >= m, bins - 1, np.minimum((cum <= high[:, None]).sum(axis=1), bins - 1))
        at = np.arange(len(rows))
        below = np.where(lo > 0, cum[at, lo - 1], 0)
        return pd.DataFrame({"pane": rows + base, "lo": lo.astype(np.int32), "hi": hi.astype(np.int32), "below": below, "above": m - cum[at, hi]})

    return spread.groupBy("block").applyInPandas(run, "pane long, lo int, hi int, below long, above long")


def sliding_median_panes(readings: DataFrame, window_s: int, pane_s: int | None = None, bins: int = 1200, accuracy: int = 10_000) -> DataFrame:
    """(t, g, n): the exact global median, pane by pane.

    Equal loads of one second are counted first. A pane is as long as holds about ``PANE_READINGS`` readings, but no
    less than a ``MOST_PANES``th of the window; its task gets about four times as many, whatever the window.
    """
    thin = readings.where(F.col("load").isNotNull() & F.col("t").isNotNull()).select("t", F.col("load").cast("double").alias("load"))
    steps = [i / bins for i in range(1, bins)]
    seen = thin.agg(F.percentile_approx("load", steps, accuracy).alias("edges"), F.count("*").alias("n"), F.min("t").alias("a"), F.max("t").alias("b")).first()  # one row
    schema = "t long, g double, n long"
    if not seen["n"]:
        return thin.select("t", F.col("load").alias("g"), F.lit(0).cast("long").alias("n"))
    edges = np.unique(np.array(seen["edges"], np.float64))
    span = seen["b"] - seen["a"] + 1
    long = math.ceil(PANE_READINGS * span / seen["n"])
    if seen["n"] * window_s > 1000 * span:  # windows of many readings are walked, not listed
        long = min(long, 2 * window_s)
    pane_s = pane_s or max(1, long, math.ceil(window_s / MOST_PANES))
    whole, reach = window_s // pane_s, (pane_s + window_s - 2) // pane_s

    def locate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = np.searchsorted(edges, batch.column(1).to_numpy(), side="right")
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(at.astype(np.int32))], names=["t", "load", "c", "bin"])

    counted = thin.groupBy("t", "load").agg(F.count("*").alias("c")).mapInArrow(locate, "t long, load double, c long, bin int").withColumn("pane", floor_div(F.col("t"), pane_s))
    if whole > 1:
        ranges = pane_ranges(counted.groupBy("pane", "bin").agg(F.sum("c").alias("c")), window_s, pane_s, len(edges) + 1)
        dealt = counted.withColumn("back", F.explode(F.sequence(F.lit(0), F.lit(reach)))).withColumn("pane", F.col("pane") + F.col("back")).join(ranges, "pane")
        inside = F.col("bin").between(F.col("lo"), F.col("hi"))
        stays = (F.col("back") >= 1) & (F.col("back") <= whole - 1)
        load = F.when(F.col("bin") < F.col("lo"), float("-inf")).when(F.col("bin") > F.col("hi"), float("inf")).otherwise(F.col("load"))
        dealt = dealt.where(inside | ~stays).select("pane", "t", load.alias("load"), "c", "below", "above")
    else:
        none = F.lit(0).cast("long")
        dealt = counted.withColumn("back", F.explode(F.sequence(F.lit(0), F.lit(reach)))).select((F.col("pane") + F.col("back")).alias("pane"), "t", "load", "c", none.alias("below"), none.alias("above"))

    def work(table: pa.Table) -> pa.Table:
        pane, t, load, count, below, above = (table.column(c).to_numpy() for c in ("pane", "t", "load", "c", "below", "above"))
        cuts, out = runs_of(table, ["pane"]), []
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            begin = int(pane[lo]) * pane_s
            if t[lo:hi].max() < begin:
                continue
            if pane_s > 2 * window_s:
                out.append(listed(t[lo:hi], load[lo:hi], count[lo:hi], begin, window_s))
            else:
                sort = lo + np.argsort(load[lo:hi], kind="stable")
                out.append(walk(t[sort], load[sort], count[sort], begin, window_s, int(below[lo]), int(above[lo])))
        cols = [np.concatenate([o[0] for o in out]) if out else np.zeros(0, np.int64), np.concatenate([np.array(o[1], np.float64) for o in out]) if out else np.zeros(0), np.concatenate([np.array(o[2], np.int64) for o in out]) if out else np.zeros(0, np.int64)]
        return pa.table([pa.array(cols[0].astype(np.int64)), pa.array(cols[1].astype(np.float64)), pa.array(cols[2].astype(np.int64))], names=["t", "g", "n"])

    return by_runs(dealt, ["pane"], [], work, schema)


# ---- medians of plugs -------------------------------------------------------------------------------


def _median_of_medians(readings: DataFrame, window_s: int, stat: str, block_s: int = 86400) -> DataFrame:
    """Median (or mean) of the plug medians at each second, kept in order block by block."""
    inside = plug_median_intervals(readings, window_s).select("t", "until", "median")
    spread = inside.withColumn("block", F.explode(F.sequence(floor_div(F.col("t"), block_s), floor_div(F.col("until") - 1, block_s))))
    instants = readings.select("t").distinct().withColumn("block", floor_div(F.col("t"), block_s))

    def run(moves: pd.DataFrame, at: pd.DataFrame) -> pd.DataFrame:
        changes = sorted([(t, 1, m) for t, m in zip(moves["t"], moves["median"], strict=True)] + [(u, 0, m) for u, m in zip(moves["until"], moves["median"], strict=True)])
        held, out, i = SortedMedian(), [], 0
        for t in sorted(at["t"]):
            while i < len(changes) and changes[i][0] <= t:
                (held.insert if changes[i][1] else held.delete)(changes[i][2])
                i += 1
            if held.values:
                out.append((t, held.median() if stat == "median" else math.fsum(held.values) / len(held.values), len(held.values)))
        return pd.DataFrame(out, columns=["t", "g", "n"]).astype({"t": "int64", "g": "float64", "n": "int64"})

    return spread.groupBy("block").cogroup(instants.groupBy("block")).applyInPandas(run, "t long, g double, n long")


def _intervals(t: list[int], load: list[float], window_s: int, out: tuple[list, list, list]) -> None:
    """Of one key's readings in order of time: the median between each arrival or expiry and the next, equal neighbours as one."""
    held: list[float] = []
    come, go, size = 0, 0, len(t)
    since, until, medians = out
    last, value = None, None
    while go < size:
        now = t[come] if come < size and t[come] < t[go] + window_s else t[go] + window_s
        while go < size and t[go] + window_s <= now:
            del held[bisect_left(held, load[go])]
            go += 1
        while come < size and t[come] <= now:
            insort(held, load[come])
            come += 1
        n = len(held)
        median = (held[n // 2] if n % 2 else (held[n // 2 - 1] + held[n // 2]) / 2) if n else None
        if median != value:
            if value is not None:
                since.append(last)
                until.append(now)
                medians.append(value)
            last, value = now, median


def plug_median_intervals(readings: DataFrame, window_s: int) -> DataFrame:
    """Each plug's median as intervals [t, until): it changes only when a reading comes or leaves. Intervals without readings are left out."""
    keep = [*UNIT, *(["peer"] if "peer" in readings.columns else [])]
    return key_median_intervals(readings, window_s, keep)


def key_median_intervals(readings: DataFrame, window_s: int, by: Sequence[str]) -> DataFrame:
    """The same for any key; a reading costs a search in the sorted loads of its key's window, twice."""
    thin = readings.where(F.col("load").isNotNull() & F.col("t").isNotNull()).select(*by, "t", "load")
    schema = thin.select(*by, "t").schema.add("until", "long").add("median", "double")

    def work(table: pa.Table) -> pa.Table:
        cuts, out, rows = runs_of(table, by), ([], [], []), []
        t, load = table.column("t").to_pylist(), table.column("load").to_pylist()
        for lo, hi in zip(cuts.tolist(), cuts[1:].tolist(), strict=False):
            _intervals(t[lo:hi], load[lo:hi], window_s, out)
            rows += [lo] * (len(out[0]) - len(rows))
        take = pa.array(rows, pa.int64())
        return pa.table([*[table.column(c).take(take) for c in by], pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], names=[*by, "t", "until", "median"])

    return by_runs(thin, by, ["t"], work, schema)


def window_medians(readings: DataFrame, windows: Sequence[int] = (3600, 86400), by: Sequence[str] = ("house_id", "household_id", "plug_id")) -> DataFrame:
    """Medians of several windows at each reading, from one pass over its key in order; readings of one second share theirs."""
    thin = readings.select(*by, "seq", "t", "load")
    schema = thin.select(*by, "seq", "t").schema
    for w in windows:
        schema = schema.add(f"median_{w}", "double")

    def work(table: pa.Table) -> pa.Table:
        cuts = runs_of(table, by).tolist()
        t, load = table.column("t").to_pylist(), table.column("load").to_pylist()
        cols = []
        for w in windows:
            out: list[float] = []
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                held, go, i = [], lo, lo
                while i < hi:
                    now, first = t[i], i
                    while i < hi and t[i] == now:
                        insort(held, load[i])
                        i += 1
                    while t[go] <= now - w:
                        del held[bisect_left(held, load[go])]
                        go += 1
                    n = len(held)
                    out += [held[n // 2] if n % 2 else (held[n // 2 - 1] + held[n // 2]) / 2] * (i - first)
            cols.append(pa.array(out, pa.float64()))
        return pa.table([*[table.column(c) for c in (*by, "seq", "t")], *cols], names=schema.names)

    return by_runs(thin, list(by), ["t", "seq"], work, schema)


# ---- approximate medians ----------------------------------------------------------------------------


def _edges_upto(x: Column, bins: int) -> Column:
    """How many of the sorted edges are at or below x (at least 1), by bisection."""

    def halve(s: Column, _: Column) -> Column:
        middle = F.floor((s["lo"] + s["hi"]) / 2).cast("int")
        open_ = s["hi"] - s["lo"] > 1
        below = F.element_at("edges", F.least(middle, F.size("edges"))) <= x
        return F.struct(F.when(open_ & below, middle).otherwise(s["lo"]).alias("lo"), F.when(open_ & ~below, middle).otherwise(s["hi"]).alias("hi"))

    start = F.struct(F.lit(1).alias("lo"), (F.size("edges") + 1).alias("hi"))
    return F.aggregate(F.sequence(F.lit(1), F.lit((bins + 2).bit_length() + 1)), start, halve)["lo"]


def sliding_median_binned(readings: DataFrame, window_s: int, pane_s: int = 600, bins: int = 1200, accuracy: int = 10_000) -> DataFrame:
    """(t, approx, n) at the end of each pane with readings: counts per pane and bin, and differences of their running sums.

    Edges are quantiles of all loads; a delete is a subtraction, so a window costs two lookups per bin
    whatever its length. window_s must be a multiple of pane_s.
    """
    if window_s % pane_s:
        raise ValueError("the window must be whole panes")
    steps = [i / bins for i in range(bins + 1)]
    edges = readings.agg(F.array_distinct(F.percentile_approx("load", steps, accuracy)).alias("edges"))
    pane = floor_div(F.col("t"), pane_s)
    located = readings.select(pane.alias("pane"), "load").crossJoin(F.broadcast(edges))  # one row of bins + 1 numbers
    bin_ = F.greatest(F.lit(1), F.least(F.size("edges") - 1, _edges_upto(F.col("load"), bins)))
    counts = located.select("pane", bin_.alias("bin"), F.element_at("edges", bin_).alias("a"), F.element_at("edges", bin_ + 1).alias("b")).groupBy("pane", "bin").agg(F.count("*").alias("c"), F.first("a").alias("a"), F.first("b").alias("b"))
    reach = window_s // pane_s
    reaching = counts.withColumn("end", F.explode(F.sequence(F.col("pane"), F.col("pane") + reach - 1)))
    ends = counts.select(F.col("pane").alias("end")).distinct()
    windowed = reaching.join(ends, "end").groupBy("end", "bin").agg(F.sum("c").alias("c"), F.first("a").alias("a"), F.first("b").alias("b"))
    order = Window.partitionBy("end").orderBy("bin")
    total = F.sum("c").over(Window.partitionBy("end"))
    upto = windowed.withColumns({"upto": F.sum("c").over(order), "n": total})
    hit = upto.where((F.col("upto") >= F.col("n") / 2) & (F.col("upto") - F.col("c") < F.col("n") / 2))
    inside = (F.col("n") / 2 - (F.col("upto") - F.col("c"))) / F.col("c")
    return hit.select(((F.col("end") + 1) * pane_s - 1).alias("t"), (F.col("a") + (F.col("b") - F.col("a")) * inside).alias("approx"), "n")


def sliding_adaptive_median(readings: DataFrame, window_s: int, by: Sequence[str] = (), max_bins: int = 1200, block_s: int | None = None, exact: bool = False) -> DataFrame:
    """(by, t, approx, n, borrowed) per second with readings, by the adaptive histogram with deletes; blocks start anew from their halo.

    The histogram's state depends on all values in order, so a block is one task. exact keeps all values of the
    window in a sorted list instead.
    """
    thin = readings.select(*by, "seq", "t", "load")
    blocks = halo_blocks(thin, window_s, block_s) if block_s else thin.withColumns({"block": F.lit(0).cast("long"), "own": F.lit(True)})
    schema = thin.select(*by, "t").schema.add("approx", "double").add("n", "long").add("borrowed", "long")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["t", "seq"], kind="stable")
        h, held, out = SortedMedian() if exact else AdaptiveHistogram(max_bins), deque(), []
        last = len(pdf) - 1
        times, loads, own = pdf["t"].tolist(), pdf["load"].tolist(), pdf["own"].tolist()
        for i, (t, x) in enumerate(zip(times, loads, strict=True)):
            while held and held[0][0] <= t - window_s:
                h.delete(held.popleft()[1])
            h.insert(x)
            held.append((t, x))
            if own[i] and (i == last or times[i + 1] != t):
                out.append((t, h.median(), len(held), 0 if exact else h.borrowed))
        res = pd.DataFrame(out, columns=["t", "approx", "n", "borrowed"])
        for c in by:
            res[c] = pdf[c].iloc[0]
        return res[[*by, "t", "approx", "n", "borrowed"]]

    return blocks.groupBy(*by, "block").applyInPandas(run, schema)
