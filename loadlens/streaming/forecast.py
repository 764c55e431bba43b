"""Forecasts on a stream: slots close when the watermark passes their end, and per-key state learns and predicts."""

from __future__ import annotations

import pickle
from collections.abc import Iterator, Sequence
from statistics import median

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import average
from ..operators.slots import LEVELS
from ..operators.weights import step
from ..schema import DAY_S, SLICES, TICK_S

FORECAST = "house_id long, plug_id long, slice_s int, issued_at long, target_slot long, ca double, hm double, hist_n long, w double, pl double"
STATE = "state binary"


def close_slots(stream: DataFrame, slice_s: int, delay: str = "0 seconds", level: str = "house", once: bool = False) -> DataFrame:
    """Closed slots of one length, each once: any reading past a slot's end (and the delay) closes it for all units.

    once leaves out readings that are delivered again within the delay. Later readings are dropped by the
    watermark and counted in the progress as rows dropped.
    """
    marked = stream.withWatermark("ts", delay)
    if once:
        marked = marked.dropDuplicatesWithinWatermark(["seq"])
    window = F.window("ts", f"{slice_s} seconds")
    sums = marked.groupBy(window.alias("window"), *LEVELS[level]).agg(F.sum("load_c").alias("sum_c"), F.count("*").alias("n"))
    slot = F.floor(F.unix_seconds("window.start") / slice_s).cast("long")
    return sums.select(*LEVELS[level], F.lit(slice_s).alias("slice_s"), slot.alias("slot"), "sum_c", "n", average(F.col("sum_c"), F.col("n")).alias("avg"))


def sliding_averages(stream: DataFrame, window_s: int, slide_s: int, delay: str = "0 seconds", level: str = "house") -> DataFrame:
    """Averages of windows that overlap, each once when the watermark has passed its end."""
    window = F.window("ts", f"{window_s} seconds", f"{slide_s} seconds")
    sums = stream.withWatermark("ts", delay).groupBy(window.alias("window"), *LEVELS[level]).agg(F.sum("load_c").alias("sum_c"), F.count("*").alias("n"))
    return sums.select(*LEVELS[level], F.unix_seconds("window.start").alias("since"), F.unix_seconds("window.end").alias("until"), "sum_c", "n", average(F.col("sum_c"), F.col("n")).alias("avg"))


def slots_on_time(stream: DataFrame, slice_s: int, delay: str = "0 seconds") -> DataFrame:
    """Every slot of a house from its first one on, when the watermark passes its end: an event-time timer closes it, with
    or without a next reading of the house; one without readings has the average 0 and is_empty.

    State is a few numbers per house and open slot. Readings of closed slots are late and left out.
    """
    out_schema = "house_id long, slot long, sum_c long, n long, avg double, is_empty boolean"
    names = [x.split()[0] for x in out_schema.split(", ")]
    keyed = stream.withWatermark("ts", delay).select("house_id", "ts", "t", "load_c")

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        following, slots, sums, numbers = state.get if state.exists else (None, [], [], [])
        held = {s: [c, n] for s, c, n in zip(slots, sums, numbers, strict=True)}
        if not state.hasTimedOut:
            rows = pd.concat(list(batches))
            parts = rows.assign(slot=rows["t"] // slice_s).groupby("slot")["load_c"].agg(["sum", "count"])
            for slot, c, n in parts.itertuples():
                if following is None or slot >= following:
                    own = held.setdefault(int(slot), [0, 0])
                    own[0], own[1] = own[0] + int(c), own[1] + int(n)
            if following is None:
                following = min(held)
        out, mark = [], state.getCurrentWatermarkMs()
        while (following + 1) * slice_s * 1000 <= mark:
            c, n = held.pop(following, (0, 0))
            out.append((key[0], following, c, n, c / (n * 100.0) if n else 0.0, n == 0))
            following += 1
        order = sorted(held)
        state.update((following, order, [held[s][0] for s in order], [held[s][1] for s in order]))
        state.setTimeoutTimestamp(max((following + 1) * slice_s * 1000, mark + 1))
        yield pd.DataFrame(out, columns=names)

    return keyed.groupBy("house_id").applyInPandasWithState(run, out_schema, "following long, slots array<long>, sums array<long>, numbers array<long>", "append", "EventTimeTimeout")


class ForecastProcessor:
    """Of one house and slice: averages by slot of day (at most max_days) of the house and its plugs, and the weight.

    A reading of the house past the end of the running slot closes it, for the house and for all of its plugs that have
    readings in it. With ticks, every 30 seconds with a reading of a unit give a forecast from its slot so far.
    """

    def __init__(self, slice_s: int, lam: float = 2.0, w0: float = 0.5, horizon: int = 2, rule: str = "minimizer", max_days: int = 30, plugs: bool = False, ticks: bool = False):
        self.slice_s, self.lam, self.w, self.horizon, self.rule, self.max_days = slice_s, lam, w0, horizon, rule, max_days
        self.plugs, self.ticks = plugs, ticks
        #: of each unit (None is the house): averages by slot of day
        self.history: dict[int | None, dict[int, list[tuple[int, float]]]] = {}
        self.recent: dict[int, float] = {}
        self.open: int | None = None
        self.sums: dict[int | None, list[int]] = {}
        self.tick: int | None = None
        self.touched: set[int | None] = set()

    def _median(self, unit: int | None, slot: int) -> tuple[float | None, int]:
        per_day = DAY_S // self.slice_s
        day, at = slot // per_day, slot % per_day
        known = [a for d, a in self.history.get(unit, {}).get(at, ()) if day - self.max_days <= d < day]
        return (median(known) if known else None), len(known)

    def _forecast(self, unit: int | None, slot: int, avg: float, issued_at: int, w: float) -> tuple:
        hm, n = self._median(unit, slot + self.horizon)
        return unit, issued_at, slot + self.horizon, avg, hm, n, w, avg if hm is None else w * hm + (1 - w) * avg

    def read(self, tick: int, unit: int, sum_c: int, n: int) -> list[tuple]:
        """Add a part of a tick (in order of ticks); rows (plug or None, issued at, target, ca, hm, n, w, pl) that it causes. Parts of closed slots are late and left out."""
        slot, out = tick * TICK_S // self.slice_s, []
        if self.open is not None and slot < self.open:
            return []
        if self.ticks and self.tick is not None and tick != self.tick:
            out += self._at_tick()
        if self.open is not None and slot > self.open:
            out += self.close()
        self.open, self.tick = slot, tick if self.tick is None or tick > self.tick else self.tick
        for u in (None, unit) if self.plugs else (None,):
            own = self.sums.setdefault(u, [0, 0])
            own[0], own[1] = own[0] + sum_c, own[1] + n
            self.touched.add(u)
        return out

    def _order(self, units) -> list[int | None]:
        return sorted(units, key=lambda u: (u is not None, u or 0))

    def _at_tick(self) -> list[tuple]:
        rows = [self._forecast(u, self.open, self.sums[u][0] / (self.sums[u][1] * 100.0), (self.tick + 1) * TICK_S, self.w) for u in self._order(self.touched) if u in self.sums]
        self.touched = set()
        return rows

    def close(self) -> list[tuple]:
        """Learn from the running slot, which has closed, then forecast the slot `horizon` ahead for the house and its plugs."""
        slot, per_day = self.open, DAY_S // self.slice_s
        averages = {u: c / (n * 100.0) for u, (c, n) in self.sums.items()}
        hm, _ = self._median(None, slot)
        before = self.recent.get(slot - self.horizon)
        if hm is not None and before is not None:
            self.w = step(self.w, hm, before, averages[None], self.lam, self.rule)
        self.recent = {s: a for s, a in self.recent.items() if s > slot - self.horizon} | {slot: averages[None]}
        rows = []
        for u in self._order(averages):
            days = self.history.setdefault(u, {}).setdefault(slot % per_day, [])
            days.append((slot // per_day, averages[u]))
            del days[: -self.max_days]
            if not self.ticks:
                rows.append(self._forecast(u, slot, averages[u], (slot + 1) * self.slice_s, self.w))
        self.sums, self.touched = {}, set()
        return rows


def forecast_stream(stream: DataFrame, slices: Sequence[int] = SLICES, lam: float = 2.0, horizon: int = 2, rule: str = "minimizer", plugs: bool = False, ticks: bool = False) -> DataFrame:
    """Forecasts of houses (plug_id null) and, if asked for, their plugs from a stream of readings, at the close of each
    slot or, with ticks, each 30 s with a reading of the unit; state is partitioned by house and slice.

    Sums of the running slot are whole hundredths, so batches may cut a slot anywhere.
    """
    names = [x.split()[0] for x in FORECAST.split(", ")]
    sliced = stream.select("house_id", F.explode(F.array(*[F.lit(int(x)) for x in slices])).alias("slice_s"), "plug_id", "t", "load_c")

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        processor = pickle.loads(state.get[0]) if state.exists else ForecastProcessor(int(key[1]), lam, horizon=horizon, rule=rule, plugs=plugs, ticks=ticks)
        rows = pd.concat(list(batches))
        sums = rows.assign(tick=rows["t"] // TICK_S).groupby(["tick", "plug_id"])["load_c"].agg(["sum", "count"]).sort_index()
        out = []
        for (tick, plug), total, n in sums.itertuples():
            out += [(key[0], x[0], key[1], *x[1:]) for x in processor.read(int(tick), int(plug), int(total), int(n))]
        state.update((pickle.dumps(processor),))
        yield pd.DataFrame(out, columns=names).astype({"plug_id": "Int64"})

    return sliced.groupBy("house_id", "slice_s").applyInPandasWithState(run, FORECAST, STATE, "append", "NoTimeout")


def silent_plugs(stream: DataFrame, gap: str = "6 hours", delay: str = "0 seconds") -> DataFrame:
    """Sessions of a plug's readings: a new one begins after a gap."""
    s = stream.withWatermark("ts", delay).groupBy("plug_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n"))
    return s.select("plug_id", F.unix_seconds("s.start").alias("since"), F.unix_seconds("s.end").alias("until"), "n")


def with_dimension(stream: DataFrame, dimension: DataFrame, key: str) -> DataFrame:
    """Stream joined with a static table; Spark broadcasts the table if its size allows."""
    return stream.join(dimension, key, "left")
