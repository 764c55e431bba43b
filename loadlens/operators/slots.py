"""Slot averages from partial sums of 30 seconds.

Raw readings are shuffled once, after sums of each task; every slot length and level is derived from
these partials, as all lengths are multiples of the tick.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import average, day_of, floor_div, slot_of, slot_of_day
from ..schema import DAY_S, SLICES, TICK_S

LEVELS = {"house": ["house_id"], "household": ["house_id", "household_id"], "plug": ["house_id", "household_id", "plug_id"]}
UNIT = ["house_id", "household_id", "plug_id"]


def base_partials(readings: DataFrame, tick_s: int = TICK_S) -> DataFrame:
    """Sum and count per plug and tick."""
    return readings.groupBy(*UNIT, slot_of(F.col("t"), tick_s).alias("tick")).agg(F.sum("load_c").alias("sum_c"), F.count("*").alias("n")).withColumn("tick_s", F.lit(tick_s))


def _in_slices(partials: DataFrame, slices: Sequence[int], tick_s: int = TICK_S) -> DataFrame:
    if any(s % tick_s for s in slices):
        raise ValueError("slices must be multiples of the tick")
    sliced = partials.withColumn("slice_s", F.explode(F.array(*[F.lit(int(s)) for s in slices])))
    return sliced.withColumn("slot", slot_of(F.col("tick") * tick_s, F.col("slice_s").cast("long")))


def _shaped(df: DataFrame, cycle_s: int) -> DataFrame:
    for c in UNIT:
        if c not in df.columns:
            df = df.withColumn(c, F.lit(None).cast("long"))
    length = F.col("slice_s").cast("long")
    df = df.withColumns({"day": day_of(F.col("slot"), length, cycle_s), "slot_of_day": slot_of_day(F.col("slot"), length, cycle_s)})
    return df.select(*UNIT, "slice_s", "slot", "day", "slot_of_day", "sum_c", "n", "avg")


def slot_averages(partials: DataFrame, slices: Sequence[int] = SLICES, level: str = "house", house_agg: str = "mean_reading", cycle_s: int = DAY_S, tick_s: int = TICK_S) -> DataFrame:
    """Average load of each unit in each slot. house_agg "sum_of_plugs" adds the averages of a house's plugs up."""
    sliced = _in_slices(partials, slices, tick_s)
    sums = [F.sum("sum_c").alias("sum_c"), F.sum("n").alias("n")]
    if level == "house" and house_agg == "sum_of_plugs":
        plugs = sliced.groupBy(*UNIT, "slice_s", "slot").agg(*sums).withColumn("avg", average(F.col("sum_c"), F.col("n")))
        return _shaped(plugs.groupBy("house_id", "slice_s", "slot").agg(*sums, F.sum("avg").alias("avg")), cycle_s)
    grouped = sliced.groupBy(*LEVELS[level], "slice_s", "slot").agg(*sums)
    return _shaped(grouped.withColumn("avg", average(F.col("sum_c"), F.col("n"))), cycle_s)


def level_rollup(partials: DataFrame, slice_s: int) -> DataFrame:
    """Plug, household, house and system averages of one slice in a single aggregate; level is the number of ids that are rolled up."""
    slotted = _in_slices(partials, [slice_s]).groupBy("slot", *UNIT).agg(F.sum("sum_c").alias("sum_c"), F.sum("n").alias("n"))
    levels = [UNIT, UNIT[:2], UNIT[:1], []]
    out = slotted.groupingSets([["slot", *level] for level in levels], "slot", *UNIT).agg(F.sum("sum_c").alias("sum_c"), F.sum("n").alias("n"), F.grouping_id().alias("level"))
    return out.select("slot", *UNIT, "level", "sum_c", "n", average(F.col("sum_c"), F.col("n")).alias("avg"))


def tick_averages(partials: DataFrame, slices: Sequence[int] = SLICES, level: str = "house", tick_s: int = TICK_S) -> DataFrame:
    """At every tick with a reading of the unit: the average so far of the running slot of each slice."""
    keys = LEVELS[level]
    ticks = _in_slices(partials.groupBy(*keys, "tick").agg(F.sum("sum_c").alias("sum_c"), F.sum("n").alias("n")), slices, tick_s)
    so_far = Window.partitionBy(*keys, "slice_s", "slot").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    run = ticks.withColumns({"sum_c": F.sum("sum_c").over(so_far), "n": F.sum("n").over(so_far)})
    return run.select(*keys, "slice_s", "slot", "tick", ((F.col("tick") + 1) * tick_s).alias("issued_at"), "sum_c", "n", average(F.col("sum_c"), F.col("n")).alias("ca"))


def current_average(slots: DataFrame, ca_mode: str = "complete", partials: DataFrame | None = None, slices: Sequence[int] = SLICES, level: str = "house") -> DataFrame:
    """Current average of a forecast: of the whole slot at its close, or of the slot so far at each tick."""
    if ca_mode == "complete":
        return slots.withColumn("ca", F.col("avg")).withColumn("issued_at", (F.col("slot") + 1) * F.col("slice_s"))
    return tick_averages(partials, slices, level)


def fill_slots(slots: DataFrame, empty_slot: str = "zero") -> DataFrame:
    """All slots between a unit's first and last one; empty ones have avg 0 and is_empty."""
    if empty_slot == "skip":
        return slots.withColumn("is_empty", F.lit(False))
    keys = [*UNIT, "slice_s"]
    span = slots.groupBy(*keys).agg(F.min("slot").alias("a"), F.max("slot").alias("b"))
    spine = span.select(*keys, F.explode(F.sequence("a", "b")).alias("slot"))
    have = slots.select(*[F.col(c).alias(f"_{c}") for c in (*keys, "slot")], "sum_c", "n", "avg")
    same = F.lit(True)
    for c in (*keys, "slot"):
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    filled = spine.join(have, same, "left").withColumn("is_empty", F.col("n").isNull())
    filled = filled.select(*keys, "slot", F.coalesce("sum_c", F.lit(0)).alias("sum_c"), F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("avg", F.lit(0.0)).alias("avg"), "is_empty")
    length = F.col("slice_s").cast("long")
    return filled.withColumns({"day": day_of(F.col("slot"), length), "slot_of_day": slot_of_day(F.col("slot"), length)})


def slot_averages_from_work(readings: DataFrame, slices: Sequence[int] = (3600, 7200), work: str = "work_c") -> DataFrame:
    """Average load per plug from a meter's cumulative work: work at the end of a slot less that at the end of the plug's slot before, over the slot's length. The first slot of a plug has none."""
    if any(s not in (3600, 7200) for s in slices):
        raise ValueError("work is read for long slots only")
    sliced = readings.withColumn("slice_s", F.explode(F.array(*[F.lit(int(s)) for s in slices])))
    sliced = sliced.withColumn("slot", slot_of(F.col("t"), F.col("slice_s").cast("long")))
    last = sliced.groupBy(*UNIT, "slice_s", "slot").agg(F.max_by(work, F.struct("t", "seq")).alias("work_c"))
    before = Window.partitionBy(*UNIT, "slice_s").orderBy("slot")
    used = last.withColumn("used_c", F.col("work_c") - F.lag("work_c").over(before))
    return used.where("used_c IS NOT NULL").select(*UNIT, "slice_s", "slot", "used_c", (F.col("used_c") / (F.col("slice_s") * F.lit(100.0))).alias("avg"))


def slots_per_cycle(slice_s: Column, cycle_s: int = DAY_S) -> Column:
    return floor_div(F.lit(cycle_s).cast("long"), slice_s)
