"""History medians: the median of a slot of day's averages on earlier days."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import day_of, slot_of_day
from ..schema import DAY_S
from .slots import UNIT


def _earlier(max_days: int) -> Window:
    return Window.partitionBy(*UNIT, "slice_s", "slot_of_day").orderBy("day").rangeBetween(-max_days, -1)


def history_median(slots: DataFrame, max_days: int = 30) -> DataFrame:
    """slots with hm and hist_n of their own slot of day; a frame holds at most max_days averages."""
    days = _earlier(max_days)
    return slots.withColumns({"hm": F.percentile("avg", F.lit(0.5)).over(days), "hist_n": F.count("avg").over(days)})


def align_targets(slots: DataFrame, horizon: int = 2, max_days: int = 30, cycle_s: int = DAY_S) -> DataFrame:
    """For each slot that is not empty: its forecast's target slot, and the target's history median.

    Each slot gives an average to its own slot of day and asks at its target's; both meet in one window,
    so no join is needed and targets across midnight are plain arithmetic.
    """
    full = slots.where(~F.col("is_empty")) if "is_empty" in slots.columns else slots
    gives = full.select(*UNIT, "slice_s", "slot", "day", "slot_of_day", "avg", F.lit(None).cast("double").alias("ca"), F.lit(None).cast("long").alias("from_slot"))
    target = F.col("slot") + horizon
    length = F.col("slice_s").cast("long")
    asks = slots.select(*UNIT, "slice_s", target.alias("slot"), day_of(target, length, cycle_s).alias("day"), slot_of_day(target, length, cycle_s).alias("slot_of_day"), F.lit(None).cast("double").alias("avg"), F.col("avg").alias("ca"), F.col("slot").alias("from_slot"))
    days = _earlier(max_days)
    both = gives.unionByName(asks).withColumns({"hm": F.percentile("avg", F.lit(0.5)).over(days), "hist_n": F.count("avg").over(days)})
    return both.where("from_slot IS NOT NULL").select(*UNIT, "slice_s", F.col("from_slot").alias("slot"), F.col("slot").alias("target_slot"), "ca", "hm", "hist_n")


def triples(slots: DataFrame, horizon: int = 2, max_days: int = 30) -> DataFrame:
    """What a weight learns from at each target slot: al, hm and ca, all of slots that hold readings."""
    full = slots.where(~F.col("is_empty")) if "is_empty" in slots.columns else slots
    known = history_median(full, max_days)
    order = Window.partitionBy(*UNIT, "slice_s").orderBy("slot").rangeBetween(-horizon, -horizon)
    return known.withColumn("ca", F.max("avg").over(order)).where("hm IS NOT NULL AND ca IS NOT NULL").select(*UNIT, "slice_s", "slot", "day", F.col("avg").alias("al"), "hm", "ca")
