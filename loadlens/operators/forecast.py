"""Load forecasts end to end: slot averages, history, learned weights, blend."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import blend
from ..schema import FORECAST_COLUMNS, SLICES, TICK_S
from .history import align_targets, triples
from .slots import UNIT, base_partials, fill_slots, slot_averages, tick_averages
from .weights import adapt_weights, attach_asof

FIXED = {"current_only": 0.0, "history_only": 1.0, "equal": 0.5}


def forecast_loads(readings: DataFrame, slices: Sequence[int] = SLICES, level: str = "house", horizon: int = 2, lam: float | str = 2.0, rule: str = "minimizer", clamp: bool = False, weight_scope: str = "house", empty_slot: str = "skip", house_agg: str = "mean_reading", ca_mode: str = "complete", max_days: int = 30, forecast_variant: str = "adaptive", strategy: str = "fold", partials: DataFrame | None = None) -> DataFrame:
    """Forecasts of every unit and slice, issued at each slot's close (or at each tick with a reading, ca_mode "running").

    Empty slots (empty_slot "zero") give the forecast 0 and teach nothing. forecast_variant "current_only",
    "history_only" and "equal" are the fixed weights 0, 1 and 0.5.
    """
    partials = partials if partials is not None else base_partials(readings)
    slots = slot_averages(partials, slices, level, house_agg)
    filled = fill_slots(slots, empty_slot)
    if ca_mode == "running":
        asked = _running(partials, slots, slices, level, horizon, max_days)
    else:
        asked = align_targets(filled, horizon, max_days).join(filled.select(*_join_keys(level), "slice_s", "slot", "is_empty"), [*_join_keys(level), "slice_s", "slot"]) if empty_slot == "zero" else align_targets(filled, horizon, max_days).withColumn("is_empty", F.lit(False))
        asked = asked.withColumn("issued_at", (F.col("slot") + 1) * F.col("slice_s"))
    if forecast_variant in FIXED:
        weighed = asked.withColumn("w", F.lit(FIXED[forecast_variant]))
    else:
        learn_on = slots if level == "house" or weight_scope == "unit" else slot_averages(partials, slices, "house", house_agg)
        learned = adapt_weights(triples(learn_on, horizon, max_days), lam, rule=rule, clamp=clamp, strategy=strategy, weight_scope=weight_scope)
        last_known = asked.withColumn("slot", F.col("slot") - 1) if ca_mode == "running" else asked
        weighed = attach_asof(last_known, learned, weight_scope)
    pl = F.when(F.col("is_empty"), F.lit(0.0)).otherwise(blend(F.col("w"), F.col("hm"), F.col("ca")))
    return weighed.withColumn("pl", pl).select(*FORECAST_COLUMNS)


def forecast_ticks(readings: DataFrame, slices: Sequence[int] = SLICES, horizon: int = 2, levels: Sequence[str] = ("house", "plug"), **how) -> DataFrame:
    """The forecasts of houses and their plugs at every tick, marked by level, from the same partial sums."""
    partials, out = base_partials(readings), None
    for level in levels:
        f = forecast_loads(readings, slices, level, horizon, ca_mode="running", partials=partials, **how).withColumn("level", F.lit(level))
        out = f if out is None else out.unionByName(f)
    return out


def _join_keys(level: str) -> list[str]:
    return {"house": ["house_id"], "household": ["house_id", "household_id"], "plug": UNIT}[level]


def _running(partials: DataFrame, slots: DataFrame, slices: Sequence[int], level: str, horizon: int, max_days: int) -> DataFrame:
    """Ticks with the history median of their target; the median is the same for all ticks of a slot."""
    per_slot = align_targets(slots, horizon, max_days).drop("ca")
    keys = _join_keys(level)
    ticks = tick_averages(partials, slices, level, TICK_S).select(*keys, "slice_s", "slot", "issued_at", "ca")
    joined = ticks.join(per_slot.drop(*[c for c in UNIT if c not in keys]), [*keys, "slice_s", "slot"])
    for c in UNIT:
        if c not in joined.columns:
            joined = joined.withColumn(c, F.lit(None).cast("long"))
    return joined.withColumn("is_empty", F.lit(False)).select(*UNIT, "slice_s", "slot", "target_slot", "ca", "hm", "hist_n", "is_empty", "issued_at")


def forecast_errors(forecasts: DataFrame, slots: DataFrame) -> DataFrame:
    """MSE, MAE, RMSE and MAPE per slice of forecasts whose target slot holds readings and that had a history."""
    actual = slots.select(*[F.col(c).alias(f"_{c}") for c in UNIT], F.col("slice_s").alias("_slice"), F.col("slot").alias("_slot"), F.col("avg").alias("al"))
    same = (F.col("slice_s") == F.col("_slice")) & (F.col("target_slot") == F.col("_slot"))
    for c in UNIT:
        same = same & F.col(c).eqNullSafe(F.col(f"_{c}"))
    miss = F.col("pl") - F.col("al")
    both = forecasts.where("hist_n > 0 AND NOT is_empty").join(actual, same)
    return both.groupBy("slice_s").agg(F.count("*").alias("n"), F.avg(miss * miss).alias("mse"), F.avg(F.abs(miss)).alias("mae"), F.sqrt(F.avg(miss * miss)).alias("rmse"), F.avg(F.abs(miss) / F.nullif(F.abs("al"), F.lit(0.0))).alias("mape"))
