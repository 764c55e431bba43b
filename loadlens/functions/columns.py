"""Column functions shared by batch and streaming plans; all stay in generated code."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def wall_seconds(ts: Column) -> Column:
    """Whole seconds since 1970 of a time without zone, whatever the session's zone is."""
    return F.unix_seconds(F.from_utc_timestamp(ts.cast("timestamp"), F.current_timezone()))


def floor_div(a: Column, b: Column | int) -> Column:
    b = F.lit(b).cast("long") if isinstance(b, int) else b
    return F.floor((a - F.pmod(a, b)) / b).cast("long")


def slot_of(t: Column, length: Column | int) -> Column:
    """Index of the half-open slot [i * length, (i + 1) * length) that holds t."""
    return floor_div(t, length)


def slot_of_day(slot: Column, length: Column | int, cycle_s: int = 86400) -> Column:
    return F.pmod(slot, F.floor(F.lit(cycle_s) / (F.lit(length) if isinstance(length, int) else length)).cast("long"))


def day_of(slot: Column, length: Column | int, cycle_s: int = 86400) -> Column:
    return floor_div(slot * (F.lit(length) if isinstance(length, int) else length), cycle_s)


def average(sum_c: Column, n: Column) -> Column:
    """Average load from a sum in hundredths: one division of whole numbers."""
    return sum_c / (n * F.lit(100.0))


def blend(w: Column, hm: Column, ca: Column) -> Column:
    """Forecast from history median and current average; without a history it is the current average."""
    return F.when(hm.isNull(), ca).otherwise(w * hm + (F.lit(1.0) - w) * ca)


def affine_step(hm: Column, ca: Column, al: Column, lam: Column | float, rule: str = "minimizer") -> tuple[Column, Column]:
    """(a, b) of the weight step w <- a * w + b."""
    lam = F.lit(float(lam)) if not isinstance(lam, Column) else lam
    d = hm - ca
    pull = d * (al - ca) / (lam + d * d)
    return lam / (lam + d * d), pull if rule == "minimizer" else -pull


def regularised_error(al: Column, hm: Column, ca: Column, w_new: Column, w_old: Column, lam: Column | float) -> Column:
    """Squared error of the forecast under the new weight plus lam times the squared change of the weight."""
    miss = al - (w_new * hm + (F.lit(1.0) - w_new) * ca)
    step = w_new - w_old
    return miss * miss + lam * step * step


def relative_error(approx: Column, exact: Column) -> Column:
    """abs(approx - exact) / abs(exact), null where the exact value is 0."""
    return F.abs(approx - exact) / F.nullif(F.abs(exact), F.lit(0.0))


def is_outlier(plug_median: Column, global_median: Column) -> Column:
    return plug_median > global_median


def outlier_pct(n_out: Column, n_plugs: Column) -> Column:
    return F.coalesce(F.lit(100.0) * n_out / F.nullif(n_plugs, F.lit(0)), F.lit(0.0))
