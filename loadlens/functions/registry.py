"""The library's functions for SQL text."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.histogram import AdaptiveHistogram, RunningMedian

# Scalar functions, as SQL expressions that are put into the plan.
SCALARS = {
    "load_blend(w DOUBLE, hm DOUBLE, ca DOUBLE) RETURNS DOUBLE": "CASE WHEN hm IS NULL THEN ca ELSE w * hm + (1 - w) * ca END",
    "slot_index(t BIGINT, len BIGINT) RETURNS BIGINT": "(t - pmod(t, len)) div len",
    "slot_in_day(slot BIGINT, len BIGINT) RETURNS BIGINT": "pmod(slot, 86400 div len)",
    "next_weight(w DOUBLE, hm DOUBLE, ca DOUBLE, al DOUBLE, lam DOUBLE) RETURNS DOUBLE": "(lam * w + (hm - ca) * (al - ca)) / (lam + (hm - ca) * (hm - ca))",
    "forecast_loss(al DOUBLE, hm DOUBLE, ca DOUBLE, w_new DOUBLE, w_old DOUBLE, lam DOUBLE) RETURNS DOUBLE": "power(al - (w_new * hm + (1 - w_new) * ca), 2) + lam * power(w_new - w_old, 2)",
    "relative_gap(approx DOUBLE, exact DOUBLE) RETURNS DOUBLE": "abs(approx - exact) / nullif(abs(exact), 0)",
    "outlier_share(n_out BIGINT, n_plugs BIGINT) RETURNS DOUBLE": "coalesce(100.0D * n_out / nullif(n_plugs, 0), 0.0D)",
}


def _adaptive_median(values: pd.Series) -> float:
    h = AdaptiveHistogram()
    h.seed(float(x) for x in values.dropna())
    return float("nan") if h.median() is None else h.median()


def _heap_median(values: pd.Series) -> float:
    m = RunningMedian()
    for x in values.dropna():
        m.insert(float(x))
    return float("nan") if m.median() is None else m.median()


class SlotsBetween:
    """Rows (slot, begin, end) of the slots that touch [start, stop)."""

    def eval(self, start: int, stop: int, length: int) -> Iterator[tuple[int, int, int]]:
        for slot in range(start // length, -(-stop // length)):
            yield slot, slot * length, (slot + 1) * length


class HistogramBins:
    """Rows (bin, low, high, n) of a histogram given as its edges and counts."""

    def eval(self, edges: list[float], counts: list[int]) -> Iterator[tuple[int, float, float, int]]:
        for i, n in enumerate(counts):
            yield i, float(edges[i]), float(edges[i + 1]), int(n)


class ExpandExpiries:
    """A reading's arrival and its expiry from a window: rows (t, arrives)."""

    def eval(self, t: int, window: int) -> Iterator[tuple[int, bool]]:
        yield t, True
        yield t + window, False


def register_all(spark: SparkSession) -> list[str]:
    """Make every function callable from SQL text in this session; their names."""
    for signature, body in SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {signature} RETURN {body}")
    spark.udf.register("adaptive_median", pandas_udf(_adaptive_median, "double"))
    spark.udf.register("heap_median", pandas_udf(_heap_median, "double"))
    spark.udtf.register("slots_between", udtf(SlotsBetween, returnType="slot long, begin long, end long"))
    spark.udtf.register("histogram_bins", udtf(HistogramBins, returnType="bin int, low double, high double, n long"))
    spark.udtf.register("expand_expiries", udtf(ExpandExpiries, returnType="t long, arrives boolean"))
    return [s.split("(")[0] for s in SCALARS] + ["adaptive_median", "heap_median", "slots_between", "histogram_bins", "expand_expiries"]


def register_readings(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views readings_events, readings_lineitem and readings_orders."""
    from ..sources import readings as r

    r.readings_from_events(spark, sf_dir).createOrReplaceTempView("readings_events")
    r.readings_from_lineitem(spark, sf_dir).createOrReplaceTempView("readings_lineitem")
    r.readings_from_orders(spark, sf_dir).createOrReplaceTempView("readings_orders")
