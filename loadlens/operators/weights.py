"""Online weights of history against current averages.

A step is w <- (lam * w + d * (al - ca)) / (lam + d * d) with d = hm - ca: the weight that minimises
squared error plus lam times its own change. Rule "as_printed" has the other sign, which does not
minimise it, and is kept for comparison.

Strategy "fold" walks a key's slots in order. "scan" composes steps as affine maps: prefixes within a
day in parallel, one pair per day in order, then the two together; products are only of factors in
(0, 1], so nothing is divided by a product that has underflowed.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import regularised_error
from .slots import UNIT

KEY = ["house_id", "slice_s"]


def step(w: float, hm: float, ca: float, al: float, lam: float, rule: str = "minimizer", clamp: bool = False) -> float:
    d = hm - ca
    move = d * (al - ca)
    w = (lam * w + move) / (lam + d * d) if rule == "minimizer" else (lam * w - move) / (lam + d * d)
    return min(1.0, max(0.0, w)) if clamp else w


def _keys(weight_scope: str, triples: DataFrame) -> list[str]:
    return [*(KEY if weight_scope == "house" else [*UNIT, "slice_s"]), *(["lam"] if "lam" in triples.columns else [])]


def adapt_weights(triples: DataFrame, lam: float | str = 2.0, w0: float = 0.5, rule: str = "minimizer", clamp: bool = False, strategy: str = "fold", weight_scope: str = "house") -> DataFrame:
    """triples with w_old and w (after the slot). A column lam of the triples takes the place of the argument.

    lam "variance" uses the variance of hm - ca of each key as lam.
    """
    if rule not in ("minimizer", "as_printed"):
        raise ValueError(rule)
    keys = _keys(weight_scope, triples)
    rows = triples if "lam" in triples.columns else triples.withColumn("lam", F.lit(1.0 if lam == "variance" else float(lam)))
    if lam == "variance":
        spread = Window.partitionBy(*keys)
        rows = rows.withColumn("lam", F.greatest(F.coalesce(F.var_pop(F.col("hm") - F.col("ca")).over(spread), F.lit(1.0)), F.lit(1e-6)))
    if strategy == "fold":
        return _fold(rows, keys, w0, rule, clamp)
    if strategy != "scan" or clamp:
        raise ValueError("strategy is fold or scan; a clamped step is not affine")
    return _scan(rows, keys, w0, rule)


def _fold(rows: DataFrame, keys: list[str], w0: float, rule: str, clamp: bool) -> DataFrame:
    schema = rows.select("*").schema.add("w_old", "double").add("w", "double")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("slot", kind="stable").reset_index(drop=True)
        w, after = w0, np.empty(len(pdf))
        for i, (hm, ca, al, lam) in enumerate(zip(pdf["hm"], pdf["ca"], pdf["al"], pdf["lam"], strict=True)):
            after[i] = w = step(w, hm, ca, al, lam, rule, clamp)
        return pdf.assign(w_old=np.concatenate([[w0], after[:-1]]), w=after)

    return rows.groupBy(*keys).applyInPandas(run, schema)


def _scan(rows: DataFrame, keys: list[str], w0: float, rule: str) -> DataFrame:
    schema = rows.select("*").schema.add("pa", "double").add("pb", "double")
    sign = 1.0 if rule == "minimizer" else -1.0

    def prefixes(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("slot", kind="stable").reset_index(drop=True)
        d = (pdf["hm"] - pdf["ca"]).to_numpy()
        lam = pdf["lam"].to_numpy()
        a, b = lam / (lam + d * d), sign * d * (pdf["al"] - pdf["ca"]).to_numpy() / (lam + d * d)
        for i in range(1, len(a)):
            a[i], b[i] = a[i] * a[i - 1], a[i] * b[i - 1] + b[i]
        return pdf.assign(pa=a, pb=b)

    within = rows.groupBy(*keys, "day").applyInPandas(prefixes, schema)
    days = within.groupBy(*keys, "day").agg(F.max_by(F.struct("pa", "pb"), "slot").alias("last")).select(*keys, "day", "last.*")
    days_schema = rows.select(*keys, "day").schema.add("w_start", "double")

    def starts(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("day").reset_index(drop=True)
        w, out = w0, np.empty(len(pdf))
        for i, (a, b) in enumerate(zip(pdf["pa"], pdf["pb"], strict=True)):
            out[i], w = w, a * w + b
        return pdf[[*keys, "day"]].assign(w_start=out)

    begin = days.groupBy(*keys).applyInPandas(starts, days_schema)
    joined = within.join(begin, [*keys, "day"])
    before = Window.partitionBy(*keys, "day").orderBy("slot")
    out = joined.withColumn("w", F.col("pa") * F.col("w_start") + F.col("pb")).withColumn("w_old", F.coalesce(F.lag("w").over(before), F.col("w_start")))
    return out.select(*rows.columns, "w_old", "w")


def lambda_sweep(triples: DataFrame, lams: Sequence[float] = (0.01, 2.0, 100.0), rule: str = "minimizer", clamp: bool = False) -> DataFrame:
    """Weights for each lam of a small grid in one pass over the keys."""
    grid = triples.withColumn("lam", F.explode(F.array(*[F.lit(float(x)) for x in lams])))
    return adapt_weights(grid, rule=rule, clamp=clamp)


def objective(weights: DataFrame) -> DataFrame:
    """weights with error: the regularised squared error that each step minimises."""
    return weights.withColumn("error", regularised_error(F.col("al"), F.col("hm"), F.col("ca"), F.col("w"), F.col("w_old"), F.col("lam")))


def attach_asof(rows: DataFrame, weights: DataFrame, weight_scope: str = "house", w0: float = 0.5) -> DataFrame:
    """rows (with slot: the one whose close issues the forecast) with the last weight learned up to that slot."""
    keys = KEY if weight_scope == "house" else [*UNIT, "slice_s"]
    names = rows.columns
    known = weights.select(*keys, "slot", F.col("w").alias("_w"))
    for c in names:
        if c not in known.columns:
            known = known.withColumn(c, F.lit(None).cast(rows.schema[c].dataType))
    both = known.withColumn("_ask", F.lit(False)).unionByName(rows.withColumn("_w", F.lit(None).cast("double")).withColumn("_ask", F.lit(True)))
    order = Window.partitionBy(*keys).orderBy("slot", "_ask").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("w", F.coalesce(F.last("_w", ignorenulls=True).over(order), F.lit(w0))).where("_ask").select(*names, "w")
