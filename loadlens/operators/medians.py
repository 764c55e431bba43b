"""Medians of frames: exact, running, two-pass, and approximate by several sketches."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .histogram import AdaptiveHistogram, RunningMedian

HALF = 0.5


def exact_median(df: DataFrame, by: Sequence[str], val: str) -> DataFrame:
    """Median per group, the two middle values averaged; partial results hold the different values of a group."""
    return df.groupBy(*by).agg(F.percentile(val, F.lit(HALF)).alias("median"), F.count(val).alias("n"))


def running_median(df: DataFrame, key: Sequence[str], order: Sequence[str], val: str, kernel: bool = False) -> DataFrame:
    """Median of all values of a key so far. The kernel form costs O(log n) a row, for long keys."""
    if not kernel:
        so_far = Window.partitionBy(*key).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
        return df.withColumn("running_median", F.percentile(val, F.lit(HALF)).over(so_far))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(list(order), kind="stable")
        m, out = RunningMedian(), []
        for x in pdf[val]:
            m.insert(x)
            out.append(m.median())
        return pdf.assign(running_median=out)

    return df.groupBy(*key).applyInPandas(run, df.select("*").schema.add("running_median", "double"))


def two_pass_median(df: DataFrame, val: str, accuracy: int = 10_000) -> DataFrame:
    """Exact median of a whole frame: a sketch gives two values around the middle, the rest is counted.

    The sketch's ranks are right to n / accuracy, so values between its quantiles 0.5 +- 2 / accuracy hold the
    middle; below them readings are counted, between them counted by value, so ties cost nothing. What is put in
    order is a few ten-thousandths of the different values.
    """
    x = F.col(val).cast("double")
    values = df.where(x.isNotNull()).select(x.alias("x"))
    near = values.agg(F.percentile_approx("x", [0.5 - 2 / accuracy, 0.5 + 2 / accuracy], accuracy).alias("q"), F.count("*").alias("n"))
    located = values.crossJoin(F.broadcast(near.select(F.col("q")[0].alias("a"), F.col("q")[1].alias("b"), "n"))).where("x <= b")  # one row
    counted = located.groupBy(F.when(F.col("x") >= F.col("a"), F.col("x")).alias("x")).agg(F.count("*").alias("c"), F.first("n").alias("n"))
    upto = counted.withColumn("upto", F.sum("c").over(Window.orderBy(F.col("x").asc_nulls_first())))
    holds = lambda r: (F.col("upto") > r) & (F.col("upto") - F.col("c") <= r)
    low, high = F.floor((F.col("n") - 1) / 2), F.floor(F.col("n") / 2)
    middle = upto.where(holds(low) | holds(high))
    return middle.agg(((F.min("x") + F.max("x")) / 2).alias("median"), F.max("n").alias("n"))


def approx_median(df: DataFrame, by: Sequence[str], val: str, method: str = "adaptive", size: int = 1200) -> DataFrame:
    """Median per group by a sketch: adaptive (this library's histogram), gk, kll, hn (histogram_numeric) or equiwidth."""
    if method == "gk":
        return df.groupBy(*by).agg(F.percentile_approx(F.col(val).cast("double"), HALF, size).alias("median"))
    if method == "kll":
        k = min(max(size, 8), 65535)
        sketch = F.expr(f"kll_sketch_agg_double(cast({val} as double), {k})")
        return df.groupBy(*by).agg(sketch.alias("s")).select(*by, F.expr("kll_sketch_get_quantile_double(s, 0.5)").alias("median"))
    if method == "hn":
        h = df.groupBy(*by).agg(F.expr(f"histogram_numeric(cast({val} as double), {size})").alias("h"))
        total = F.aggregate("h", F.lit(0.0), lambda a, b: a + b["y"])
        start = F.struct(F.lit(0.0).alias("upto"), F.lit(None).cast("double").alias("x"))

        def walk(acc, bin_):
            now = acc["upto"] + bin_["y"]
            return F.struct(now.alias("upto"), F.when(acc["x"].isNull() & (now >= total / 2), bin_["x"]).otherwise(acc["x"]).alias("x"))

        return h.select(*by, F.aggregate("h", start, walk)["x"].alias("median"))
    if method == "equiwidth":
        x = F.col(val).cast("double")
        ends = df.groupBy(*by).agg(F.min(x).alias("_a"), F.max(x).alias("_b"), F.count(x).alias("_n"))
        both = df.join(ends, [*by]) if by else df.crossJoin(F.broadcast(ends))
        width = (F.col("_b") - F.col("_a")) / size
        at = F.coalesce(F.least(F.lit(size - 1), F.floor((x - F.col("_a")) / F.nullif(width, F.lit(0.0)))), F.lit(0))
        counts = both.where(x.isNotNull()).groupBy(*by, at.alias("_bin")).agg(F.count("*").alias("c"), F.first("_a").alias("_a"), F.first(width).alias("_w"), F.first("_n").alias("_n"))
        order = Window.partitionBy(*by).orderBy("_bin")
        upto = counts.withColumn("_upto", F.sum("c").over(order))
        hit = upto.where((F.col("_upto") >= F.col("_n") / 2) & (F.col("_upto") - F.col("c") < F.col("_n") / 2))
        inside = (F.col("_n") / 2 - (F.col("_upto") - F.col("c"))) / F.col("c")
        return hit.select(*by, (F.col("_a") + (F.col("_bin") + inside) * F.col("_w")).alias("median"))
    if method != "adaptive":
        raise ValueError(method)
    schema = df.select(*by).schema.add("median", "double").add("borrowed", "long").add("splits", "long").add("merges", "long")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        h = AdaptiveHistogram(size)
        for x in pdf[val].dropna():
            h.insert(float(x))
        return pdf[list(by)].head(1).assign(median=h.median(), borrowed=h.borrowed, splits=h.splits, merges=h.merges)

    return df.select(*by, val).groupBy(*by).applyInPandas(run, schema)


def bin_sweep(df: DataFrame, bins: Sequence[int] = (50, 100, 200, 400, 800, 1200, 1600, 2400), by: str = "experiment", val: str = "x") -> DataFrame:
    """Relative error of the adaptive histogram for each number of bins."""
    exact = exact_median(df, [by], val).withColumnRenamed("median", "exact")
    grid = df.select(by, val).withColumn("bins", F.explode(F.array(*[F.lit(int(b)) for b in bins])))
    schema = df.select(by).schema.add("bins", "integer").add("approx", "double")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        h = AdaptiveHistogram(int(pdf["bins"].iloc[0]))
        for x in pdf[val]:
            h.insert(float(x))
        return pdf[[by, "bins"]].head(1).assign(approx=h.median())

    got = grid.groupBy(by, "bins").applyInPandas(run, schema)
    return got.join(exact, by).withColumn("rel_err", F.abs(F.col("approx") - F.col("exact")) / F.nullif(F.abs("exact"), F.lit(0.0)))
