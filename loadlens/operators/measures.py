"""Cost and accuracy measures."""

from __future__ import annotations

import os
import time
from collections.abc import Callable, Iterator, Sequence
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import relative_error
from ..sources.sinks import discard


def _descendants(pid: int) -> Iterator[int]:
    yield pid
    for task in Path(f"/proc/{pid}/task").glob("*/children"):
        try:
            for child in task.read_text().split():
                yield from _descendants(int(child))
        except OSError:
            continue


def engine_cpu(spark: SparkSession) -> float:
    """CPU seconds so far of the engine on this machine: the JVM, its Python workers, and the workers that have ended.

    In local mode that is everything that works on a query; on a cluster, of the driver only (see task_cpu()).
    """
    total, tick = 0.0, os.sysconf("SC_CLK_TCK")
    for pid in _descendants(int(spark._jvm.java.lang.ProcessHandle.current().pid())):
        try:
            fields = Path(f"/proc/{pid}/stat").read_text().rpartition(")")[2].split()
        except OSError:
            continue
        total += sum(map(int, fields[11:15])) / tick  # user, system, and those of ended children
    return total


def task_cpu(spark: SparkSession) -> float:
    """CPU seconds of the JVM side of all tasks so far, wherever they ran; Python workers are not in it."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return sum(stages.apply(i).executorCpuTime() for i in range(stages.size())) / 1e9


def throughput(run: Callable[[], DataFrame], events: int, repeats: int = 3) -> dict[str, float]:
    """Input events over total processing time with the output discarded: the mean of the repeats; cores is CPU seconds a second, cpu_us those of an event."""
    rates, cpu, wall = [], 0.0, 0.0
    for _ in range(repeats):
        df = run()
        spark = df.sparkSession
        before, start = engine_cpu(spark), time.perf_counter()
        discard(df)
        took = time.perf_counter() - start
        cpu += engine_cpu(spark) - before
        rates.append(events / took)
        wall += took
    return {"events_per_s": sum(rates) / len(rates), "seconds": wall / repeats, "cores": cpu / wall, "cpu_us": 1e6 * cpu / (events * repeats)}


def latency_percentiles(latencies: DataFrame, by: Sequence[str] = (), col: str = "latency_s", at: Sequence[float] = (0.1, 0.5, 0.9)) -> DataFrame:
    """Exact percentiles of the time from an input to each output that it causes."""
    return latencies.groupBy(*by).agg(*[F.percentile(col, F.lit(q)).alias(f"p{round(100 * q)}") for q in at], F.count("*").alias("n"))


def error_cdf(errors: DataFrame, col: str = "rel_err", by: Sequence[str] = ()) -> DataFrame:
    """errors with cdf: the share of experiments with an error at most this large."""
    return errors.withColumn("cdf", F.cume_dist().over(Window.partitionBy(*by).orderBy(col)))


def rank_error(approx: Column, values: Column) -> Column:
    """How far the share of values at or below the approximation is from a half."""
    return F.abs(F.size(F.filter(values, lambda v: v <= approx)) / F.size(values) - 0.5)


def rank_errors(values: DataFrame, approx: DataFrame, by: Sequence[str], val: str = "x") -> DataFrame:
    """(by, approx, rank_err) of approximate medians (by, median): counted, so that no group is gathered."""
    both = values.select(*by, F.col(val).alias("_x")).join(approx.select(*by, F.col("median").alias("approx")), [*by])
    return both.groupBy(*by, "approx").agg(F.abs(F.count_if(F.col("_x") <= F.col("approx")) / F.count("_x") - 0.5).alias("rank_err"))


def median_errors(exact: DataFrame, approx: DataFrame, by: Sequence[str]) -> DataFrame:
    """Exact and approximate medians side by side with their relative error."""
    both = exact.select(*by, F.col("median").alias("exact")).join(approx.select(*by, F.col("median").alias("approx")), [*by])
    return both.withColumn("rel_err", relative_error(F.col("approx"), F.col("exact")))


def outlier_agreement(exact: DataFrame, approx: DataFrame) -> DataFrame:
    """Precision and recall of (window, house, second, share) rows, and rows whose share differs."""
    keys = ["window_s", "house_id", "t"]
    a, b = exact.select(*keys, F.col("pct").alias("p")), approx.select(*keys, F.col("pct").alias("q"))
    both = a.join(b, keys, "full")
    same = F.coalesce(F.col("p") == F.col("q"), F.lit(False))
    return both.groupBy("window_s").agg((F.count_if(same) / F.nullif(F.count("q"), F.lit(0))).alias("precision"), (F.count_if(same) / F.nullif(F.count("p"), F.lit(0))).alias("recall"), F.count_if(~same).alias("differ"))


def operation_costs(sizes: Sequence[int] = (1000, 4000, 16_000), bins: Sequence[int] = (300, 1200), seed: int = 1) -> list[dict[str, float]]:
    """Steps per operation of the structures: heap moves of an insert (log n), bins touched by the histogram's insert (at
    most its bins) and read (1), places moved and looked at by the ranked array's replace and count (log K)."""
    import math
    import random

    from .histogram import AdaptiveHistogram, RunningMedian
    from .outliers import RankedMedians

    draw, out = random.Random(seed), []

    class Counted(float):
        """A number that counts how often it is compared."""

        seen = 0

        def __lt__(self, other: float) -> bool:
            Counted.seen += 1
            return float(self) < float(other)

        def __gt__(self, other: float) -> bool:
            Counted.seen += 1
            return float(self) > float(other)

        def __neg__(self) -> Counted:
            return Counted(-float(self))

    for n in sizes:
        heap, ranks = RunningMedian(), RankedMedians()
        values = [draw.gauss(0, 1) for _ in range(n)]
        for v in values:
            heap.insert(Counted(v))
            ranks.replace(None, Counted(v))
        Counted.seen = 0
        for _ in range(200):
            heap.insert(Counted(draw.gauss(0, 1)))
        inserted, Counted.seen = Counted.seen / 200, 0
        for _ in range(200):
            ranks.above(Counted(draw.gauss(0, 1)))
        out.append({"structure": "heap insert", "n": n, "steps": inserted, "bound": 4 * math.log2(n)})
        out.append({"structure": "rank count", "n": n, "steps": Counted.seen / 200, "bound": math.log2(n) + 2})
        for m in bins:
            h = AdaptiveHistogram(m)
            h.seed(values)
            changed = h.splits + h.merges + h.drops
            out.append({"structure": f"histogram of {m}", "n": n, "steps": changed / n, "bound": float(m)})
    return out


def state_usage(query) -> dict[str, float]:
    """State rows and bytes of a streaming query after its last batch, and rows that came too late."""
    progress = query.lastProgress or {}
    parts = progress.get("stateOperators", []) if isinstance(progress, dict) else progress.stateOperators
    get = lambda p, k: p.get(k, 0) if isinstance(p, dict) else getattr(p, k)
    return {k: sum(get(p, k) for p in parts) for k in ("numRowsTotal", "memoryUsedBytes", "numRowsDroppedByWatermark")}


def late_rows(query) -> int:
    """Rows that the watermark has dropped over all batches still reported."""
    total = 0
    for p in query.recentProgress:
        parts = p.get("stateOperators", []) if isinstance(p, dict) else p.stateOperators
        total += sum(x.get("numRowsDroppedByWatermark", 0) if isinstance(x, dict) else x.numRowsDroppedByWatermark for x in parts)
    return total


def batch_latencies(query) -> list[float]:
    """Seconds that each micro-batch with input took: an upper bound of its rows' time to output, without the wait for the trigger."""
    out = []
    for p in query.recentProgress:
        rows, took = (p["numInputRows"], p["durationMs"]) if isinstance(p, dict) else (p.numInputRows, p.durationMs)
        if rows:
            out.append(took.get("triggerExecution", 0) / 1000)
    return out
