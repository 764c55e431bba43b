"""The experiments by name: python experiments.py [NAME ...] [--sf DIR] [--cpus N]; one JSON line per result row.

Streams write to a folder given by --folder, which on a cluster must be one that all executors share.
"""

from __future__ import annotations

import argparse
import json
import tempfile

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from loadlens.operators import medians, workloads
from loadlens.operators.forecast import forecast_loads
from loadlens.operators.measures import batch_latencies, latency_percentiles, operation_costs, state_usage, throughput
from loadlens.operators.outliers import detect_outliers
from loadlens.sources.readings import house_by_log2, house_by_modulo, only_houses, readings_from_events, stream_parquet, stream_rate
from loadlens.streaming.forecast import forecast_stream
from loadlens.streaming.outliers import edges_of, outlier_panes, outlier_stream

FOLDER = ""


def folder() -> str:
    return tempfile.mkdtemp(prefix="stream", dir=FOLDER or None)


def rows(df) -> list[dict]:
    return [r.asDict() for r in df.collect()]  # summaries of a few rows


def feed(spark, sf_dir: str, houses: int, files: int, skewed: bool, at: str):
    """Events in files by order of time, as a stream."""
    r = only_houses(readings_from_events(spark, sf_dir, 40, house_by_log2 if skewed else house_by_modulo), houses)
    first, last = r.agg(F.min("t"), F.max("t")).first()
    for i in range(files):
        r.where(F.floor((F.col("t") - first) * files / (last - first + 1)) == i).coalesce(1).write.mode("append").parquet(f"{at}/feed")
    return r, stream_parquet(spark, f"{at}/feed", r.schema)


def stream_latency(spark, sf_dir: str, task: str, houses: int, files: int = 10, skewed: bool = False) -> dict:
    """Batch times and state of a stream of the events cut into files in order of time."""
    at = folder()
    r, source = feed(spark, sf_dir, houses, files, skewed, at)
    if task == "outlier panes":
        q = outlier_panes(source, edges_of(r), f"{at}/out", pane_s=600)
    else:
        stream = forecast_stream(source, plugs=True) if task == "forecast" else outlier_stream(source)
        q = stream.writeStream.format("noop").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    took = sorted(batch_latencies(q))
    pick = lambda p: took[min(len(took) - 1, int(p * len(took)))]
    return {"task": task, "houses": houses, "batches": len(took), "p10_s": pick(0.1), "p50_s": pick(0.5), "p90_s": pick(0.9)} | state_usage(q)


def latency_of_outputs(spark, houses: int, rate: int = 200, seconds: int = 20) -> list[dict]:
    """Time from the making of a reading to each row that it causes, at a fixed rate of readings."""
    at = folder()
    source = stream_rate(spark, rate, plugs=20 * houses, houses=houses)
    s = outlier_stream(source.withColumn("arrived", F.unix_micros("ts") / 1e6), (60, 600))
    q = s.writeStream.format("memory").queryName(f"changes{houses}").option("checkpointLocation", f"{at}/state").start()
    q.awaitTermination(seconds)
    q.stop()
    return [{"houses": houses, "rate": rate} | r for r in rows(latency_percentiles(spark.table(f"changes{houses}"), ["window_s"]))]


def business(spark, sf_dir: str) -> list[dict]:
    f = workloads.business_forecast(spark, sf_dir)
    return rows(f.groupBy("house_id").agg(F.count("*").alias("n"), F.avg(F.abs(F.col("hm") - F.col("ca"))).alias("mean_gap")))


def large_set(spark, sf_dir: str) -> list[dict]:
    out = []
    for times in (1, 20, 100):
        r = workloads.grown(readings_from_events(spark, sf_dir), times)
        n = r.count()
        for task, work in (("forecast", forecast_loads), ("outliers", detect_outliers)):
            out.append({"task": task, "times": times, "events": n} | throughput(lambda r=r, work=work: work(r), n, 1))
    return out


def median_error(spark, sf_dir: str, experiments: int = 1000) -> list[dict]:
    runs = workloads.median_error_runs(workloads.random_runs(spark, experiments).repartition(max(experiments // 5, 1), "experiment"))
    return rows(runs.agg(F.count("*").alias("experiments"), *[F.percentile("rel_err", F.lit(q)).alias(f"p{round(100 * q)}") for q in (0.5, 0.9, 0.99, 1.0)]))


EXPERIMENTS = {
    "forecast_throughput": lambda s, d: workloads.house_sweep(s, d, "forecast"),
    "forecast_latency": lambda s, d: [stream_latency(s, d, "forecast", h) for h in workloads.HOUSES],
    "lambda_choice": lambda s, d: rows(workloads.lambda_errors(readings_from_events(s, d))),
    "lambda_split": lambda s, d: rows(workloads.lambda_split(readings_from_events(s, d))),
    "printed_rule": lambda s, d: rows(workloads.lambda_errors(readings_from_events(s, d), rule="as_printed")),
    "median_error": median_error,
    "bin_tuning": lambda s, d: rows(medians.bin_sweep(workloads.random_runs(s, 100).repartition(100, "experiment")).groupBy("bins").agg(F.count("*").alias("experiments"), F.avg("rel_err").alias("mean"), F.max("rel_err").alias("max")).orderBy("bins")),
    "outlier_throughput": lambda s, d: workloads.house_sweep(s, d, "outliers"),
    "outlier_latency": lambda s, d: [stream_latency(s, d, "outliers", h, skewed=True) for h in (4, 8, 12)] + [stream_latency(s, d, "outlier panes", h, skewed=True) for h in (4, 8, 12)] + [x for h in (10, 40) for x in latency_of_outputs(s, h)],
    "parsing": lambda s, d: workloads.parsing_cost(s, d, folder()),
    "large_set": large_set,
    "business": business,
    "ablation": lambda s, d: rows(workloads.forecast_ablation(readings_from_events(s, d))) + rows(workloads.seasonal_ablation(s, d)),
    "sequence": lambda s, d: [{"emit": e} | throughput(lambda e=e: detect_outliers(readings_from_events(s, d), emit=e), readings_from_events(s, d).count(), 1) for e in ("per_event", "per_expiry")],
    "general_engine": lambda s, d: workloads.plain_engine(s, d),
    "operations": lambda s, d: operation_costs(),
}


def main() -> None:
    global FOLDER
    p = argparse.ArgumentParser(description=__doc__)
    p.add_argument("names", nargs="*", choices=[*EXPERIMENTS, []])
    p.add_argument("--sf", default="/root/testdata/sf0.1")
    p.add_argument("--cpus", default="4", help="1, 2 and 4 stand in for the numbers of machines")
    p.add_argument("--folder", default="", help="where streams keep files and state; a temporary folder if empty")
    a = p.parse_args()
    FOLDER = a.folder
    spark = SparkSession.builder.master(f"local[{a.cpus}]").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    for name in a.names or EXPERIMENTS:
        for row in EXPERIMENTS[name](spark, a.sf):
            print(json.dumps({"experiment": name, "cpus": int(a.cpus)} | row, default=str), flush=True)


if __name__ == "__main__":
    main()
