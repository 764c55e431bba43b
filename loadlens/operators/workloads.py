"""The experiment workloads on the given tables."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import floor_div, relative_error
from ..schema import SLICES
from ..sources.readings import house_by_log2, only_houses, parsed_csv, read_csv, readings_from_events, readings_from_lineitem, seasonal
from .forecast import FIXED, forecast_errors, forecast_loads
from .history import triples
from .measures import error_cdf, throughput
from .medians import approx_median, exact_median
from .outliers import detect_outliers
from .slots import base_partials, slot_averages
from .weights import adapt_weights, lambda_sweep, objective

HOUSES = (10, 20, 30, 40)
M31 = 1 << 31


def random_runs(spark: SparkSession, experiments: int, n: int = 50_000) -> DataFrame:
    """(experiment, seq, x): values in [0, 1) from whole-number arithmetic that any SQL engine repeats."""
    ids = spark.range(experiments * n).withColumnRenamed("id", "i")
    a = F.pmod(F.col("i") * 1103515245 + 12345, F.lit(M31))
    b = F.pmod(F.shiftright(a * a, 16), F.lit(M31))
    c = F.pmod(b * 69069 + F.col("i") * 362437 + 1, F.lit(M31))
    return ids.select(F.floor(F.col("i") / n).cast("long").alias("experiment"), F.pmod("i", F.lit(n)).alias("seq"), (c / float(M31)).alias("x"))


def lineitem_runs(spark: SparkSession, sf_dir: str, n: int = 50_000) -> DataFrame:
    """Extended prices in runs of n by rank of a hash of their key."""
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet").select("l_orderkey", "l_linenumber", F.col("l_extendedprice").cast("double").alias("x"))
    size = F.greatest(F.lit(1), F.floor(F.lit(lines.count()) / n)).cast("long")
    return lines.select(F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), size).alias("experiment"), F.lit(0).alias("seq"), "x")


def median_error_runs(runs: DataFrame, bins: int = 1200, method: str = "adaptive") -> DataFrame:
    """Relative error of each run's approximate median, with its cumulative share."""
    exact = exact_median(runs, ["experiment"], "x").withColumnRenamed("median", "exact")
    got = approx_median(runs, ["experiment"], "x", method, bins).withColumnRenamed("median", "approx")
    both = got.join(exact, "experiment").withColumns({"method": F.lit(method), "bins": F.lit(bins), "rel_err": relative_error(F.col("approx"), F.col("exact"))})
    return error_cdf(both.select("experiment", "method", "bins", "n", "exact", "approx", "rel_err"))


def stress_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heavy-tailed and signed values as median stress: text lengths, embedding components."""
    chars = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.lit(0).cast("long").alias("experiment"), F.col("doc_id").alias("seq"), F.col("n_chars").cast("double").alias("x"))
    parts = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.lit(1).cast("long").alias("experiment"), F.col("vec_id").alias("seq"), F.explode("embedding").alias("x")).withColumn("x", F.col("x").cast("double"))
    return chars.unionByName(parts)


def lambda_errors(readings: DataFrame, slices: Sequence[int] = (3600, 7200, 21600), lams: Sequence[float] = (0.01, 2.0, 100.0, 1e4), rule: str = "minimizer", clamp: bool = False, horizon: int = 2) -> DataFrame:
    """Mean squared error of the forecast with the weight known at issue, by slice and lam, beside fixed weights."""
    slots = slot_averages(base_partials(readings), slices, "house")
    known = triples(slots, horizon)
    learned = lambda_sweep(known, lams, rule, clamp)
    issue = Window.partitionBy("house_id", "slice_s", "lam").orderBy("slot").rangeBetween(Window.unboundedPreceding, -horizon)
    used = learned.withColumn("used", F.coalesce(F.last("w", ignorenulls=True).over(issue), F.lit(0.5)))
    miss = lambda w: F.col("al") - (w * F.col("hm") + (1 - w) * F.col("ca"))
    fixed = [F.avg(miss(F.lit(w)) * miss(F.lit(w))).alias(f"mse_{name}") for name, w in FIXED.items()]
    return used.groupBy("slice_s", "lam").agg(F.count("*").alias("n"), F.avg(miss(F.col("used")) * miss(F.col("used"))).alias("mse"), *fixed)


def lambda_split(readings: DataFrame, slices: Sequence[int] = (7200,), lams: Sequence[float] = (0.01, 2.0, 100.0, 1e4, 1e6), split_day: int = 19738) -> DataFrame:
    """As lambda_errors, apart for days before and from split_day: lam is chosen on the one and judged on the other."""
    slots = slot_averages(base_partials(readings), slices, "house")
    learned = lambda_sweep(triples(slots), lams)
    issue = Window.partitionBy("house_id", "slice_s", "lam").orderBy("slot").rangeBetween(Window.unboundedPreceding, -2)
    used = learned.withColumn("used", F.coalesce(F.last("w", ignorenulls=True).over(issue), F.lit(0.5)))
    miss = F.col("al") - (F.col("used") * F.col("hm") + (1 - F.col("used")) * F.col("ca"))
    return used.groupBy("slice_s", "lam", (F.col("day") >= split_day).alias("later")).agg(F.count("*").alias("n"), F.avg(miss * miss).alias("mse"))


def forecast_ablation(readings: DataFrame, slices: Sequence[int] = (3600, 7200), horizon: int = 2) -> DataFrame:
    """Errors of the adaptive forecast and of the fixed weights."""
    partials = base_partials(readings)
    slots = slot_averages(partials, slices, "house")
    out = None
    for variant in ("adaptive", *FIXED):
        f = forecast_loads(readings, slices, "house", horizon, forecast_variant=variant, partials=partials)
        e = forecast_errors(f, slots).withColumn("variant", F.lit(variant))
        out = e if out is None else out.unionByName(e)
    return out


def objective_errors(readings: DataFrame, slices: Sequence[int] = (7200,)) -> DataFrame:
    return objective(adapt_weights(triples(slot_averages(base_partials(readings), slices, "house"))))


def seasonal_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ablation on readings with a planted day shape and a change of level."""
    return forecast_ablation(seasonal(readings_from_events(spark, sf_dir)), (7200,))


def house_sweep(spark: SparkSession, sf_dir: str, task: str, houses: Sequence[int] = HOUSES, repeats: int = 3) -> list[dict]:
    """Throughput against the number of houses, for "forecast" or "outliers"."""
    every, out = readings_from_events(spark, sf_dir, houses=max(houses)), []
    for h in houses:
        some = only_houses(every, h)
        events = some.count()
        run = (lambda some=some: forecast_loads(some)) if task == "forecast" else (lambda some=some: detect_outliers(some))
        out.append({"task": task, "houses": h, "events": events} | throughput(run, events, repeats))
    return out


def parsing_cost(spark: SparkSession, sf_dir: str, folder: str, repeats: int = 3) -> list[dict]:
    """The same slot averages from text and from columnar files: what parsing costs."""
    every = readings_from_events(spark, sf_dir).drop("ts")
    every.select("seq", "t", "house_id", "household_id", "plug_id", "load").write.mode("overwrite").csv(f"{folder}/csv")
    every.write.mode("overwrite").parquet(f"{folder}/parquet")
    n = every.count()
    feeds = {"csv": lambda: parsed_csv(read_csv(spark, f"{folder}/csv")), "parquet": lambda: spark.read.parquet(f"{folder}/parquet")}
    return [{"feed": name} | throughput(lambda feed=feed: slot_averages(base_partials(feed())), n, repeats) for name, feed in feeds.items()]


def plain_engine(spark: SparkSession, sf_dir: str, repeats: int = 3) -> list[dict]:
    """A general engine without this library's rewrites: raw readings exploded to all slices instead of partial sums, frames
    computed anew instead of panes; beside the library's forms of the same answers."""
    from .sliding import global_medians, halo_blocks, sliding_median_exact

    r = readings_from_events(spark, sf_dir)
    n = r.count()

    def framed() -> DataFrame:
        return sliding_median_exact(halo_blocks(r, 3600, 86400), 3600, ["block"]).where(floor_div(F.col("t"), 86400) == F.col("block"))

    def raw() -> DataFrame:
        sliced = r.withColumn("slice_s", F.explode(F.array(*[F.lit(x) for x in SLICES])))
        return sliced.groupBy("house_id", "slice_s", F.floor(F.col("t") / F.col("slice_s")).alias("slot")).agg(F.avg("load").alias("avg"))

    forms = {"slots raw": raw, "slots by partial sums": lambda: slot_averages(base_partials(r)), "median by frames": framed, "median by one frame": lambda: sliding_median_exact(r, 3600), "median by ranks of frames": lambda: global_medians(r, 3600, method="frame"), "median by panes": lambda: global_medians(r, 3600)}
    return [{"form": name} | throughput(f, n, repeats) for name, f in forms.items()]


def grown(readings: DataFrame, times: int) -> DataFrame:
    """Readings with ``times`` copies of every plug, for runs on larger sets."""
    more = readings.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).withColumn("plug_id", F.col("plug_id") * times + F.col("_k"))
    return more.withColumn("seq", F.col("seq") * times + F.col("_k")).drop("_k")


def business_forecast(spark: SparkSession, sf_dir: str, horizon: int = 1) -> DataFrame:
    """Daily slots of regions by shipments with a weekly cycle."""
    readings = readings_from_lineitem(spark, sf_dir)
    slots = slot_averages(base_partials(readings), (86400,), "house", cycle_s=7 * 86400)
    from .history import align_targets

    return align_targets(slots, horizon, 30, 7 * 86400)


def skewed_outliers(spark: SparkSession, sf_dir: str, windows: Sequence[int] = (3600, 86400)) -> DataFrame:
    return detect_outliers(readings_from_events(spark, sf_dir, house_of=house_by_log2), windows)
