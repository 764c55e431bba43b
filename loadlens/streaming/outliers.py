"""Outliers on a stream: one faithful sequence, or two stages that spread over executors.

The two stages: counts per pane, house, plug and bin of load, kept by a watermarked aggregate whose state is spread over all
keys; and, as panes close, one batch of joins and aggregates that adds the panes of each window up, reads the
plugs' and the global median off the sums and gives each house's share. No task sees all readings.
"""

from __future__ import annotations

import pickle
import time
from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.window import Window

from ..functions.columns import floor_div, is_outlier, outlier_pct
from ..operators.outliers import SEQUENTIAL, OutlierProcess, emit_changes
from ..schema import WINDOWS

OUTPUT = SEQUENTIAL + ", latency_s double"


def outlier_stream(stream: DataFrame, windows: Sequence[int] = WINDOWS, median: str = "exact", emit: str = "per_event", bins: int = 1200) -> DataFrame:
    """Every change of a house's share with the reading that caused it.

    latency_s is the time from a reading's arrival (column ``arrived``, epoch seconds, if the stream has it; else the
    batch's start in the worker) to the row. The global median makes this one sequence: one key, one task, as in
    a single process; outlier_panes() is the form for more readings than that carries.
    """
    names = [x.split()[0] for x in OUTPUT.split(", ")]
    arrived = F.col("arrived").cast("double") if "arrived" in stream.columns else F.lit(None).cast("double")
    keyed = stream.select((F.col("seq") * 0).alias("one"), "seq", "t", "house_id", "plug_id", "load", arrived.alias("arrived"))

    def run(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        process = pickle.loads(state.get[0]) if state.exists else OutlierProcess(windows, median, emit, bins)
        rows, start = pd.concat(list(batches)).sort_values(["t", "seq"]), time.time()
        rows["arrived"] = rows["arrived"].fillna(start)
        out = []
        for seq, came, *reading in zip(rows["seq"], rows["arrived"], rows["t"], rows["house_id"], rows["plug_id"], rows["load"], strict=True):
            out += [(*x, time.time() - came) for x in process.read(seq, tuple(reading))]
        state.update((pickle.dumps(process),))
        yield pd.DataFrame(out, columns=names)

    return keyed.groupBy("one").applyInPandasWithState(run, OUTPUT, "state binary", "append", "NoTimeout")


# ---- two stages -------------------------------------------------------------------------------------


def bin_of(load: Column, edges: Sequence[float]) -> Column:
    """How many of the edges are at or below the load."""
    return sum((F.when(load >= e, 1).otherwise(0) for e in edges), F.lit(0))


def pane_counts(stream: DataFrame, edges: Sequence[float], pane_s: int = 600, delay: str = "0 seconds") -> DataFrame:
    """Readings per pane, house, plug and bin of load: what sliding medians need, in state that is spread over all keys."""
    counted = stream.withWatermark("ts", delay).groupBy(F.window("ts", f"{pane_s} seconds").alias("pane"), "house_id", "plug_id", bin_of(F.col("load"), edges).alias("bin")).agg(F.count("*").alias("n"))
    return counted.select(F.floor(F.unix_seconds("pane.start") / pane_s).cast("long").alias("pane"), "house_id", "plug_id", "bin", "n")


def _medians(counts: DataFrame, keys: Sequence[str], middles: Sequence[float]) -> DataFrame:
    """(keys, median): the middle of the bin that holds the half of a key's counts."""
    own = counts.groupBy(*keys, "bin").agg(F.sum("n").alias("n"))
    upto = own.withColumns({"upto": F.sum("n").over(Window.partitionBy(*keys).orderBy("bin")), "all": F.sum("n").over(Window.partitionBy(*keys))})
    hit = upto.where((F.col("upto") >= F.col("all") / 2) & (F.col("upto") - F.col("n") < F.col("all") / 2))
    return hit.select(*keys, F.element_at(F.array(*[F.lit(float(x)) for x in middles]), F.col("bin") + 1).alias("median"))


def pane_shares(counts: DataFrame, ends: DataFrame, edges: Sequence[float], window_s: int, pane_s: int = 600) -> DataFrame:
    """(window_s, t, house_id, n_out, n_plugs, pct) at the end of the panes ``ends`` (end), from counts of the panes of their windows."""
    if window_s % pane_s:
        raise ValueError("the window must be whole panes")
    edges = sorted(edges)
    middles = [edges[0], *((a + b) / 2 for a, b in zip(edges, edges[1:], strict=False)), edges[-1]]
    reaching = counts.withColumn("end", F.explode(F.sequence(F.col("pane"), F.col("pane") + window_s // pane_s - 1))).join(ends, "end")
    plugs = _medians(reaching, ["end", "house_id", "plug_id"], middles)
    whole = _medians(reaching, ["end"], middles).withColumnRenamed("median", "g")
    shares = plugs.join(whole, "end").groupBy("end", "house_id").agg(F.count_if(is_outlier(F.col("median"), F.col("g"))).alias("n_out"), F.count("*").alias("n_plugs"))
    return shares.select(F.lit(window_s).alias("window_s"), ((F.col("end") + 1) * pane_s - 1).alias("t"), "house_id", "n_out", "n_plugs", outlier_pct(F.col("n_out"), F.col("n_plugs")).alias("pct"))


def outlier_panes(stream: DataFrame, edges: Sequence[float], folder: str, windows: Sequence[int] = WINDOWS, pane_s: int = 600, delay: str = "0 seconds", **trigger) -> StreamingQuery:
    """Start the two stages; shares of closed panes are under folder/shares (see pane_changes()).

    A batch writes its panes' counts and shares to folders of its own number, so a batch that is run again after a
    failure replaces what it wrote. Only counts of the longest window are read again.
    """
    spark = stream.sparkSession
    reach = max(windows) // pane_s

    def step(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/counts/batch={number}")
        own = spark.read.parquet(f"{folder}/counts/batch={number}")
        first = own.agg(F.min("pane")).first()[0]
        if first is None:
            return
        counts = spark.read.option("basePath", f"{folder}/counts").parquet(f"{folder}/counts").where((F.col("pane") > first - reach) & (F.col("batch") <= number)).drop("batch")
        ends, out = own.select(F.col("pane").alias("end")).distinct(), None
        for w in windows:
            shares = pane_shares(counts, ends, edges, w, pane_s)
            out = shares if out is None else out.unionByName(shares)
        out.write.mode("overwrite").parquet(f"{folder}/shares/batch={number}")

    writer = pane_counts(stream, edges, pane_s, delay).writeStream.outputMode("append").foreachBatch(step).option("checkpointLocation", f"{folder}/checkpoint")
    return writer.trigger(**(trigger or {"availableNow": True})).start()


def pane_changes(spark: SparkSession, folder: str) -> DataFrame:
    """The changes among the shares that outlier_panes() has written."""
    return emit_changes(spark.read.parquet(f"{folder}/shares").drop("batch"))


def edges_of(readings: DataFrame, bins: int = 200, accuracy: int = 10_000) -> list[float]:
    """Edges for outlier_panes(): quantiles of earlier readings (a row of at most ``bins`` numbers)."""
    got = readings.agg(F.percentile_approx("load", [i / bins for i in range(1, bins)], accuracy)).first()[0]
    return sorted(set(got))


def seconds_of_pane(t: Column, pane_s: int = 600) -> Column:
    """The pane of a second."""
    return floor_div(t, pane_s)
