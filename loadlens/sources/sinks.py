"""Sinks of results."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame


def discard(df: DataFrame) -> None:
    """Run the whole plan and drop its rows, for throughput runs."""
    df.write.format("noop").mode("overwrite").save()


def write_by_slice(df: DataFrame, path: str) -> None:
    """Forecasts or slot averages, a folder per slice."""
    df.write.mode("overwrite").partitionBy("slice_s").parquet(path)


def write_slot_averages(df: DataFrame, path: str) -> None:
    """Slot averages by day, clustered by house, as later forecasts and grids read them."""
    df.repartition("day", "house_id").sortWithinPartitions("house_id", "slice_s", "slot").write.mode("overwrite").partitionBy("day").parquet(path)


def start_memory(stream: DataFrame, name: str, mode: str = "append"):
    return stream.writeStream.format("memory").queryName(name).outputMode(mode).start()


def start_console(stream: DataFrame, mode: str = "append"):
    return stream.writeStream.format("console").outputMode(mode).start()


def start_files(stream: DataFrame, path: str, checkpoint: str):
    """Exactly-once files: offsets and state are in the checkpoint."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def start_each_batch(stream: DataFrame, work: Callable[[DataFrame, int], None], checkpoint: str):
    return stream.writeStream.foreachBatch(work).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
