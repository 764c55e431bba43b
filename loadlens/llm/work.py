"""Tables that cut lineage, in the folder all executors share, and what the operators have in common."""

from __future__ import annotations

import ctypes
import functools
import json
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_local: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """This application's part of the folder of ``spark.checkpoint.dir``; where that is unset, a temporary one, in local mode only."""
    set_dir = spark.conf.get("spark.checkpoint.dir", "") or ""
    own = spark.sparkContext.applicationId
    if set_dir:
        return f"{set_dir.rstrip('/')}/loadlens-{own}"
    if spark.sparkContext.master.startswith("local") and "cluster" not in spark.sparkContext.master:
        return _local.setdefault(own, tempfile.mkdtemp(prefix="loadlens"))
    raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def small_batches(df: DataFrame, rows: int = 1000) -> DataFrame:
    """df, with Arrow batches of this session at most so many rows: whole texts go through Python, and memory follows the batch.

    The setting is the session's, as Spark reads it when a plan runs; it is only ever lowered.
    """
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(key)) <= rows:
        conf.set(key, rows)
    return df


def tidy(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """run for mapInArrow, after which the worker gives freed memory back: workers are used again, and several share an executor."""

    @functools.wraps(run)
    def tidied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        del batches
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):
            pass  # not glibc

    return tidied


def map_arrow(df: DataFrame, run: Callable[[Iterator], Iterator], schema) -> DataFrame:
    """df through run in small Arrow batches, by workers that stay small."""
    return small_batches(df).mapInArrow(tidy(run), schema)


def small_table(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A table of rows that the driver made, as a literal of the plan: no Python runs on executors for it."""
    fields = [c.split() for c in schema.split(",")]
    text = json.dumps([dict(zip([f[0] for f in fields], r, strict=True)) for r in rows])
    kind = "array<struct<" + ", ".join(f"{name}: {of}" for name, of in fields) + ">>"
    return spark.range(1, numPartitions=1).select(F.inline(F.from_json(F.lit(text), kind)))


class Apart:
    """A frame whose columns have been given names of their own, so that none clashes with an operator's."""

    def __init__(self, docs: DataFrame):
        self.names = docs.columns
        self.frame = docs.toDF(*[f"_c{i}" for i in range(len(self.names))])

    def get(self, name: str) -> str:
        return f"_c{self.names.index(name)}"

    def named(self, out: DataFrame, added: tuple[str, ...]) -> DataFrame:
        """The first frame's columns under their names, but for those that the added ones replace, and the added ones."""
        return out.select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(self.names) if c not in added], *added)


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """Write df as a shared table and read it back: later plans start there, also after executors are lost."""
    spark = df.sparkSession
    path = new_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._loadlens_path = path
    return out


def drop(df: DataFrame | None) -> None:
    """Delete a table made by cut() that no later plan reads."""
    path = getattr(df, "_loadlens_path", None)
    if path:
        remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def clear(spark: SparkSession) -> None:
    """Delete all tables that cut() made for this application; only when no result made from them is still to be read."""
    remove(spark, shared_dir(spark))
