"""Best-fit packing planned on the histogram of lengths.

Documents are tokenised once and cut: one longer than the capacity becomes pieces of the capacity
with the remainder first. Only the number of pieces of each length (at most ``capacity`` numbers)
goes to the driver, where best-fit decreasing runs over counts: all pieces of a length that meet
sequences with the same space left take them in one step. A step is one row of the plan, (length,
ranks, first sequence, offset); a step either uses up a length or a group of sequences, so the plan
is bounded by the capacity, not by the data, and is broadcast. Pieces then take the slot of their
rank within their length; ranks are row numbers inside hashed buckets of a length plus the counts of
the buckets before, so no length gathers in one task.

Null texts count as empty and hold the end token only. Null and repeated ids are kept: equal pieces
of equal rows are interchangeable. An empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .tokens import encoded
from .work import cut, map_arrow, small_table

PLAN = "length int, rank_from long, rank_to long, first_sequence long, per_sequence long, offset long"
#: pieces in a rank bucket, about, and the least number of buckets of a length
BUCKET, LEAST_BUCKETS = 100_000, 64


def best_fit_plan(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int, int]]:
    """Steps (length, rank from, rank to, first sequence, pieces per sequence, offset), longest lengths first."""
    free: dict[int, list[tuple[int, int]]] = {}
    order: list[int] = []
    steps, opened = [], 0

    def put(space: int, begin: int, end: int) -> None:
        if space and end > begin:
            if space not in free:
                free[space] = []
                insort(order, space)
            free[space].append((begin, end))

    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            i = bisect_left(order, length)
            if i < len(order):
                space = order[i]
                begin, end = free[space].pop()
                if not free[space]:
                    del free[space], order[i]
                n = min(left, end - begin)
                put(space, begin + n, end)
                steps.append((length, rank, rank + n, begin, 1, capacity - space))
                put(space - length, begin, begin + n)
                rank, left = rank + n, left - n
            else:
                each = capacity // length
                whole, rest = divmod(left, each)
                if whole:
                    steps.append((length, rank, rank + whole * each, opened, each, 0))
                    put(capacity - each * length, opened, opened + whole)
                    rank, opened = rank + whole * each, opened + whole
                if rest:
                    steps.append((length, rank, rank + rest, opened, rest, 0))
                    put(capacity - rest * length, opened, opened + 1)
                    opened += 1
                left = 0
    return steps


def cut_points(size: int, capacity: int) -> list[int]:
    """Where the pieces of a document of ``size`` tokens begin and end; the first may be shorter."""
    first = size % capacity or capacity
    return [0, *range(min(first, size), size + 1, capacity)]


def pieces(docs: DataFrame, tokenizer: str, end_id: int, capacity: int, id_col: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """id, piece, start, length, ids_crc32 of every piece, and its ids if asked for."""
    source = docs.select(F.col(id_col), F.col(text).alias("_text"))
    schema = source.drop("_text").schema.add("piece", T.IntegerType()).add("start", "long").add("length", "long").add("ids_crc32", "long")
    if with_ids:
        schema = schema.add("ids", T.ArrayType(T.IntegerType()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, ids, ends in encoded(batch.column(1), tokenizer, end_id):
                rows, out = [], []
                for i in range(hi - lo):
                    own = ids[ends[i] : ends[i + 1]]
                    marks = cut_points(len(own), capacity)
                    for j, (a, b) in enumerate(zip(marks, marks[1:], strict=False)):
                        rows.append(lo + i)
                        part = own[a:b]
                        out.append((j, a, b - a, zlib.crc32(part.astype("<u4").tobytes()), part.astype(np.int32) if with_ids else None))
                cols = list(zip(*out, strict=True))
                arrays = [batch.column(0).take(pa.array(rows, pa.int64())), pa.array(cols[0], pa.int32()), *[pa.array(c, pa.int64()) for c in cols[1:4]]]
                if with_ids:
                    arrays.append(pa.array(cols[4], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(arrays, names=schema.names)

    return map_arrow(source, run, schema)


def plan_table(spark: SparkSession, steps: list[tuple[int, int, int, int, int, int]], capacity: int) -> DataFrame:
    if len(steps) > 4 * capacity * capacity:
        raise ValueError("the plan is larger than its bound")
    return small_table(spark, steps, PLAN)


def pack(docs: DataFrame, tokenizer: str, capacity: int = 1024, end_id: int = 2, id_col: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """Every piece with sequence_id and offset."""
    spark = docs.sparkSession
    made = cut(pieces(docs, tokenizer, end_id, capacity, id_col, text, with_ids), "pieces")
    lengths = {int(r[0]): int(r[1]) for r in made.groupBy("length").count().collect()}  # at most capacity rows
    plan = plan_table(spark, best_fit_plan(lengths, capacity), capacity)
    buckets = max(LEAST_BUCKETS, sum(lengths.values()) // BUCKET)
    spread = made.withColumn("_b", F.pmod(F.xxhash64(id_col, "piece"), F.lit(buckets)))
    before = Window.partitionBy("length").orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    base = spread.groupBy("length", "_b").count().select("length", "_b", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_base"))
    local = F.row_number().over(Window.partitionBy("length", "_b").orderBy(id_col, "piece", "ids_crc32"))
    ranked = spread.withColumn("_rank", local - 1).join(base, ["length", "_b"]).withColumn("_rank", F.col("_rank") + F.col("_base"))
    slot = F.broadcast(plan.withColumnRenamed("offset", "_at"))
    placed = ranked.join(slot, (ranked["length"] == slot["length"]) & (F.col("_rank") >= F.col("rank_from")) & (F.col("_rank") < F.col("rank_to"))).drop(slot["length"])
    step = F.col("_rank") - F.col("rank_from")
    out = placed.withColumn("sequence_id", F.col("first_sequence") + F.floor(step / F.col("per_sequence"))).withColumn("offset", F.col("_at") + step % F.col("per_sequence") * F.col("length"))
    return out.select(id_col, "piece", "start", "length", "ids_crc32", *(["ids"] if with_ids else []), "sequence_id", "offset")
