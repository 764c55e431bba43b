"""SimHash fingerprints and their links by pigeonhole blocks.

A fingerprint has 64 bits; it is cut into ``distance + 2`` blocks, so two fingerprints that differ
in at most ``distance`` bits agree in at least two blocks. Fingerprints meet on each pair of blocks
(exact, no recall loss) and are then verified. Equal fingerprints are collapsed first. Keys that
very many different fingerprints share are not paired: for them every way to mask ``distance`` of
the other bits is a key, and links go to the least fingerprint of each such key, which is exact and
linear in the size of the group.

Null and empty texts have no words and the fingerprint zero, linked like any other. Repeated
doc_ids and repeated rows are kept, one result row each; a null doc_id gets a row, and counts as a
class's smallest id only where no other id is there. Extra columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .words import Words, signed, slices, xxh64
from .work import cut, map_arrow

BITS_SLICE = 1 << 16
#: different fingerprints on one key up to which pairs are compared; beyond, masked keys are used
PAIRED = 2000


def fingerprint_words(w: Words, width: int, seed: int) -> np.ndarray:
    """One uint64 for each row: bit set if it is set in over half of the row's shingle hashes."""
    short = np.flatnonzero((w.count > 0) & (w.count < width))
    at = np.sort(np.concatenate([w.windows(width), w.first[short]]))
    row = np.searchsorted(w.first, at, side="right") - 1
    last = np.minimum(at + width, w.first[row + 1]) - 1
    h = xxh64(w.buf, w.start[at], w.end[last] - w.start[at], seed)
    total = np.zeros((w.rows, 64), np.int64)
    for lo in range(0, len(h), BITS_SLICE):
        part, rows = h[lo : lo + BITS_SLICE], row[lo : lo + BITS_SLICE]
        bits = np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        begin = np.flatnonzero(np.diff(rows, prepend=-1))
        total[rows[begin]] += np.add.reduceat(bits, begin, axis=0, dtype=np.int32)
    n = np.bincount(row, minlength=w.rows)[:, None]
    return np.packbits(2 * total > n, axis=1, bitorder="little").view("<u8").reshape(-1)


def fingerprints(docs: DataFrame, text: str = "text", width: int = 3, seed: int = 42, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``keep`` and fp (long, the 64 bits)."""
    source = docs.select(*keep, F.col(text).alias("_text"))
    schema = source.drop("_text").schema.add("fp", "long")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp = [signed(fingerprint_words(Words(data, offsets, lower=True), width, seed)) for _, _, data, offsets in slices(batch.column("_text"))]
            cols = [batch.column(i) for i in range(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(np.concatenate(fp) if fp else np.zeros(0, np.int64))], names=[*keep, "fp"])

    return map_arrow(source, run, schema)


def near_links(distinct: DataFrame, distance: int = 2, paired: int = PAIRED) -> DataFrame:
    """(a, b): links whose components are those of all pairs of fingerprints at most ``distance`` apart."""
    blocks = distance + 2
    edge = [round(64 * i / blocks) for i in range(blocks + 1)]
    mask = [((1 << (edge[i + 1] - edge[i])) - 1) << edge[i] for i in range(blocks)]
    ways = [mask[i] | mask[j] for i, j in combinations(range(blocks), 2)]
    as_long = lambda m: F.lit(m - (1 << 64) if m >> 63 else m).cast("long")
    keyed = distinct.select("fp", F.explode(F.array(*[F.struct(F.lit(t).alias("t"), F.col("fp").bitwiseAND(as_long(m)).alias("key")) for t, m in enumerate(ways)])).alias("k")).select("fp", "k.t", "k.key")
    shared = keyed.groupBy("t", "key").agg(F.count("*").alias("n")).where("n > 1")
    met = keyed.join(shared, ["t", "key"])
    few = met.where(F.col("n") <= paired)
    left, right = few.select("t", "key", F.col("fp").alias("a")), few.select("t", "key", F.col("fp").alias("b"))
    pairs = left.join(right, ["t", "key"]).where((F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= distance)).select("a", "b")
    rest = F.array(*[F.array(*[as_long((1 << 64) - 1 & ~sum(1 << b for b in c)) for c in combinations([b for b in range(64) if not m >> b & 1], distance)]) for m in ways])
    many = met.where(F.col("n") > paired).select("t", "fp", F.posexplode(F.element_at(rest, F.col("t") + 1))).select("t", "pos", "fp", F.col("fp").bitwiseAND(F.col("col")).alias("masked"))
    least = many.groupBy("t", "pos", "masked").agg(F.min("fp").alias("b"))
    stars = many.join(least, ["t", "pos", "masked"]).where("fp != b").select(F.col("fp").alias("a"), "b")
    return pairs.unionByName(stars)


def classes(prints: DataFrame, id_col: str = "doc_id", distance: int = 2) -> DataFrame:
    """prints (id, fp, ...) with _root, the component, and component_id, the smallest id reachable by links of at most ``distance`` bits."""
    distinct = prints.groupBy("fp").agg(F.min(id_col).alias("_least"))
    roots = components(near_links(distinct.select("fp"), distance))
    named = distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "_least", F.coalesce("root", "fp").alias("_root"))
    smallest = named.groupBy("_root").agg(F.min("_least").alias("component_id"))
    return prints.join(named.join(smallest, "_root").select("fp", "_root", "component_id"), "fp")


def simhash_dedup(docs: DataFrame, id_col: str = "doc_id", text: str = "text", width: int = 3, distance: int = 2) -> DataFrame:
    """id, fp, component_id for every row of docs."""
    prints = cut(fingerprints(docs, text, width, keep=(id_col,)), "simhash")
    return classes(prints, id_col, distance).drop("_root")
