"""Near copies down to a similarity of 0.8, by wide SimHash fingerprints in two parts.

Both parts are made from the set of a text's five-word shingles, so all that counts is the Jaccard similarity
J of those sets, wherever and however a copy was edited. A shingle counts once however often its text repeats it.
``tables`` blocks say who meets: each is a hash of the least shingles under ``ROWS`` orders, so a pair shares a
given block with chance J**ROWS. Fingerprints of majority bits differ in about 15 % of their bits at J = 0.8, too
many for blocks cut from them: a block short enough to be shared would bring all unrelated texts together.
Pairs that share a block are verified by the Hamming distance of 512-bit fingerprints of their shingles: at
most ``DISTANCE`` bits, the expected distance at similarity 0.8 and two standard deviations more.

Equal fingerprints are one node from the start. Blocks that a single node holds are dropped before a sketch
moves; inside the others distances are computed in memory, large ones as pairs of parts, and only the
components found leave a task: at most one link per node and block, never a list of pairs.

Chance to share a block, 24 blocks of 6 orders: 0.999 at J = 0.8, 0.99 at 0.75, 0.95 at 0.7, 0.31 at 0.5, 0.02 at
0.3. The sketch then passes about 0.98 of the pairs at 0.8 and all but a few above.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .components import components
from .words import Ranges, Words, mix, slices
from .work import cut, map_arrow

ROWS, SKETCH_WORDS, DISTANCE = 6, 8, 94
#: nodes of a block compared at once
PART = 512
_LANES = np.uint64(0x0101010101010101)


def majority(h: np.ndarray, first: np.ndarray, words: int, salt: int) -> np.ndarray:
    """(rows, words) of uint64: a bit is set if it is set in over half of the row's hashes, for words times 64 bits made from each."""
    rows, n = len(first) - 1, np.diff(first)
    out = np.zeros((rows, words), np.uint64)
    full = np.flatnonzero(n)
    if not len(full):
        return out
    parts = -(-n[full] // 255)  # a byte counts up to 255
    begin = np.repeat(first[:-1][full], parts) + 255 * (np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts))
    of_row = np.cumsum(parts) - parts
    for j in range(words):
        x = mix(h ^ mix(np.full(1, salt + j, np.uint64)))
        bits = np.zeros((len(full), 8, 8), bool)
        for s in range(8):
            sums = np.add.reduceat((x >> np.uint64(s)) & _LANES, begin).view(np.uint8).reshape(-1, 8)
            bits[:, :, s] = 2 * np.add.reduceat(sums, of_row, axis=0, dtype=np.int64) > n[full][:, None]
        out[full, j] = np.packbits(bits.reshape(len(full), 64), axis=1, bitorder="little").view("<u8").reshape(-1)
    return out


def distinct(row: np.ndarray, h: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """(the different hashes of each row, where each row's begin)."""
    sort = np.lexsort((h, row))
    row, h = row[sort], h[sort]
    new = np.ones(len(h), bool)
    new[1:] = (row[1:] != row[:-1]) | (h[1:] != h[:-1])
    return h[new], np.searchsorted(row[new], np.arange(rows + 1))


def least_keys(h: np.ndarray, first: np.ndarray, tables: int) -> np.ndarray:
    """(rows, tables) of int64: each made from the least of the row's hashes under ``ROWS`` orders; 0 in rows without any."""
    rows = len(first) - 1
    out = np.zeros((rows, tables), np.uint64)
    full = np.flatnonzero(np.diff(first))
    if not len(full):
        return out.view(np.int64)
    factor = mix(np.arange(1, tables * ROWS + 1, dtype=np.uint64)) | np.uint64(1)
    for t in range(tables):
        key = np.full(len(full), t, np.uint64)
        for f in factor[t * ROWS : (t + 1) * ROWS]:
            key = mix(key + np.minimum.reduceat(h * f, first[:-1][full]))
        out[full, t] = key
    return out.view(np.int64)


def wide_fingerprints(w: Words, width: int, tables: int) -> tuple[np.ndarray, np.ndarray]:
    """(blocks, sketch) of each row's set of shingles (fewer words: the whole text)."""
    short = np.flatnonzero((w.count > 0) & (w.count < width))
    at = np.sort(np.concatenate([w.windows(width), w.first[short]]))
    own = np.searchsorted(w.first, at, side="right") - 1
    shingles, first = distinct(own, Ranges(w.hashes()).hash(at, np.minimum(at + width, w.first[own + 1])), w.rows)
    return least_keys(shingles, first, tables), majority(shingles, first, SKETCH_WORDS, 1000)


def sketches(docs: DataFrame, keep: tuple[str, ...], text: str, width: int, tables: int) -> DataFrame:
    """Columns ``keep``, blocks (array of int) and sketch (64 bytes)."""
    source = docs.select(*keep, F.col(text).alias("_text"))
    schema = source.drop("_text").schema.add("blocks", T.ArrayType(T.LongType())).add("sketch", "binary")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            blocks, sketch = [np.zeros((0, tables), np.int64)], [np.zeros((0, SKETCH_WORDS), np.uint64)]
            for _, _, data, offsets in slices(batch.column(batch.num_columns - 1)):
                b, s = wide_fingerprints(Words(data, offsets, lower=True), width, tables)
                blocks.append(b)
                sketch.append(s)
            b, s = np.concatenate(blocks), np.ascontiguousarray(np.concatenate(sketch))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(len(b) + 1, dtype=np.int32) * tables), pa.array(b.reshape(-1)))
            raw = pa.Array.from_buffers(pa.binary(8 * SKETCH_WORDS), len(s), [None, pa.py_buffer(s)]).cast(pa.binary())
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i in range(len(keep))], lists, raw], names=schema.names)

    return map_arrow(source, run, schema)


def _close(node: np.ndarray, sketch: np.ndarray, side: np.ndarray, i: int, j: int, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Links (node, least node of its component) inside one block, or between two parts of it."""
    a, b = (np.flatnonzero(side == i), np.flatnonzero(side == j)) if i != j else (np.arange(len(node)),) * 2
    apart = np.zeros((len(a), len(b)), np.int32)
    for k in range(SKETCH_WORDS):
        apart += np.bitwise_count(sketch[a, k][:, None] ^ sketch[b, k][None, :])
    x, y = np.nonzero(apart <= distance)
    x, y = a[x], b[y]
    label = np.arange(len(node))
    while True:
        new = label.copy()
        low = np.minimum(label[x], label[y])
        np.minimum.at(new, x, low)
        np.minimum.at(new, y, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    some = np.flatnonzero(label != np.arange(len(node)))
    return node[some], node[label[some]]


def links(nodes: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """(a, b) between nodes (node, blocks, sketch) that share a block and are at most ``distance`` bits apart."""
    keyed = nodes.select("node", F.posexplode("blocks").alias("t", "block"))
    shared = keyed.groupBy("t", "block").agg(F.count("*").alias("n")).where("n > 1")
    met = keyed.join(shared, ["t", "block"]).withColumn("parts", F.ceil(F.col("n") / PART).cast("int"))
    met = met.withColumn("side", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int"))
    dealt = met.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumns({"i": F.least("side", "with"), "j": F.greatest("side", "with")})
    keys = ["t", "block", "i", "j"]
    located = dealt.select(*keys, "side", "node").join(nodes.select("node", "sketch"), "node").select(*keys, "side", "node", "sketch")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None

        def work(table: pa.Table) -> pa.RecordBatch:
            key = np.stack([table[c].to_numpy() for c in keys], axis=1)
            node, side = table["node"].to_numpy(), table["side"].to_numpy()
            sketch = np.frombuffer(b"".join(table["sketch"].to_pylist()), "<u8").reshape(len(node), SKETCH_WORDS)
            cuts = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1, [len(key)]])
            out = [_close(node[a:b], sketch[a:b], side[a:b], int(key[a, 2]), int(key[a, 3]), distance) for a, b in zip(cuts, cuts[1:], strict=False) if b - a > 1]
            cols = [np.concatenate([o[c] for o in out]) if out else np.zeros(0, np.int64) for c in range(2)]
            return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            table = pa.Table.from_batches([batch])
            table = pa.concat_tables([held, table]) if held is not None else table
            key = np.stack([table[c].to_numpy() for c in keys], axis=1)
            differ = np.flatnonzero((key != key[-1]).any(axis=1))
            whole = int(differ[-1]) + 1 if len(differ) else 0
            if whole:
                yield work(table.slice(0, whole))
            held = table.slice(whole)
        if held is not None and held.num_rows:
            yield work(held)

    return map_arrow(located.repartition(*keys).sortWithinPartitions(*keys), run, "a long, b long")


def near_classes(docs: DataFrame, keep: tuple[str, ...], text: str = "text", width: int = 5, tables: int = 24, distance: int = DISTANCE) -> DataFrame:
    """Columns ``keep`` and _root, the component, for every row."""
    prints = cut(sketches(docs, keep, text, width, tables).withColumn("node", F.xxhash64("blocks", "sketch")), "sketches")
    nodes = cut(prints.select("node", "blocks", "sketch").dropDuplicates(["node"]), "nodes")
    roots = components(links(nodes, distance))
    found = prints.select(*keep, "node").join(roots, "node", "left")
    return found.select(*keep, F.coalesce("root", "node").alias("_root"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text: str = "text", width: int = 5, tables: int = 24, distance: int = DISTANCE) -> DataFrame:
    """docs without near copies: of each component the row with its smallest id (nulls last), of equal rows one.

    Rows are known by id and text hash, so only ids and fingerprints move besides the final selection, a
    semi join with the rows that stay. Nulls and empty texts are copies of one another.
    """
    mark = docs.withColumn("_key", F.xxhash64(F.coalesce(F.col(text), F.lit(""))))
    found = near_classes(mark, (id_col, "_key"), text, width, tables, distance)
    stay = found.groupBy("_root").agg(F.min(F.struct(F.col(id_col).isNull().alias("none"), F.col(id_col).alias("id"), "_key")).alias("kept"))
    stay = stay.select(F.col("kept.id").alias("_id"), F.col("kept._key").alias("_kept_key"))
    once = mark.join(stay, mark[id_col].eqNullSafe(stay["_id"]) & (F.col("_key") == F.col("_kept_key")), "left_semi")
    return once.dropDuplicates([id_col, "_key"]).drop("_key")
