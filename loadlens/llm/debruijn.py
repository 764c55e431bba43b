"""Substring dedup on a sparse de Bruijn graph of token k-mers.

A window of ``window`` words is removed if its word sequence also starts anywhere else. Every
window has a node: its k-mer with the least hash (leftmost if equal), so equal windows have equal
nodes at equal places, and about 2 / (window - k + 2) of all k-mers are nodes at all. Edges run
from one node of a document to the next and stand for the words between. One aggregate over node
occurrences tells which nodes repeat and which have one edge only to the right or the left. A join
brings this back to the documents, where repeated nonbranching paths are compacted: all
occurrences of a node share the words of its path, so the windows inside repeat without being
compared. Only windows that a path does not cover (near a branch, and only those whose own node
repeats) are verified by their coordinates: they are counted by 128-bit hashes of their words.

Nulls and empty texts have no words and pass unchanged. Repeated rows are separate documents, so
windows of theirs repeat; a row is known by its id (of any type) and text, null ids by the text alone. Texts
shorter than the window keep every word. Extra columns are carried if asked for.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .words import Ranges, Words, signed, slices
from .work import map_arrow

SECOND_BASE = 0x9FB21C651E98DF25
OPEN = np.uint64(0xD6E8FEB86659FD93)


class Nodes:
    """Node positions of the rows of one slice, and for each window the index of its node."""

    def __init__(self, w: Words, window: int, k: int):
        self.w, self.window, self.k = w, window, k
        self.hash = w.hashes()
        self.ranges = Ranges(self.hash)
        self.at = w.windows(window)
        span = window - k + 1
        grams = np.full(len(w.start) + 1, np.iinfo(np.uint64).max, np.uint64)
        starts = w.windows(k)
        grams[starts] = self.ranges.hash(starts, starts + k)
        best, size = np.arange(len(grams)), 1

        def better(a: np.ndarray, b: np.ndarray) -> np.ndarray:
            return np.where(grams[b] < grams[a], b, a)

        while 2 * size <= span:
            best = np.concatenate([better(best[:-size], best[size:]), best[-size:]])
            size *= 2
        least = better(best[self.at], best[self.at + span - size]) if len(self.at) else self.at
        self.place = least[np.flatnonzero(np.diff(least, prepend=-1))]
        self.of = np.searchsorted(self.place, least)
        self.node = grams[self.place]
        self.row = np.searchsorted(w.first, self.place, side="right") - 1

    def edges(self) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of the words from each node to the end of the next one, and from the start of the one before."""
        p, n, w = self.place, len(self.place), self.w
        last = np.append(self.row[1:] != self.row[:-1], True)[:n]
        begin, end = w.first[self.row], w.first[self.row + 1]
        after = np.where(last, end, np.append(p[1:], 0)[:n] + self.k)
        first = np.insert(last[:-1], 0, True)[:n]
        before = np.where(first, begin, np.insert(p[:-1], 0, 0)[:n])
        out, into = self.ranges.hash(p, after), self.ranges.hash(before, p + self.k)
        return np.where(last, out ^ OPEN, out), np.where(first, into ^ OPEN, into)

    def judged(self, nodes: np.ndarray, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each window: does it repeat inside a compacted path; must it be verified."""
        flag = np.zeros(len(self.node), np.int64)
        if len(nodes):
            order = np.argsort(nodes)
            nodes, flags = nodes[order], flags[order]
            where = np.minimum(np.searchsorted(nodes, self.node), len(nodes) - 1)
            flag = np.where(nodes[where] == self.node, flags[where], 0)
        n, w, p = len(flag), self.w, self.place
        index = np.arange(n)
        ends = np.append(np.flatnonzero(self.row[1:] != self.row[:-1]), n - 1) if n else index
        last = np.repeat(ends, np.diff(ends, prepend=-1))
        first = np.repeat(np.insert(ends[:-1] + 1, 0, 0) if n else index, np.diff(ends, prepend=-1))
        stop = np.minimum.accumulate(np.where(flag & 2, n, index)[::-1])[::-1]
        right = np.where(stop > last, w.first[self.row + 1], p[np.minimum(stop, n - 1)] + self.k) if n else index
        stop = np.maximum.accumulate(np.where(flag & 4, -1, index))
        left = np.where(stop < first, w.first[self.row], p[np.maximum(stop, 0)]) if n else index
        repeats = flag[self.of] > 0
        inside = repeats & (right[self.of] >= self.at + self.window) & (left[self.of] <= self.at)
        return inside, repeats & ~inside


def _anew(key: str) -> Column:
    """A key of an aggregate as a new value, so that a join deals both its sides by it and can split a key that very many rows share."""
    return F.col(key).bitwiseXOR(F.lit(0).cast("long")).alias(key)


def _lists(column: pa.Array, lo: int, hi: int) -> tuple[np.ndarray, pa.Array]:
    part = column.slice(lo, hi - lo)
    lengths = np.array(pa.compute.fill_null(pa.compute.list_value_length(part), 0).to_numpy(zero_copy_only=False), np.int64)
    return lengths, part.flatten()


def _known(batch: pa.RecordBatch, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
    _, got = _lists(batch.column(batch.schema.get_field_index("_nodes")), lo, hi)
    nodes, flags = (got.field(i).to_numpy(zero_copy_only=False) for i in range(2))
    nodes, at = np.unique(nodes.view(np.uint64), return_index=True)
    return nodes, flags[at].astype(np.int64)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text: str = "text", window: int = 35, k: int = 12, keep: tuple[str, ...] | None = None, layout: str = "words") -> DataFrame:
    """Columns ``keep`` (by default the id), n_words, n_removed and kept_text for every row.

    layout "words" joins the kept words by single spaces (null texts give an empty one); "original"
    leaves texts without a removal as they are, null included, and else drops the removed words with
    the white space that follows them.
    """
    if not 1 <= k < window:
        raise ValueError("k must be at least 1 and less than window")
    keep = keep or (id_col,)
    content = F.coalesce(F.col(text), F.lit(""))
    whole = isinstance(docs.schema[id_col].dataType, T.IntegralType)
    known = F.col(id_col).cast("long") if whole else F.when(F.col(id_col).isNotNull(), F.xxhash64(F.col(id_col)))
    base = docs.select(*[F.col(c).alias(f"_c{i}") for i, c in enumerate(keep)], F.col(text).alias("_text"), F.coalesce(known, F.xxhash64(F.lit("null"), content)).alias("_k1"), F.xxhash64(content).alias("_k2"))
    short = base.select("_k1", "_k2", "_text")

    def occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            k1, k2 = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            for lo, _, data, offsets in slices(batch.column(2)):
                n = Nodes(Words(data, offsets), window, k)
                out, into = n.edges()
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (k1[lo + n.row], k2[lo + n.row], signed(n.node), signed(out), signed(into))], names=["k1", "k2", "node", "after", "before"])

    seen = map_arrow(short, occurrences, "k1 long, k2 long, node long, after long, before long")
    flag = 1 + F.when(F.min("after") == F.max("after"), 2).otherwise(0) + F.when(F.min("before") == F.max("before"), 4).otherwise(0)
    repeated = seen.groupBy("node").agg(F.count("*").alias("n"), flag.cast("int").alias("flag")).where("n > 1").select(_anew("node"), "flag")
    paths = seen.select("k1", "k2", "node").join(repeated, "node").groupBy("k1", "k2").agg(F.collect_set(F.struct("node", "flag")).alias("_nodes"))
    located = base.join(paths, (F.col("_k1") == F.col("k1")) & (F.col("_k2") == F.col("k2")), "left").drop("k1", "k2")

    def doubtful(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = {c: batch.column(i) for i, c in enumerate(batch.schema.names)}
            k1, k2 = col["_k1"].to_numpy(), col["_k2"].to_numpy()
            for lo, hi, data, offsets in slices(col["_text"]):
                known = _known(batch, lo, hi)
                if not len(known[0]):
                    continue
                w = Words(data, offsets)
                n = Nodes(w, window, k)
                at = n.at[n.judged(*known)[1]]
                row = np.searchsorted(w.first, at, side="right") - 1
                a, b = n.ranges.hash(at, at + window), Ranges(n.hash, SECOND_BASE).hash(at, at + window)
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in (k1[lo + row], k2[lo + row], (at - w.first[row]).astype(np.int32), signed(a), signed(b))], names=["k1", "k2", "at", "a", "b"])

    checked = map_arrow(located, doubtful, "k1 long, k2 long, at int, a long, b long")
    twice = checked.groupBy("a", "b").agg(F.count("*").alias("n")).where("n > 1").select(_anew("a"), _anew("b"))
    verified = checked.join(twice, ["a", "b"]).groupBy("k1", "k2").agg(F.collect_set("at").alias("_found"))
    ready = located.join(verified, (F.col("_k1") == F.col("k1")) & (F.col("_k2") == F.col("k2")), "left").drop("k1", "k2")
    names = [f"_c{i}" for i in range(len(keep))]

    def removed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            col = {c: batch.column(i) for i, c in enumerate(batch.schema.names)}
            for lo, hi, data, offsets in slices(col["_text"]):
                w = Words(data, offsets)
                n = Nodes(w, window, k)
                inside, _ = n.judged(*_known(batch, lo, hi))
                count, found = _lists(col["_found"], lo, hi)
                at = np.concatenate([n.at[inside], np.repeat(w.first[:-1], count) + found.to_numpy(zero_copy_only=False)]).astype(np.int64)
                change = np.zeros(len(w.start) + 1, np.int64)
                np.add.at(change, at, 1)
                np.add.at(change, at + window, -1)
                gone = np.cumsum(change)[:-1] > 0
                sums = np.concatenate([[0], np.cumsum(gone)])
                lost = sums[w.first[1:]] - sums[w.first[:-1]]
                texts = _joined(w, gone) if layout == "words" else _spared(data, offsets, w, gone, lost, col["_text"].slice(lo, hi - lo))
                yield pa.RecordBatch.from_arrays([*[col[c].slice(lo, hi - lo) for c in names], pa.array(w.count), pa.array(lost), texts], names=[*names, "n_words", "n_removed", "kept_text"])

    schema = base.select(*names).schema.add("n_words", "long").add("n_removed", "long").add("kept_text", "string")
    return map_arrow(ready, removed, schema).select(*[F.col(f"_c{i}").alias(c) for i, c in enumerate(keep)], "n_words", "n_removed", "kept_text")


def _strings(data: np.ndarray, ends: np.ndarray) -> pa.Array:
    offsets = np.concatenate([[0], ends]).astype(np.int32)
    return pa.StringArray.from_buffers(len(ends), pa.py_buffer(offsets), pa.py_buffer(np.ascontiguousarray(data)))


def _joined(w: Words, gone: np.ndarray) -> pa.Array:
    """The words that are not gone, joined by single spaces, a string for each row."""
    stay = np.flatnonzero(~gone)
    size = w.end[stay] - w.start[stay] + 1
    row = np.searchsorted(w.first, stay, side="right") - 1
    final = np.append(row[1:] != row[:-1], True)[: len(row)]
    total = int(size.sum())
    source = np.repeat(w.start[stay] - (np.cumsum(size) - size), size) + np.arange(total)
    data = np.append(w.buf, np.uint8(32))[np.minimum(source, len(w.buf))]
    close = np.cumsum(size) - 1
    data[close] = 32
    data = np.delete(data, close[final])
    ends = np.cumsum(np.bincount(row, weights=size - final, minlength=w.rows)).astype(np.int64)
    return _strings(data, ends)


def _spared(data: np.ndarray, offsets: np.ndarray, w: Words, gone: np.ndarray, lost: np.ndarray, texts: pa.Array) -> pa.Array:
    """Texts with the bytes of gone words and of the white space after them left out."""
    from .words import _SPACE

    solid = ~_SPACE[data]
    begin = solid.copy()
    if len(data):
        begin[1:] &= ~solid[:-1]
        edge = offsets[:-1][np.diff(offsets) > 0]
        begin[edge] = solid[edge]
    word = np.cumsum(begin)
    head = np.zeros(len(data), bool)  # white space before the first word of a row belongs to no word of it
    row = np.repeat(np.arange(w.rows), np.diff(offsets))
    if len(data):
        head = word <= w.first[row]
    stay = head | ~np.concatenate([[False], gone])[word]
    sums = np.concatenate([[0], np.cumsum(stay)])
    out = _strings(data[stay], sums[offsets[1:]])
    return pa.compute.if_else(pa.array(lost == 0), texts.cast(pa.string()), out)
