"""Near-duplicate vectors by Euclidean p-stable hashing and exact cosine.

Vectors are scaled to length 1, where cosine c is distance sqrt(2 - 2c). A table hashes a vector by
``k`` quantised Gaussian projections floor((a.v + b) / width); k follows the logarithm of the number
of different vectors, so that a bucket holds few strangers, and the number of tables follows from k so
that a pair at the threshold meets with probability ``recall`` or more (nearer pairs more surely).

Equal vectors are one class from the start. To its buckets a class sends its name and 64 signs of
projections of their own, 24 bytes and no vector. In a bucket only classes go on that have a partner
whose signs differ no more than those of a pair at the threshold, which ``MISSED`` of such pairs exceed at
one meeting (a pair that meets in several tables has the same signs in each). The vectors of those
that go on are joined, dealt to their buckets, and cosines are one matrix product in double precision.
A pair counts only in the first table where it meets: the tables are computed anew for pairs found,
from projections whose sums are exact in any order, so no list of pairs or of signatures is made,
shuffled or made distinct. A class gets its number of partners and its component in the bucket.

A bucket with more than ``BLOCK`` classes is split into blocks, and pairs of blocks are separate tasks' work.
Which buckets are that large is told from one class in ``SEEN``, which decides only how work is
dealt: all classes of all buckets are compared. N different vectors in one bucket are sent N / BLOCK times
each, as their partners are counted exactly.

Null vectors and those that are empty, zero or hold null or non-finite components link with nothing:
n_links 0, their own component, kept. Vectors of different lengths are never compared. Repeated ids are
separate rows. Extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .words import mix, signed
from .work import cut, drop

#: classes of a bucket compared at once
BLOCK = 4096

#: rows of a product of blocks at a time
STRIP = 256

#: one class in so many shows which buckets are large
SEEN = 64

#: share of pairs at the threshold whose signs differ too much
MISSED = 1e-4


def collision(width: float, distance: float) -> float:
    """Probability that two vectors at this distance share one quantised projection."""
    r = width / distance
    tail = 0.5 * math.erfc(r / math.sqrt(2))
    return 1 - 2 * tail - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def plan(n: int, threshold: float, width: float, recall: float, strangers: float = 8.0) -> tuple[int, int]:
    """(projections per table, tables) for n different vectors."""
    near, far = collision(width, math.sqrt(2 - 2 * threshold)), collision(width, math.sqrt(2.0))
    k = max(1, math.ceil(math.log(max(n, 2) / strangers) / -math.log(far)))
    return k, max(1, math.ceil(math.log(1 - recall) / math.log1p(-(near**k))))


def most_differing(threshold: float, missed: float = MISSED, bits: int = 64) -> int:
    """Signs of a pair at this cosine that differ at most, but for a share of pairs."""
    p = math.acos(threshold) / math.pi
    left, h = 1.0, -1
    while left > missed:
        h += 1
        left -= math.comb(bits, h) * p**h * (1 - p) ** (bits - h)
    return h


def _unit(v: np.ndarray) -> np.ndarray:
    """Rows scaled to length 1; a row's result depends on no other row."""
    v = v.astype(np.float64)
    v = v / np.abs(v).max(axis=1, keepdims=True)
    return v / np.sqrt(np.cumsum(v * v, axis=1)[:, -1:])


class Tables:
    """Bucket names and signs of unit vectors of one length.

    Vectors and projections are rounded to so few binary places that products and sums of them are exact
    doubles: a vector has the same buckets in whatever batch it stands.
    """

    def __init__(self, length: int, k: int, tables: int, width: float, seed: int):
        rng = np.random.default_rng([seed, length])
        places = (52 - 4 - math.ceil(math.log2(length + 1))) // 2
        self.scale, self.k, self.tables, self.width = 2.0**places, k, tables, width
        self.a = self._rounded(np.clip(rng.standard_normal((length, k * tables)), -8, 8))
        self.b = rng.uniform(0, width, k * tables)
        self.signs = self._rounded(rng.standard_normal((length, 64)))
        self.start = mix(np.arange(tables, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03) + np.uint64(length))

    def _rounded(self, x: np.ndarray) -> np.ndarray:
        return np.rint(x * self.scale) / self.scale

    def buckets(self, unit: np.ndarray) -> np.ndarray:
        cell = np.floor((self._rounded(unit) @ self.a + self.b) / self.width).astype(np.int64).astype(np.uint64).reshape(len(unit), self.tables, self.k)
        h = np.repeat(self.start[None], len(unit), axis=0)
        for i in range(self.k):
            h = mix(h * np.uint64(0x9E3779B97F4A7C15) + cell[:, :, i])
        return h

    def code(self, unit: np.ndarray) -> np.ndarray:
        return np.packbits(unit @ self.signs >= 0, axis=1).view(np.uint64)[:, 0]


def _by_length(column: pa.ListArray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(rows, their unit vectors) for each length of vectors."""
    size = column.value_lengths().to_numpy(zero_copy_only=False)
    for d in np.unique(size):
        rows = np.flatnonzero(size == d)
        yield rows, _unit(column.take(pa.array(rows)).flatten().to_numpy(zero_copy_only=False).reshape(len(rows), d))


def bucket_rows(classes: DataFrame, plan_: tuple, codes: bool = True) -> DataFrame:
    """(bucket, class, code) for every class and table."""
    held: dict[int, Tables] = {}
    names = ["bucket", "class", "code"] if codes else ["bucket"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            name = batch.column(0).to_numpy()
            for rows, unit in _by_length(batch.column(1)):
                d = unit.shape[1]
                if d not in held:
                    held[d] = Tables(d, *plan_)
                t = held[d]
                columns = [signed(t.buckets(unit).reshape(-1))]
                if codes:
                    columns += [np.repeat(name[rows], t.tables), np.repeat(signed(t.code(unit)), t.tables)]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=names)

    return classes.select("class", "vec").mapInArrow(run, ", ".join(f"{n} long" for n in names))


def _groups(batches: Iterator[pa.RecordBatch], keys: list[str], work: Callable) -> Iterator[pa.RecordBatch]:
    """work on tables of whole groups, from batches sorted by keys; a large group is put together once."""
    held: list[pa.Table] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        table = pa.Table.from_batches([batch])
        key = np.stack([table[c].to_numpy() for c in keys], axis=1)
        differ = np.flatnonzero((key != key[-1]).any(axis=1))
        whole = int(differ[-1]) + 1 if len(differ) else 0
        if not whole and held and any(held[-1][c][-1].as_py() != table[c][0].as_py() for c in keys):
            yield work(pa.concat_tables(held).combine_chunks())
            held = []
        if whole:
            yield work(pa.concat_tables([*held, table.slice(0, whole)]).combine_chunks())
            held = []
        held.append(table.slice(whole))
    if held:
        yield work(pa.concat_tables(held).combine_chunks())


KEYS = ["bucket", "i", "j"]


#: groups of at most so many rows are compared together, by distance in the order of rows
SMALL = 64


def _cuts(*keys: np.ndarray) -> np.ndarray:
    key = np.stack(keys, axis=1)
    return np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1, [len(key)]])


def _meeting(code: np.ndarray, cuts: np.ndarray, side: np.ndarray, i: np.ndarray, j: np.ndarray, most: int) -> np.ndarray:
    """Whether a row has another one in its group, or in the group's other block, whose signs differ by at most so many."""
    size = np.diff(cuts)
    keep, stop = np.zeros(len(code), bool), np.repeat(cuts[1:], size)
    plain = (size <= SMALL) & (i[cuts[:-1]] == j[cuts[:-1]])
    at, step = np.flatnonzero(np.repeat(plain, size)), 1
    while len(at := at[at + step < stop[at]]):
        near = at[np.bitwise_count(code[at] ^ code[at + step]) <= most]
        keep[near] = keep[near + step] = True
        step += 1
    for g in np.flatnonzero(~plain):
        rows = np.arange(cuts[g], cuts[g + 1])
        same = i[rows[0]] == j[rows[0]]
        a, b = (rows, rows) if same else (rows[side[rows] == i[rows[0]]], rows[side[rows] == j[rows[0]]])
        for c in range(0, len(a), STRIP):
            part = a[c : c + STRIP]
            near = np.bitwise_count(code[part][:, None] ^ code[b][None]) <= most
            keep[part] |= near.sum(axis=1) > int(same)
            if not same:
                keep[b] |= near.any(axis=0)
    return keep


def near_signs(dealt: DataFrame, most: int) -> DataFrame:
    """Rows (bucket, i, j, side, class) with a partner by signs, from rows with code dealt and sorted by bucket and blocks."""

    def work(table: pa.Table) -> pa.RecordBatch:
        bucket, i, j, side, code = (table[c].to_numpy() for c in (*KEYS, "side", "code"))
        keep = _meeting(code.view(np.uint64), _cuts(bucket, i, j), side, i, j, most)
        names = [*KEYS, "side", "class"]
        return pa.RecordBatch.from_arrays([pa.array(table[c].to_numpy()[keep]) for c in names], names=names)

    return dealt.mapInArrow(lambda batches: _groups(batches, KEYS, work), "bucket long, i int, j int, side int, class long")


class Pairs:
    """Links, and components by least row, of rows whose pairs come in parts; a pair counts only in the first table where it meets."""

    def __init__(self, tables: Tables, vec: np.ndarray, bucket: np.ndarray, size: np.ndarray):
        self.tables, self.vec, self.bucket, self.size = tables, vec, bucket, size
        self.links, self.label = np.zeros(len(vec)), np.arange(len(vec))
        self.at = np.full(len(vec), -1)
        self.names = np.zeros((0, tables.tables), np.uint64)

    def add(self, x: np.ndarray, y: np.ndarray) -> None:
        if not len(x):
            return
        new = np.zeros(len(self.vec), bool)
        new[x] = new[y] = True
        new = np.flatnonzero(new & (self.at < 0))
        self.at[new] = len(self.names) + np.arange(len(new))
        self.names = np.concatenate([self.names, *[self.tables.buckets(self.vec[new[f : f + 1000]]) for f in range(0, len(new), 1000)]])
        first = [(self.names[self.at[x[f : f + 16384]]] == self.names[self.at[y[f : f + 16384]]]).argmax(axis=1) for f in range(0, len(x), 16384)]
        here = self.names[self.at[x], np.concatenate(first)].view(np.int64) == self.bucket[x]
        x, y = x[here], y[here]
        n = len(self.vec)
        self.links += np.bincount(x, weights=self.size[y], minlength=n) + np.bincount(y, weights=self.size[x], minlength=n)
        while True:
            low = np.minimum(self.label[x], self.label[y])
            lower = self.label.copy()
            np.minimum.at(lower, self.label[x], low)
            np.minimum.at(lower, self.label[y], low)
            lower = lower[lower]
            if (lower == self.label).all():
                return
            self.label = lower


def _linked(pairs: Pairs, cuts: np.ndarray, side: np.ndarray, i: np.ndarray, j: np.ndarray, threshold: float) -> None:
    """Add the pairs of all groups: small ones together, larger ones and pairs of blocks in strips."""
    vec, size = pairs.vec, np.diff(cuts)
    stop = np.repeat(cuts[1:], size)
    plain = (size <= SMALL) & (i[cuts[:-1]] == j[cuts[:-1]])
    at, step, found = np.flatnonzero(np.repeat(plain, size)), 1, [np.zeros((2, 0), np.int64)]
    while len(at := at[at + step < stop[at]]):
        near = np.concatenate([at[f : f + 8192][np.einsum("nd,nd->n", vec[at[f : f + 8192]], vec[at[f : f + 8192] + step]) >= threshold] for f in range(0, len(at), 8192)])
        found.append(np.stack([near, near + step]))
        step += 1
    pairs.add(*np.concatenate(found, axis=1))
    for g in np.flatnonzero(~plain):
        rows = np.arange(cuts[g], cuts[g + 1])
        same = i[rows[0]] == j[rows[0]]
        a, b = (rows, rows) if same else (rows[side[rows] == i[rows[0]]], rows[side[rows] == j[rows[0]]])
        for c in range(0, len(a), STRIP):
            x, y = np.nonzero(vec[a[c : c + STRIP]] @ vec[b].T >= threshold)
            x, y = a[c : c + STRIP][x], b[y]
            if same:
                x, y = x[x < y], y[x < y]
            pairs.add(x, y)


def partners(located: DataFrame, plan_: tuple, threshold: float) -> DataFrame:
    """(class, links, other) from rows (bucket, i, j, side, class, size, vec) dealt and sorted by bucket and blocks."""
    held: dict[int, Tables] = {}

    def work(table: pa.Table) -> pa.RecordBatch:
        bucket, i, j, side, classes, size = (table[c].to_numpy() for c in (*KEYS, "side", "class", "size"))
        vec = table["vec"].combine_chunks()
        vec = vec.chunk(0) if isinstance(vec, pa.ChunkedArray) else vec
        out = []
        for rows, unit in _by_length(vec):
            d = unit.shape[1]
            if d not in held:
                held[d] = Tables(d, *plan_)
            pairs = Pairs(held[d], unit, bucket[rows], size[rows])
            _linked(pairs, _cuts(bucket[rows], i[rows], j[rows]), side[rows], i[rows], j[rows], threshold)
            some = np.flatnonzero(pairs.links > 0)
            out.append((classes[rows[some]], pairs.links[some].astype(np.int64), classes[rows[pairs.label[some]]]))
        cols = [np.concatenate([o[c] for o in out]) if out else np.zeros(0, np.int64) for c in range(3)]
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["class", "links", "other"])

    return located.mapInArrow(lambda batches: _groups(batches, KEYS, work), "class long, links long, other long")


def near_vectors(rows: DataFrame, id_col: str = "vec_id", vector: str = "embedding", threshold: float = 0.9, width: float = 2.0, recall: float = 0.97, seed: int = 7) -> DataFrame:
    """id, n_links, component_id and kept for every row."""
    number = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf"))
    v = F.col(vector)
    good = F.coalesce(v.isNotNull() & F.forall(v, number) & F.exists(v, lambda x: x != 0), F.lit(False))
    marked = rows.select(F.col(id_col).alias("id"), F.when(good, v).alias("vec"))
    marked = marked.withColumn("class", F.when(F.col("vec").isNotNull(), F.xxhash64("vec")))
    usable = marked.where(F.col("vec").isNotNull())
    classes = cut(usable.groupBy("class", "vec").agg(F.count("*").alias("size"), F.min("id").alias("least")), "vectors")
    n = classes.count()
    most = most_differing(threshold)
    plan_ = (*plan(n, threshold, width, recall), width, seed)
    seen = bucket_rows(classes.where(F.pmod("class", F.lit(SEEN)) == 0), plan_, codes=False)
    large = seen.groupBy("bucket").agg(F.count("*").alias("n")).where(F.col("n") > max(1, BLOCK // SEEN))
    large = cut(large.select("bucket", F.ceil(F.col("n") * SEEN / BLOCK).cast("int").alias("blocks")), "large")
    keyed = bucket_rows(classes, plan_).join(large, "bucket", "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    keyed = keyed.withColumn("side", F.pmod(F.xxhash64("class"), F.col("blocks")).cast("int"))
    dealt = keyed.withColumn("with", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).withColumns({"i": F.least("side", "with"), "j": F.greatest("side", "with")})
    deal = lambda x: x.repartition(*KEYS).sortWithinPartitions(*KEYS)
    going = cut(near_signs(deal(dealt.select(*KEYS, "side", "class", "code")), most), "going")
    located = going.join(classes.select("class", "size", "vec"), "class").select(*KEYS, "side", "class", "size", "vec")
    found = cut(partners(deal(located), plan_, threshold), "partners")
    drop(going)
    drop(large)
    links = found.groupBy("class").agg(F.sum("links").alias("links"))
    roots = components(found.select(F.col("class").alias("a"), F.col("other").alias("b")))
    named = classes.select("class", "size", "least").join(links, "class", "left").join(roots.withColumnRenamed("node", "class"), "class", "left")
    named = named.withColumn("root", F.coalesce("root", "class"))
    smallest = named.groupBy("root").agg(F.min("least").alias("component_id"))
    named = named.join(smallest, "root").select("class", (F.coalesce("links", F.lit(0)) + F.col("size") - 1).alias("n_links"), "component_id")
    out = marked.select("id", "class").join(named, "class", "left")
    own = F.when(F.col("class").isNull(), F.col("id")).otherwise(F.col("component_id"))
    return out.select(F.col("id").alias(id_col), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), own.alias("component_id"), F.col("id").eqNullSafe(own).alias("kept"))
