"""Toxicity by multiple-instance learning: sentences carry the scores, documents the labels.

A document is toxic if one of its sentences is: its score is the noisy-or of its sentences' logistic
scores, and the sentence weights are trained through it from document labels alone. Features are the
words of a sentence (A-Z lower-cased, outer punctuation off) and the first ``PREFIX`` bytes of longer
ones, so that inflected forms share evidence. Labels come from a bounded sample of
``max_labelled`` documents by hash of the id; on it, Spark counts the documents of each label that a
word is in, and the ``features`` words with the largest likelihood ratio are kept. Scoring is one pass
over all texts without a shuffle. The texts' language, source and id are never inputs.

Null and empty texts are one sentence without words, so they get a score like any other. Repeated rows
are scored alike; a null id is not held out. A document labelled twice counts as toxic if one label says
so. Without labels of both kinds every score is the share of toxic ones. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .words import Words, signed, slices, xxh64
from .work import map_arrow

FOLDS = 5
PREFIX = 6
_END = np.zeros(256, bool)
_END[[ord(c) for c in ".!?"]] = True
_PUNCTUATION = np.zeros(256, bool)
_PUNCTUATION[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def held_out(id_col: str) -> Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


class Sentences:
    """Word hashes of the rows of a slice, and the sentence of each word; a row has at least one sentence."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        w = Words(data, offsets, lower=True)
        self.w = w
        start, end = w.start.copy(), w.end.copy()
        n = len(start)
        if n:
            ends = _END[w.buf[end - 1]]
            for _ in range(8):
                off = np.flatnonzero((end - start > 1) & _PUNCTUATION[w.buf[np.maximum(end - 1, 0)]])
                if not len(off):
                    break
                end[off] -= 1
            for _ in range(8):
                off = np.flatnonzero((end - start > 1) & _PUNCTUATION[w.buf[start]])
                if not len(off):
                    break
                start[off] += 1
        else:
            ends = np.zeros(0, bool)
        self.row = w.row_of()
        longer = np.flatnonzero(end - start > PREFIX)
        self.hash = np.concatenate([xxh64(w.buf, start, end - start, 11), xxh64(w.buf, start[longer], np.full(len(longer), PREFIX), 12)])
        # a sentence begins with its row, after a closing mark, or on a new line
        if n:
            lines = np.concatenate([[0], np.cumsum(data == 10)])
            solid = self._source_starts(data, offsets)
            new = np.ones(n, bool)
            new[1:] = ends[:-1] | (lines[solid[1:]] != lines[solid[:-1]]) | (self.row[1:] != self.row[:-1])
            self.begin = np.flatnonzero(new)
            self.sentence = np.cumsum(new) - 1
            self.source = solid
        else:
            self.begin = self.sentence = self.source = np.zeros(0, np.int64)
        self.row_of_sentence = self.row[self.begin] if n else self.begin
        # of each feature, words first
        self.in_sentence = np.concatenate([self.sentence, self.sentence[longer]])
        self.in_row = np.concatenate([self.row, self.row[longer]])

    @staticmethod
    def _source_starts(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        from .words import _SPACE

        solid = ~_SPACE[data]
        begin = solid.copy()
        begin[1:] &= ~solid[:-1]
        edge = offsets[:-1][np.diff(offsets) > 0]
        begin[edge] = solid[edge]
        return np.flatnonzero(begin)


def _labelled(docs: DataFrame, labels: DataFrame, id_col: str, text: str, label: str, max_labelled: int) -> DataFrame:
    known = labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).groupBy(id_col).agg(F.max(F.col(label).cast("int")).alias("_y"))
    some = known.orderBy(F.xxhash64(id_col), id_col).limit(max_labelled)
    return docs.join(F.broadcast(some), id_col).select(F.col("_y").alias("y"), F.col(text).alias("t"))  # at most max_labelled rows of 16 bytes


def pick_features(labelled: DataFrame, features: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted word hashes, documents of each label)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y = batch.column(0).to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(np.array([0], np.int64)), pa.array(np.array([int((y > 0).sum())], np.int64)), pa.array(np.array([int((y <= 0).sum())], np.int64)), pa.array([True])], names=["w", "a", "b", "total"])
            for lo, _, data, offsets in slices(batch.column(1)):
                s = Sentences(data, offsets)
                order = np.lexsort([s.in_row, s.hash])
                h, r = s.hash[order], s.in_row[order]
                first = np.ones(len(h), bool)
                first[1:] = (h[1:] != h[:-1]) | (r[1:] != r[:-1])
                h, toxic = h[first], y[lo + r[first]] > 0
                words, at = np.unique(h, return_index=True)
                if len(words):
                    yield pa.RecordBatch.from_arrays([pa.array(signed(words)), pa.array(np.add.reduceat(toxic, at, dtype=np.int64)), pa.array(np.add.reduceat(~toxic, at, dtype=np.int64)), pa.array(np.zeros(len(words), bool))], names=["w", "a", "b", "total"])

    counted = map_arrow(labelled, count, "w long, a long, b long, total boolean").groupBy("w", "total").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    counted = counted.persist()
    total = counted.where("total").first()
    toxic, clean = (total["a"], total["b"]) if total else (0, 0)
    if not toxic or not clean:
        counted.unpersist()
        return np.zeros(0, np.uint64), np.array([toxic, clean])
    a, b = F.col("a").cast("double"), F.col("b").cast("double")
    share = (a + b) / float(toxic + clean)
    plus = lambda x, expected: F.when(x > 0, x * F.log(x / expected)).otherwise(0.0)
    ratio = plus(a, toxic * share) + plus(b, clean * share) + plus(toxic - a, toxic * (1 - share)) + plus(clean - b, clean * (1 - share))
    best = counted.where("not total").withColumn("ratio", ratio).orderBy(F.desc("ratio"), "w").limit(features).select("w").collect()
    counted.unpersist()
    return np.sort(np.array([r[0] for r in best], np.int64).view(np.uint64)), np.array([toxic, clean])


def _index(hashes: np.ndarray, vocabulary: np.ndarray) -> np.ndarray:
    """Place of each hash in the sorted vocabulary, -1 if it isn't there."""
    if not len(vocabulary):
        return np.full(len(hashes), -1)
    at = np.minimum(np.searchsorted(vocabulary, hashes), len(vocabulary) - 1)
    return np.where(vocabulary[at] == hashes, at, -1)


def _bags(labelled: DataFrame, vocabulary: np.ndarray) -> tuple[np.ndarray, ...]:
    """Label and plain sentences of each document; document of each other sentence; (sentence, feature) of each word."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            y = batch.column(0).to_numpy()
            for lo, hi, data, offsets in slices(batch.column(1)):
                s = Sentences(data, offsets)
                f = _index(s.hash, vocabulary)
                hit = np.flatnonzero(f >= 0)
                pair = np.unique(s.in_sentence[hit] * np.int64(len(vocabulary) + 1) + f[hit])
                sentence, feature = np.divmod(pair, len(vocabulary) + 1)
                used, local = np.unique(sentence, return_inverse=True)
                rows = s.row_of_sentence[used] if len(used) else used
                plain = np.maximum(np.bincount(s.row_of_sentence, minlength=hi - lo), 1) - np.bincount(rows, minlength=hi - lo)
                yield pa.RecordBatch.from_arrays([pa.array([x], pa.list_(pa.int32())) for x in (y[lo:hi], plain, rows, local, feature)], names=["y", "plain", "rows", "local", "feature"])

    got = map_arrow(labelled, run, "y array<int>, plain array<int>, rows array<int>, local array<int>, feature array<int>").toArrow()
    y, plain, doc, sentence, feature = [], [], [], [], []
    docs = sentences = 0
    for i in range(got.num_rows):
        a, p, r, s, f = (np.array(got[c][i].values.to_numpy(zero_copy_only=False), np.int64) for c in got.column_names)
        y.append(a), plain.append(p), doc.append(r + docs), sentence.append(s + sentences), feature.append(f)
        docs, sentences = docs + len(a), sentences + len(r)
    return tuple(np.concatenate(x) if x else np.zeros(0, np.int64) for x in (y, plain, doc, sentence, feature))


def train(y: np.ndarray, plain: np.ndarray, doc: np.ndarray, sentence: np.ndarray, feature: np.ndarray, size: int, rounds: int = 400, rate: float = 0.1, ridge: float = 1e-6) -> np.ndarray:
    """Weights of the features and, last, the bias, by Adam on the noisy-or log loss."""
    share = min(max(y.mean(), 1e-3), 1 - 1e-3)
    theta = np.zeros(size + 1)
    theta[-1] = np.log(share / max(np.mean(plain + np.bincount(doc, minlength=len(y))), 1.0)) - 1
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    soft = lambda x: np.logaddexp(0, x)
    for t in range(1, rounds + 1):
        score = theta[-1] + np.bincount(sentence, weights=theta[feature], minlength=len(doc))
        clear = plain * soft(theta[-1]) + np.bincount(doc, weights=soft(score), minlength=len(y))
        toxic = -np.expm1(-clear)
        pull = np.where(y > 0, -(1 - toxic) / np.maximum(toxic, 1e-9), 1.0) / len(y)
        by_sentence = pull[doc] / (1 + np.exp(-score))
        grad = np.zeros_like(theta)
        grad[:-1] = np.bincount(feature, weights=by_sentence[sentence], minlength=size) + ridge * theta[:-1]
        grad[-1] = by_sentence.sum() + (pull * plain).sum() / (1 + np.exp(-theta[-1]))
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        theta -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return theta


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text", label: str = "toxic", max_labelled: int = 40_000, features: int = 4096) -> tuple[np.ndarray, np.ndarray]:
    """(sorted word hashes, weights with the bias last)."""
    labelled = _labelled(docs, labels, id_col, text, label, max_labelled)
    vocabulary, (toxic, clean) = pick_features(labelled, features)
    if not len(vocabulary):
        share = (toxic + 0.5) / (toxic + clean + 1)
        return vocabulary, np.array([np.log(share / (1 - share))])
    return vocabulary, train(*_bags(labelled, vocabulary), len(vocabulary))


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray], text: str = "text", keep: tuple[str, ...] = ("doc_id",), threshold: float = 0.5) -> DataFrame:
    """Columns ``keep``, score, and the offending sentences as (byte start, byte length, score), at least threshold each."""
    vocabulary, theta = model
    source = docs.select(*keep, F.col(text).alias("_text"))
    span = T.StructType([T.StructField("start", T.LongType()), T.StructField("length", T.LongType()), T.StructField("score", T.DoubleType())])
    schema = source.drop("_text").schema.add("score", T.DoubleType()).add("sentences", T.ArrayType(span))
    arrow_span = pa.struct([("start", pa.int64()), ("length", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights = np.append(theta[:-1], 0.0)
        for batch in batches:
            scores, lists = [np.zeros(0)], []
            for lo, hi, data, offsets in slices(batch.column(batch.num_columns - 1)):
                s = Sentences(data, offsets)
                f = _index(s.hash, vocabulary)
                hit = np.flatnonzero(f >= 0)
                pair = np.unique(s.in_sentence[hit] * np.int64(len(weights)) + f[hit])
                sentence, feature = np.divmod(pair, len(weights))
                raw = theta[-1] + np.bincount(sentence, weights=weights[feature], minlength=len(s.begin))
                clear = np.bincount(s.row_of_sentence, weights=np.logaddexp(0, raw), minlength=hi - lo)
                clear[np.bincount(s.row_of_sentence, minlength=hi - lo) == 0] = np.logaddexp(0, theta[-1])
                if not len(vocabulary):
                    clear[:] = np.logaddexp(0, theta[-1])
                scores.append(np.clip(-np.expm1(-clear), 0, 1))
                found: list[list] = [[] for _ in range(hi - lo)]
                own = 1 / (1 + np.exp(-raw))
                for i in np.flatnonzero(own >= threshold):
                    row = s.row_of_sentence[i]
                    last = s.begin[i + 1] if i + 1 < len(s.begin) and s.row_of_sentence[i + 1] == row else s.w.first[row + 1]
                    start = s.source[s.begin[i]] - offsets[row]
                    length = s.w.end[last - 1] - s.w.start[last - 1] + s.source[last - 1] - s.source[s.begin[i]]
                    found[row].append({"start": int(start), "length": int(length), "score": float(own[i])})
                lists += found
            yield pa.RecordBatch.from_arrays([*[batch.column(i) for i in range(len(keep))], pa.array(np.concatenate(scores)), pa.array(lists, pa.list_(arrow_span))], names=schema.names)

    return map_arrow(source, run, schema)
