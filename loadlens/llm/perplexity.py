"""Quality rules: plain text statistics, and language-specific bands of n-gram perplexity.

The model is an interpolated modified Kneser-Ney model, one per language, of the characters of a text's words
with one space after each word; histories of ``order`` - 1 characters run on over word ends, so the order of
words counts. It learns from the texts that pass the plain rules. Spark counts their n-grams (counts are summed
in each task first, so what is shuffled follows the number of tasks) and derives continuation counts, discounts
and back-off weights by grouped aggregates. The model is handed out as sorted arrays of hashes with an index of
their leading bits, in shards of a range of hashes of about ``SHARD`` n-grams: the driver holds one shard at a
time, and so does a worker if there are several. This is the only way of scoring, at every size.

A document's perplexity is per character of its words and the spaces after them. The band of a language reaches
``reach`` interquartile ranges (at least ``least_range``) of the log perplexity beyond its quartiles, over
all documents that pass the plain rules; documents outside it are rejected on either side.

Nulls and empty texts have no words: they fail the plain rules and have no perplexity. A null language
is a language of its own. Languages without a text that passes have no band, and none of their texts is kept.
Repeated rows are counted and judged each. Extra columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.broadcast import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .words import _SPACE, Ranges, Words, mix, signed, slices, xxh64
from .work import cut, drop, map_arrow

BEGIN = "\x02"
#: n-grams of a shard of the model (16 bytes each)
SHARD = 4_000_000
#: different n-grams that a counting task holds before it passes them on
HELD = 1_000_000
NONE = ""
_BASE = np.uint64(0x9E3779B97F4A7C15)


# ---- characters and their n-grams -------------------------------------------------------------------


class Characters:
    """The character stream of some rows of a slice: ``order`` - 1 marks, then each word and a space."""

    def __init__(self, w: Words, rows: np.ndarray, order: int):
        words = np.flatnonzero(rows[w.row_of()])
        size = w.end[words] - w.start[words] + 1
        ends = np.cumsum(size)
        total = int(ends[-1]) if len(ends) else 0
        source = np.repeat(w.start[words] - (ends - size), size) + np.arange(total)
        data = np.append(w.buf, np.uint8(32))[np.minimum(source, len(w.buf))]
        data[ends - 1] = 32
        text = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
        of_word = np.diff(np.flatnonzero(text == 32), prepend=-1)
        row = np.repeat(w.row_of()[words], of_word)
        nth = np.cumsum(np.diff(row, prepend=-1) != 0)  # 1 for the first row that has words
        #: place of each character that is predicted, and its row
        self.at, self.row = np.arange(len(text)) + (order - 1) * nth, row
        self.chars = np.full(len(text) + (order - 1) * (int(nth[-1]) if len(nth) else 0), ord(BEGIN), np.uint32)
        self.chars[self.at] = np.where(text == 0, np.uint32(0xFFFD), text)

    def sums(self, k: int, some: np.ndarray | None = None, back: int = 0) -> np.ndarray:
        """For each (or some) of the predicted characters, a polynomial of the k characters up to ``back`` places before it."""
        at = (self.at if some is None else self.at[some]) - back
        out = np.zeros(len(at), np.uint64)
        with np.errstate(over="ignore"):
            for i in range(k - 1, -1, -1):
                out = self.chars[at - i] + _BASE * out
        return out

    def grams(self, at: np.ndarray, order: int) -> np.ndarray:
        """The n-grams that end at these places, as strings."""
        return np.ascontiguousarray(self.chars[at[:, None] + np.arange(1 - order, 1)]).view(f"<U{order}").reshape(-1)


def _salt(lang: str) -> np.uint64:
    return np.uint64(crc32(lang.encode()) + 1)


def _key(sums: np.ndarray, salt: np.ndarray, k: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix(sums + salt * np.uint64(0xD6E8FEB86659FD93) + np.uint64(k))


def keys_of(lang: np.ndarray, gram: np.ndarray) -> np.ndarray:
    """The same keys from languages and n-grams as strings."""
    size = np.array([len(g) for g in gram], np.int64)
    salts = {name: _salt(name) for name in set(lang)}
    salt = np.array([salts[x] for x in lang], np.uint64)
    out = np.zeros(len(gram), np.uint64)
    for k in np.unique(size):
        at = np.flatnonzero(size == k)
        chars = np.frombuffer("".join(gram[at]).encode("utf-32-le"), np.uint32).reshape(len(at), k).astype(np.uint64)
        sums = np.zeros(len(at), np.uint64)
        with np.errstate(over="ignore"):
            for i in range(k):
                sums = chars[:, i] + _BASE * sums
        out[at] = _key(sums, salt[at], int(k))
    return out


# ---- plain rules ------------------------------------------------------------------------------------


def repeated_words(w: Words, width: int = 8) -> np.ndarray:
    """Words of each row that lie in a window of ``width`` words that the row has twice or more."""
    at = w.windows(width)
    if not len(at):
        return np.zeros(w.rows, np.int64)
    h = Ranges(w.hashes()).hash(at, at + width)
    row = np.searchsorted(w.first, at, side="right") - 1
    h = mix(h ^ mix(row.astype(np.uint64) + np.uint64(1)))
    _, back, n = np.unique(h, return_inverse=True, return_counts=True)
    change = np.zeros(len(w.start) + 1, np.int64)
    twice = at[n[back] > 1]
    np.add.at(change, twice, 1)
    np.add.at(change, twice + width, -1)
    sums = np.concatenate([[0], np.cumsum(np.cumsum(change)[:-1] > 0)])
    return sums[w.first[1:]] - sums[w.first[:-1]]


def plain_rules(w: Words, data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """word_chars, n_symbols and n_dup_lines of each row."""
    lead = np.concatenate([[0], np.cumsum((w.buf & 0xC0) != 0x80)])
    chars = np.concatenate([[0], np.cumsum(lead[w.end] - lead[w.start])])
    marks = np.zeros(256, bool)
    marks[[ord(c) for c in "#*$%&|<>"]] = True
    symbols = np.concatenate([[0], np.cumsum(marks[data])])
    per_row = lambda sums, at: sums[at[1:]] - sums[at[:-1]]
    rows = w.rows
    breaks = np.flatnonzero(data == 10)
    row = np.repeat(np.arange(rows), np.diff(offsets))
    start = np.union1d(offsets[:-1][np.diff(offsets) > 0], (breaks + 1)[np.isin(breaks + 1, offsets, invert=True)])
    end = np.append(start[1:], len(data)) if len(start) else start
    end = end - ((end > start) & (data[np.maximum(end - 1, 0)] == 10)) if len(start) else end
    solid = np.concatenate([[0], np.cumsum(~_SPACE[data])])
    full = solid[end] > solid[start] if len(start) else np.zeros(0, bool)
    start, end = start[full], end[full]
    key = mix(xxh64(data, start, end - start, 3) ^ mix(row[start].astype(np.uint64) + np.uint64(1)))
    _, first = np.unique(key, return_index=True)
    dup = np.ones(len(key), bool)
    dup[first] = False
    return [per_row(chars, w.first), per_row(symbols, offsets), np.bincount(row[start], weights=dup, minlength=rows).astype(np.int64)]


def failed(n_words, n_repeat_words, least_words: int):
    """The plain rules' verdict, on arrays or columns."""
    return (n_words < least_words) | (100 * n_repeat_words > 30 * n_words)


# ---- counting -------------------------------------------------------------------------------------


class Tally:
    """Counts of n-grams by their keys, with the language and string of each."""

    def __init__(self, order: int):
        self.order = order
        self.key, self.n, self.gram, self.lang = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, f"<U{order}"), np.zeros(0, object)

    def add(self, c: Characters, key: np.ndarray, names: np.ndarray, code: np.ndarray) -> None:
        """The n-grams of a slice (code: whose names they are)."""
        order = np.argsort(key)
        ordered = key[order]
        begin = np.flatnonzero(np.append(True, ordered[1:] != ordered[:-1]))
        one, n, place = ordered[begin], np.diff(np.append(begin, len(ordered))), order[begin]
        at = np.searchsorted(self.key, one)
        new = np.append(self.key, np.uint64(0))[at] != one
        new |= at == len(self.key)
        self.n[at[~new]] += n[~new]
        if new.any():
            more = one[new], n[new], c.grams(c.at[place[new]], self.order), names[code[place[new]]]
            self.key, self.n, self.gram, self.lang = (np.insert(a, at[new], b) for a, b in zip((self.key, self.n, self.gram, self.lang), more, strict=True))

    def told(self) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(self.lang.tolist(), pa.string()), pa.array(self.gram.tolist(), pa.string()), pa.array(self.n)], names=["lang", "gram", "n"])


def count_grams(docs: DataFrame, text: str, language: str, order: int, least_words: int = 20) -> DataFrame:
    """(lang, gram, n): how often each n-gram of ``order`` characters is in the texts that pass the plain rules."""
    source = docs.select(F.coalesce(F.col(language).cast("string"), F.lit(NONE)).alias("l"), F.col(text).cast("string").alias("t"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tally = Tally(order)
        for batch in batches:
            names, code = np.unique(np.array(batch.column(0).to_pylist(), str), return_inverse=True)
            salts, named = np.array([_salt(x) for x in names], np.uint64), names.astype(object)
            for lo, hi, data, offsets in slices(batch.column(1)):
                w = Words(data, offsets)
                c = Characters(w, ~failed(w.count, repeated_words(w), least_words), order)
                if not len(c.at):
                    continue
                own = code[lo:hi][c.row]
                tally.add(c, _key(c.sums(order), salts[own], order), named, own)
                if len(tally.key) > HELD:
                    yield tally.told()
                    tally = Tally(order)
        if len(tally.key):
            yield tally.told()

    return map_arrow(source, run, "lang string, gram string, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


# ---- the model --------------------------------------------------------------------------------------


def kneser_ney(counts: DataFrame, order: int) -> DataFrame:
    """(lang, gram, logp, backoff): log probability of the last character after those before it, and log
    weight of shorter contexts after this one; either is null where it doesn't apply."""
    levels = {order: counts}
    for k in range(order - 1, 0, -1):
        levels[k] = levels[k + 1].groupBy("lang", F.substring("gram", 2, k).alias("gram")).agg(F.count("*").alias("n"))
    below, out = None, None
    # discounts have a row per language; Spark decides by size how each of these tables is joined
    for k in range(1, order + 1):
        now = levels[k]
        of = now.groupBy("lang").agg(*[F.count_if(F.col("n") == i).cast("double").alias(f"t{i}") for i in (1, 2, 3, 4)], F.count("*").alias("kinds"))
        y = F.when(F.col("t1") > 0, F.col("t1") / (F.col("t1") + 2 * F.col("t2"))).otherwise(0.5)
        spare = lambda i: F.when((F.col(f"t{i}") > 0) & (F.col(f"t{i + 1}") > 0), F.least(F.lit(float(i)), F.greatest(F.lit(0.1 * i), i - (i + 1) * y * F.col(f"t{i + 1}") / F.col(f"t{i}")))).otherwise(0.5 * i)
        discounts = of.select("lang", "kinds", spare(1).alias("d1"), spare(2).alias("d2"), spare(3).alias("d3"))
        with_ctx = now.withColumn("ctx", F.substring("gram", 1, k - 1))
        per_ctx = with_ctx.groupBy("lang", "ctx").agg(F.sum("n").alias("total"), *[F.count_if(F.col("n") == i).alias(f"k{i}") for i in (1, 2)], F.count_if(F.col("n") >= 3).alias("k3"))
        weight = (F.col("d1") * F.col("k1") + F.col("d2") * F.col("k2") + F.col("d3") * F.col("k3")) / F.col("total")
        per_ctx = per_ctx.join(discounts, "lang").select("lang", "ctx", "total", "d1", "d2", "d3", "kinds", weight.alias("gamma"))
        less = F.when(F.col("n") == 1, F.col("d1")).when(F.col("n") == 2, F.col("d2")).otherwise(F.col("d3"))
        own = with_ctx.join(per_ctx, ["lang", "ctx"]).withColumn("suffix", F.substring("gram", 2, k - 1))
        if below is None:
            base = own.withColumn("lower", 1.0 / F.col("kinds"))
        else:
            base = own.join(below.select("lang", F.col("gram").alias("suffix"), F.col("p").alias("lower")), ["lang", "suffix"])
        below = cut(base.select("lang", "gram", (F.greatest(F.lit(0.0), F.col("n") - less) / F.col("total") + F.col("gamma") * F.col("lower")).alias("p")), "kneser-ney")
        rows = below.select("lang", "gram", F.log("p").alias("logp"), F.lit(None).cast("double").alias("backoff"))
        rows = rows.unionByName(per_ctx.select("lang", F.col("ctx").alias("gram"), F.lit(None).cast("double").alias("logp"), F.log("gamma").alias("backoff")))
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("lang", "gram").agg(F.max("logp").alias("logp"), F.max("backoff").alias("backoff"))


class Shard:
    """Sorted hashes of n-grams with log probabilities and back-off weights, and where each run of leading bits begins."""

    def __init__(self, key: np.ndarray, logp: np.ndarray, backoff: np.ndarray, skip: int):
        """skip: leading bits that all keys have in common."""
        sort = np.argsort(key)
        self.key = np.append(key[sort], np.uint64((1 << 64) - 1))
        self.logp, self.backoff = (np.append(x[sort], np.nan).astype(np.float32) for x in (logp, backoff))
        bits = max(int(len(key)).bit_length() - 1, 0)
        self.skip, self.shift = np.uint64(skip), np.uint64(64 - bits if bits else 63)
        lead = ((self.key[:-1] << self.skip) >> self.shift).astype(np.int64)
        self.begin = np.searchsorted(lead, np.arange((1 << bits) + 1)).astype(np.int32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash, that of the closing entry (without numbers) if it isn't there."""
        at = self.begin[np.minimum(((h << self.skip) >> self.shift).astype(np.int64), len(self.begin) - 1)].astype(np.int64)
        on = np.flatnonzero(self.key[at] < h)
        while len(on):
            at[on] += 1
            on = on[self.key[at[on]] < h[on]]
        return np.where(self.key[at] == h, at, len(self.key) - 1)


class Model:
    """The model in shards of ranges of hashes, each a broadcast; floor: log probability of a character that a language hasn't shown."""

    def __init__(self, shards: list[Broadcast], bits: int, order: int, floor: dict[str, float]):
        self.shards, self.bits, self.order, self.floor = shards, bits, order, floor

    def find(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log probability, back-off weight) of each hash, nan where there is none."""
        logp, backoff = np.full(len(h), np.nan), np.full(len(h), np.nan)
        for i, shared in enumerate(self.shards):
            own = np.flatnonzero(h >> np.uint64(64 - self.bits) == i) if self.bits else slice(None)
            if self.bits and not len(own):
                continue
            shard = shared.value
            at = shard.find(h[own])
            logp[own], backoff[own] = shard.logp[at], shard.backoff[at]
            if self.bits and getattr(shared, "_path", None):
                shared.__dict__.pop("_value", None)  # it is read again from the executor's own disk
        return logp, backoff

    def score(self, c: Characters, salt: np.ndarray, floor: np.ndarray) -> np.ndarray:
        """Log probability of each predicted character; salt and floor are those of its language."""
        total = np.zeros(len(c.at))
        left = np.arange(len(c.at))
        for k in range(self.order, 0, -1):
            p, _ = self.find(_key(c.sums(k, left), salt[left], k))
            hit = ~np.isnan(p)
            total[left[hit]] += p[hit]
            left = left[~hit]
            if not len(left):
                return total
            _, gamma = self.find(_key(c.sums(k - 1, left, 1), salt[left], k - 1))
            total[left] += np.where(np.isnan(gamma), 0.0, gamma)
        total[left] += floor[left]
        return total


def hand_out(model: DataFrame, order: int, shard: int = SHARD) -> Model:
    """The table of kneser_ney() as a Model: hashes are made by tasks, and one shard at a time goes through the driver."""
    spark = model.sparkSession

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                lang, gram = (np.array(batch.column(i).to_pylist(), object) for i in (0, 1))
                yield pa.RecordBatch.from_arrays([pa.array(signed(keys_of(lang, gram))), batch.column(2).cast(pa.float32()), batch.column(3).cast(pa.float32())], names=["key", "logp", "backoff"])

    model = cut(model.select("lang", "gram", "logp", "backoff"), "model")
    firsts = model.where(F.length("gram") == 1).groupBy("lang").agg(F.count("*").alias("n")).collect()  # a row per language
    floor = {r["lang"]: -float(np.log(r["n"] + 1)) for r in firsts}
    keyed = cut(map_arrow(model, run, "key long, logp float, backoff float"), "hashes")
    bits = max(int(np.ceil(np.log2(max(keyed.count(), 1) / shard))), 0)
    shards = []
    for i in range(1 << bits):
        rows = (keyed.where(F.shiftrightunsigned("key", 64 - bits) == i) if bits else keyed).toArrow()  # about `shard` rows
        key, logp, backoff = (rows[c].combine_chunks().to_numpy(zero_copy_only=False) for c in ("key", "logp", "backoff"))
        shards.append(spark.sparkContext.broadcast(Shard(key.view(np.uint64), logp, backoff, bits)))
    drop(model)
    drop(keyed)
    return Model(shards, bits, order, floor)


# ---- scoring ----------------------------------------------------------------------------------------

STATS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def measured(docs: DataFrame, model: Model, id_col: str, text: str, language: str) -> DataFrame:
    """id, lang, the statistics, and logp and lm_chars: the log probability of the words' characters, and their number."""
    source = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(language).cast("string"), F.lit(NONE)).alias("lang"), F.col(text).cast("string").alias("_text"))
    schema = source.drop("_text").schema
    for c in STATS:
        schema = schema.add(c, T.LongType())
    schema = schema.add("logp", T.DoubleType()).add("lm_chars", T.LongType())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, code = np.unique(np.array(batch.column(1).to_pylist(), str), return_inverse=True)
            salts, floors = np.array([_salt(x) for x in names], np.uint64), np.array([model.floor.get(x, -10.0) for x in names])
            for lo, hi, data, offsets in slices(batch.column(2)):
                w = Words(data, offsets)
                c = Characters(w, np.ones(hi - lo, bool), model.order)
                own = code[lo:hi][c.row]
                logp = np.bincount(c.row, weights=model.score(c, salts[own], floors[own]), minlength=hi - lo)
                size = np.bincount(c.row, minlength=hi - lo)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), *[pa.array(np.asarray(x, np.int64)) for x in (w.count, *plain_rules(w, data, offsets), repeated_words(w))], pa.array(logp.astype(np.float64)), pa.array(size.astype(np.int64))], names=schema.names)

    return map_arrow(source, run, schema)


def train(docs: DataFrame, text: str = "text", language: str = "lang", order: int = 5, least_words: int = 20, shard: int = SHARD) -> Model:
    """The model of all texts that pass the plain rules."""
    grams = cut(count_grams(docs, text, language, order, least_words), "grams")
    model = hand_out(kneser_ney(grams, order), order, shard)
    drop(grams)
    return model


def judge(docs: DataFrame, id_col: str = "doc_id", text: str = "text", language: str = "lang", order: int = 5, reach: float = 3.0, least_range: float = 0.05, least_words: int = 20, shard: int = SHARD, model: Model | None = None) -> DataFrame:
    """id, the statistics, base_failed, kept, and lang, log_perplexity and the band (lower, upper) behind the verdict."""
    model = model or train(docs, text, language, order, least_words, shard)
    rows = measured(docs, model, id_col, text, language).withColumn("base_failed", failed(F.col("n_words"), F.col("n_repeat_words"), least_words))
    rows = cut(rows.withColumn("log_perplexity", F.when(F.col("lm_chars") > 0, -F.col("logp") / F.col("lm_chars"))), "measured")
    quarters = rows.where(~F.col("base_failed")).groupBy("lang").agg(F.percentile_approx("log_perplexity", [0.25, 0.75], 10000).alias("q"))
    spread = reach * F.greatest(F.lit(least_range), F.col("q")[1] - F.col("q")[0])
    bands = cut(quarters.select("lang", (F.col("q")[0] - spread).alias("lower"), (F.col("q")[1] + spread).alias("upper")), "bands")
    inside = F.coalesce(F.col("log_perplexity").between(F.col("lower"), F.col("upper")), F.lit(False))
    out = rows.join(bands, "lang", "left").withColumn("kept", ~F.col("base_failed") & inside)
    return out.select(F.col("id").alias(id_col), *STATS, "base_failed", "kept", F.nullif("lang", F.lit(NONE)).alias("lang"), "log_perplexity", "lower", "upper")
