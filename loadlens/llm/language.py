"""Language identification by Bayesian fusion of text, declared markup language, address suffix and host.

The text likelihood is a naive Bayes model of hashed byte trigrams, counted over all texts whose
declared language is known. Declarations count by their primary subtag in lower case (``en-GB`` is
``en``). The model is handed out ``GROUP`` languages at a time, so neither the driver nor a worker holds
more, however many languages there are. The prior of a host comes from grouped aggregates of the text
posteriors of all its pages, smoothed towards its registered domain, and that towards the whole
collection; a row's own posterior is taken out of all three first, so no text counts twice. A declared
language and a country suffix each multiply the odds by how far they are trusted. The table of hosts
has one row per host; the join lets Spark broadcast it only if its written size allows and otherwise
shuffles. Texts are read twice, once for the hosts and once for the result, as keeping the evidence would
mean writing the texts again.

Null and empty texts, and those without letters, give no text evidence and are rejected, as are rows
whose best language has less than ``min_confidence``; of languages that tie, the first by name is named.
Null hosts, addresses and declarations are no evidence. Repeated rows are judged alike. No known language
at all: language is null, all rejected. An empty table gives an empty result. Extra columns are kept,
but for those named as the added ones (language, confidence, letters, rejected), which are replaced.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.broadcast import Broadcast
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .words import slices
from .work import Apart, cut, drop, map_arrow, small_batches

BUCKETS = 1 << 16
#: languages whose likelihoods are held at once, by the driver and by a worker
GROUP = 64
ADDED = ("language", "confidence", "letters", "rejected")

# Country suffixes and the language they speak for.
SUFFIXES = {"at": "de", "de": "de", "ch": "de", "fr": "fr", "be": "fr", "es": "es", "mx": "es", "ar": "es", "co": "es", "cl": "es", "uk": "en", "us": "en", "au": "en", "nz": "en", "ie": "en", "it": "it", "pt": "pt", "br": "pt", "nl": "nl", "pl": "pl", "se": "sv", "jp": "ja", "kr": "ko", "cn": "zh", "ru": "ru"}

# Labels under which a country's registry sells names.
REGISTRIES = ["co", "com", "org", "net", "gov", "govt", "edu", "ac", "or", "ne", "go", "gob", "gouv", "nom", "mil", "sch", "asso"]

_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LOWER[~_LETTER] = 32


def _trigrams(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of the trigram that ends at each byte, and the number of letters of each row; runs of non-letters count once."""
    low = _LOWER[data]
    sums = np.concatenate([[0], np.cumsum(_LETTER[data])])
    b = low.astype(np.uint32)
    code = b.copy()
    code[1:] += b[:-1] << np.uint32(8)
    code[2:] += b[:-2] << np.uint32(16)
    heads = offsets[:-1][np.diff(offsets) > 0]
    code[heads] = b[heads] + np.uint32(0x202000)
    second = heads + 1
    second = second[second < len(code)]
    code[second] = (code[second] & np.uint32(0xFFFF)) + np.uint32(0x200000)
    bucket = ((code * np.uint32(2654435761)) >> np.uint32(16)).astype(np.int64)
    bucket[(code & np.uint32(0xFFFF)) == 0x2020] = BUCKETS
    return bucket, sums[offsets[1:]] - sums[offsets[:-1]]


def label_of(declared: Column) -> Column:
    """Primary subtag of a declared language, null where there is none."""
    return F.nullif(F.regexp_extract(F.lower(F.trim(declared)), r"^([a-z]{2,8})(?:$|[^a-z])", 1), F.lit(""))


class TextModel:
    """Languages by name, and their log likelihoods in broadcasts of ``GROUP`` rows: a column per bucket, the last one 0."""

    def __init__(self, languages: list[str], tables: list[Broadcast]):
        self.languages, self.tables = languages, tables

    def scores(self, column: pa.Array, scale: float) -> tuple[np.ndarray, np.ndarray]:
        """(log likelihood of each row and language, the best one 0; letters of each row)."""
        logs, letters = np.zeros((len(column), len(self.languages))), np.zeros(len(column), np.int64)
        first = 0
        for part in self.tables:
            table = part.value
            for lo, hi, data, offsets in slices(column):
                bucket, letters[lo:hi] = _trigrams(data, offsets)
                some = np.flatnonzero(np.diff(offsets) > 0)
                for i in range(len(table) if len(some) else 0):
                    logs[lo + some, first + i] = np.add.reduceat(table[i][bucket], offsets[:-1][some], dtype=np.float64) * scale
            first += len(table)
            if len(self.tables) > 1 and getattr(part, "_path", None):
                part.__dict__.pop("_value", None)  # it is read again from the executor's own disk
        logs[letters == 0] = 0
        return logs - logs.max(axis=1, keepdims=True, initial=-np.inf) if len(logs) else logs, letters


def train_text_model(docs: DataFrame, text: str = "text", language: str = "lang", smoothing: float = 0.5) -> TextModel:
    """Trigram counts of all texts with a declared language, as log likelihoods."""
    source = docs.select(label_of(F.col(language).cast("string")).alias("l"), F.col(text).cast("string").alias("t")).where(F.col("l").isNotNull())

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, np.ndarray] = {}

        def told() -> Iterator[pa.RecordBatch]:
            for name, n in seen.items():
                at = np.flatnonzero(n)
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(at), pa.string()), pa.array(at.astype(np.int32)), pa.array(n[at])], names=["l", "bucket", "n"])
            seen.clear()

        for batch in batches:
            names, code = np.unique(np.array(batch.column(0).to_pylist(), str), return_inverse=True)
            for lo, hi, data, offsets in slices(batch.column(1)):
                bucket, _ = _trigrams(data, offsets)
                row = np.repeat(code[lo:hi], np.diff(offsets))
                for k in np.unique(code[lo:hi]):
                    add = np.bincount(bucket[row == k], minlength=BUCKETS + 1)[:BUCKETS]
                    seen[names[k]] = seen.get(names[k], 0) + add
                if len(seen) > GROUP:
                    yield from told()
        yield from told()

    counted = cut(map_arrow(source, count, "l string, bucket int, n long").groupBy("l", "bucket").agg(F.sum("n").alias("n")), "trigrams")
    languages = sorted(r["l"] for r in counted.select("l").distinct().collect())  # subtags of at most eight letters
    spark, tables = docs.sparkSession, []
    for lo in range(0, len(languages), GROUP):
        names = languages[lo : lo + GROUP]
        table = np.zeros((len(names), BUCKETS + 1))
        for r in counted.where(F.col("l").isin(names)).groupBy("l").agg(F.collect_list("bucket").alias("at"), F.collect_list("n").alias("n")).toLocalIterator():
            table[names.index(r["l"]), r["at"]] = r["n"]
        total = table.sum(axis=1, keepdims=True)
        table = np.log((table + smoothing) / (total + smoothing * BUCKETS))
        table[:, BUCKETS] = 0
        tables.append(spark.sparkContext.broadcast(table.astype(np.float32)))  # at most GROUP x BUCKETS x 4 bytes
    drop(counted)
    return TextModel(languages, tables)


def text_evidence(docs: DataFrame, model: TextModel, text: str = "text", scale: float = 1 / 3) -> DataFrame:
    """docs with _log (scaled log likelihood per language, best one 0), _p (posterior by the text alone, 0 without letters) and _letters."""
    size = len(model.languages)
    kind = T.StructType([T.StructField("log", T.ArrayType(T.DoubleType())), T.StructField("p", T.ArrayType(T.DoubleType())), T.StructField("letters", T.LongType())])

    @F.arrow_udf(kind)
    def evidence(texts: pa.Array) -> pa.Array:
        logs, letters = model.scores(texts, scale)
        starts = pa.array(np.arange(len(logs) + 1, dtype=np.int32) * size)
        lists = [pa.ListArray.from_arrays(starts, pa.array(x.reshape(-1))) for x in (logs, _posterior(logs, letters))]
        return pa.StructArray.from_arrays([*lists, pa.array(letters)], names=["log", "p", "letters"])

    once = evidence.asNondeterministic()  # else a filter on the result is moved below and reads the texts once more
    return small_batches(docs).withColumn("_e", once(F.col(text).cast("string"))).withColumns({f"_{c}": F.col(f"_e.{c}") for c in ("log", "p", "letters")}).drop("_e")


def _posterior(logs: np.ndarray, letters: np.ndarray) -> np.ndarray:
    e = np.exp(logs) * (letters > 0)[:, None]
    return e / np.maximum(e.sum(axis=1, keepdims=True), 1e-300)


def _softmax(log: Column, size: int) -> Column:
    """Of an array column; what is the same for all places is repeated beforehand, as a lambda would work it out at each."""
    e = F.zip_with(log, F.array_repeat(F.array_max(log), size), lambda x, top: F.exp(x - top))
    total = F.array_repeat(F.aggregate(e, F.lit(0.0), lambda a, b: a + b), size)
    return F.zip_with(e, total, lambda x, t: x / t)


def host_of(url: Column) -> Column:
    return F.nullif(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/@?#]*@)?([^/:?#]+)", 1)), F.lit(""))


def domain_of(host: Column) -> Column:
    """The registered domain of a host name: its last two labels, three under a country's registry; numbers and names without a dot stand for themselves."""
    three = rf"^(?:.*\.)?([^.]+\.(?:{'|'.join(REGISTRIES)})\.[a-z]{{2}})$"
    return F.when(F.rlike(host, F.lit(r"^[0-9.]+$")), host).when(F.rlike(host, F.lit(three)), F.regexp_extract(host, three, 1)).otherwise(F.regexp_replace(host, r"^.*\.([^.]+\.[^.]+)$", "$1"))


def _vector() -> Column:
    """Aggregate of rows (i, x): the x in order of i."""
    return F.transform(F.array_sort(F.collect_list(F.struct("i", "x"))), lambda s: s["x"])


def host_sums(docs: DataFrame, model: TextModel, host: str, text: str, scale: float = 1 / 3) -> DataFrame:
    """A row per host (null ones too) with the sum of its texts' posteriors: _host, _own (per language) and _n.

    Tasks add up the posteriors of a host first, so what moves is a row per host and task.
    """
    size = len(model.languages)
    source = docs.select(F.col(host).alias("h"), F.col(text).cast("string").alias("t"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str | None, np.ndarray] = {}

        def told() -> Iterator[pa.RecordBatch]:
            names = list(held)
            for c in range(0, len(names), 1000):
                own = np.stack([held[x] for x in names[c : c + 1000]])
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(own) + 1, dtype=np.int32) * size), pa.array(own.reshape(-1)))
                yield pa.RecordBatch.from_arrays([pa.array(names[c : c + 1000], pa.string()), lists], names=["h", "p"])
            held.clear()

        for batch in batches:
            logs, letters = model.scores(batch.column(1), scale)
            p = _posterior(logs, letters)
            hosts = batch.column(0).dictionary_encode(null_encoding="encode")
            code = hosts.indices.to_numpy(zero_copy_only=False)
            sums = np.zeros((len(hosts.dictionary), size))
            np.add.at(sums, code, p)
            for name, own in zip(hosts.dictionary.to_pylist(), sums, strict=True):
                held[name] = held.get(name, 0) + own
            if len(held) * size > 1_000_000:
                yield from told()
        yield from told()

    each = map_arrow(source, run, "h string, p array<double>").select("h", F.posexplode("p").alias("i", "x"))
    sums = each.groupBy("h", "i").agg(F.sum("x").alias("x"))
    return sums.groupBy("h").agg(_vector().alias("_own"), F.sum("x").alias("_n")).withColumnRenamed("h", "_host")


def host_table(docs: DataFrame, model: TextModel, host: str, text: str) -> tuple[DataFrame, DataFrame]:
    """(each host with the sums of its own and of its domain's texts, one row with those of all)."""
    size = len(model.languages)
    sums = cut(host_sums(docs, model, host, text).withColumn("_domain", domain_of(F.col("_host"))), "hosts")
    places = sums.select("_domain", F.posexplode("_own").alias("i", "x"))
    domains = places.where("_domain IS NOT NULL").groupBy("_domain", "i").agg(F.sum("x").alias("x")).groupBy("_domain").agg(_vector().alias("_of_domain"), F.sum("x").alias("_n_domain"))
    every = places.groupBy("i").agg(F.sum("x").alias("x")).agg(_vector().alias("all"), F.sum("x").alias("_n_all"))  # a number per language
    none = F.array_repeat(F.lit(0.0), size)
    every = every.select(F.when(F.size("all") == size, F.col("all")).otherwise(none).alias("_of_all"), F.coalesce("_n_all", F.lit(0.0)).alias("_n_all"))
    return cut(sums.where(F.col("_host").isNotNull()).join(domains, "_domain").drop("_domain"), "host-priors"), cut(every, "all-hosts")


def _prior(size: int, strength: float) -> Column:
    """Log prior of a row's host, domain and the whole without the row itself; the same for all languages where there is no host."""
    one = F.when(F.col("_letters") > 0, 1.0).otherwise(0.0)
    left = lambda c, i: F.greatest(F.get(c, i) - F.get("_p", i), F.lit(0.0))
    rest = lambda c: F.greatest(F.col(c) - one, F.lit(0.0))
    whole = lambda i: (left("_of_all", i) + 1) / (rest("_n_all") + size)
    domain = lambda i: (left("_of_domain", i) + strength * whole(i)) / (rest("_n_domain") + strength)
    own = lambda i: (left("_own", i) + strength * domain(i)) / (rest("_n") + strength)
    found = F.transform(F.sequence(F.lit(0), F.lit(size - 1)), lambda i: F.log(own(i)))
    return F.when(F.col("_own").isNotNull(), found).otherwise(F.array_repeat(F.lit(-math.log(size)), size))


def suffix_language(url: Column) -> Column:
    """The language that the country suffix of an address speaks for, or null."""
    suffix = F.regexp_extract(host_of(url), r"\.([a-z]+)$", 1)
    return F.element_at(F.create_map(*[F.lit(x) for pair in SUFFIXES.items() for x in pair]), F.when(suffix.isin(list(SUFFIXES)), suffix))


def identify(docs: DataFrame, text: str = "text", declared: str | None = "lang", url: str | None = None, host: str | None = "source", model: TextModel | None = None, declared_trust: float = 0.9, suffix_trust: float = 0.7, min_confidence: float = 0.5, strength: float = 20.0) -> DataFrame:
    """docs with language, confidence, letters and rejected."""
    back = Apart(docs)
    text, declared, url, host = (back.get(c) if c else None for c in (text, declared, url, host))
    source = back.frame
    model = model or (train_text_model(source, text, declared) if declared else TextModel([], []))
    languages = model.languages
    if not languages:
        empty = source.withColumns({"language": F.lit(None).cast("string"), "confidence": F.lit(0.0), "letters": F.lit(0).cast("long"), "rejected": F.lit(True)})
        return back.named(empty, ADDED)
    size = len(languages)
    source = source.withColumn("_host", F.lower(F.col(host).cast("string")) if host else (host_of(F.col(url)) if url else F.lit(None).cast("string")))
    hosts, every = host_table(source, model, "_host", text)
    scored = text_evidence(source, model, text)
    fused = scored.join(hosts, "_host", "left").crossJoin(F.broadcast(every))  # one row
    log = F.zip_with(F.col("_log"), _prior(size, strength), lambda a, b: a + b)
    names = F.array(*[F.lit(x) for x in languages])

    def vote(said: Column, trust: float) -> Column:
        """Log odds for the language said, none where it is not among the model's."""
        by_name = F.zip_with(names, F.array_repeat(said, size), lambda x, s: F.when(s == x, math.log(trust)).otherwise(math.log((1 - trust) / max(size - 1, 1))))
        return F.when(F.array_contains(names, said), by_name).otherwise(F.array_repeat(F.lit(0.0), size))

    for said, trust in ((label_of(F.col(declared).cast("string")) if declared else None, declared_trust), (suffix_language(F.col(url)) if url else None, suffix_trust)):
        if said is not None:
            log = F.zip_with(log, vote(said, trust), lambda a, b: a + b)
    out = fused.withColumn("_fused", log).withColumn("_post", _softmax(F.col("_fused"), size)).withColumn("confidence", F.array_max("_post"))
    out = out.withColumn("language", F.element_at(names, F.array_position("_post", F.col("confidence")).cast("int"))).withColumn("letters", F.col("_letters"))
    out = out.withColumn("rejected", (F.col("letters") == 0) | (F.col("confidence") < min_confidence))
    return back.named(out, ADDED)
