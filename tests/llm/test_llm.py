"""The training-data operators against brute force, round trips, and edge cases."""

import collections
import hashlib
import base64
import math
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from loadlens.llm import components, debruijn, embedding, language, licences, mixing, neardup, packing, perplexity, queries, simhash, toxicity, warc
from loadlens.llm.tokens import encoded
from loadlens.llm.words import Words, slices, xxh64

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_frame(spark, texts, lang="en", source="s", extra=False):
    rows = [(i, t, lang, source, len(t or "")) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS)
    return df.withColumns({"fp": F.lit("clash"), "size": F.lit("x")}) if extra else df


def odd_rows(spark):
    """Nulls in every column, empty and long texts, repeated rows."""
    rows = [(0, None, None, None, None), (1, "", "en", "a", 0), (2, "one two three", "en", "a", 13), (2, "one two three", "en", "a", 13), (None, "one two three four", None, "b", 18), (None, None, "fr", None, 0), (3, "word " * 30000, "en", "a", 150000), (4, "\n\t ", "en", "b", 3), (5, "Ünï çödé 日本 😀 text", "de", "c", 5)]
    return spark.createDataFrame(rows, DOCS)


def random_docs(seed, n=60):
    draw = random.Random(seed)
    voc = [f"w{i}" for i in range(60)]
    pool = [[draw.choice(voc) for _ in range(draw.randint(5, 90))] for _ in range(8)]
    texts = [None, "", "  ", "a"]
    for _ in range(n):
        words = []
        for _ in range(draw.randint(1, 4)):
            words += draw.choice(pool) if draw.random() < 0.5 else [draw.choice(voc) for _ in range(draw.randint(1, 60))]
        texts.append(draw.choice(["", " ", "\n"]) + draw.choice([" ", "\n", "  "]).join(words))
    return texts + texts[10:14] + ["be " * 120]


# ---- kernels ----------------------------------------------------------------------------------------


def test_xxh64_equals_the_library():
    draw = np.random.default_rng(0)
    parts = [draw.integers(0, 256, n, dtype=np.uint8).tobytes() for n in range(140)]
    size = np.array([len(p) for p in parts])
    got = xxh64(np.frombuffer(b"".join(parts), np.uint8), np.cumsum(size) - size, size, 42)
    assert [int(x) for x in got] == [xxhash.xxh64_intdigest(p, seed=42) for p in parts]


def test_words_over_slices():
    texts = ["a b", None, "", " x  y\tz ", "é\nü"] * 5
    for limit in (1, 7, 1000):
        got = []
        for _, _, data, offsets in slices(pa.array(texts), limit):
            w = Words(data, offsets)
            for i in range(w.rows):
                got.append([bytes(w.buf[w.start[j] : w.end[j]]).decode() for j in range(w.first[i], w.first[i + 1])])
        assert got == [WORD.findall(t or "") for t in texts]


def test_components(spark):
    draw = random.Random(2)
    edges = [(i, i + 1) for i in range(200, 260)] + [(500, i) for i in range(501, 600)] + [(draw.randint(0, 99), draw.randint(0, 99)) for _ in range(60)] + [(7, 7), (None, 3)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
    want = {x: find(x) for x in root}
    got = {r["node"]: r["root"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == want
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0


# ---- 7 ----------------------------------------------------------------------------------------------


def fingerprint(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([" ".join(words)] if words else [])
    h = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_simhash(spark, monkeypatch):
    df = spark.read.parquet(f"{SF}/documents.parquet").unionByName(odd_rows(spark))
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    fp = [fingerprint(t) for _, t in rows]
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if bin(fp[i] ^ fp[j]).count("1") <= 2:
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    want = collections.Counter((d, f, least.get(find(i))) for i, ((d, _), f) in enumerate(zip(rows, fp, strict=True)))
    got = collections.Counter((r["doc_id"], r["fp"] % (1 << 64), r["component_id"]) for r in simhash.simhash_dedup(df.withColumn("fp", F.lit(1))).collect())
    assert got == want
    assert simhash.simhash_dedup(df.limit(0)).count() == 0


def test_dense_fingerprints_use_masked_keys(spark):
    draw = random.Random(4)
    fps = {0} | {1 << i | 1 << j for i in range(12) for j in range(12)} | {draw.getrandbits(62) for _ in range(50)}
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    for paired in (3, 5000):
        links = components.components(simhash.near_links(df, 2, paired))
        near = {r["node"] for r in links.collect() if r["root"] == 0}
        assert near == {f for f in fps if f < 1 << 12}


def shingles(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(words[i : i + 5]) for i in range(max(len(words) - 4, 1))}


def test_near_copies(spark):
    """Edited copies at 0.8 or more go, texts that share half of their words' runs or less stay."""
    draw = random.Random(9)
    voc = [f"v{i}" for i in range(4000)]
    rows, groups = [], []
    for g in range(60):
        words = [draw.choice(voc) for _ in range(draw.randint(120, 500))]
        groups.append(words)
        for c in range(4):
            copy = list(words)
            for _ in range(round(len(copy) * 0.005 * c)):
                copy[draw.randrange(len(copy))] = draw.choice(voc)
            rows.append((g * 10 + c, " ".join(copy)))
    for g in range(60):
        half = groups[g][: len(groups[g]) // 2] + [draw.choice(voc) for _ in range(len(groups[g]))]
        rows.append((5000 + g, " ".join(half)))
    df = spark.createDataFrame([(d, t, "en", "s", len(t)) for d, t in rows], DOCS)
    kept = {r["doc_id"] for r in neardup.keep_one(df).collect()}
    by = dict(rows)
    for g in range(60):
        assert g * 10 in kept and 5000 + g in kept
    near = [g * 10 + c for g in range(60) for c in (1, 2, 3) if len(shingles(by[g * 10]) & shingles(by[g * 10 + c])) >= 0.8 * len(shingles(by[g * 10]) | shingles(by[g * 10 + c]))]
    assert len(near) > 150 and sum(d in kept for d in near) <= 0.02 * len(near)
    odd = odd_rows(spark)
    got = neardup.keep_one(odd)
    assert got.columns == odd.columns and sorted(str(r["doc_id"]) for r in got.collect()) == ["0", "2", "3", "5", "None"]
    assert neardup.keep_one(odd.limit(0)).count() == 0


def similarity(a, b):
    return len(shingles(a) & shingles(b)) / len(shingles(a) | shingles(b))


def kept_copies(spark, pairs):
    """(pairs of similarity 0.8 or more, how many of their copies stay)."""
    rows = [(2 * i + k, t, "en", "s", len(t)) for i, p in enumerate(pairs) for k, t in enumerate(p)]
    kept = {r["doc_id"] for r in neardup.keep_one(spark.createDataFrame(rows, DOCS)).collect()}
    near = [i for i, p in enumerate(pairs) if similarity(*p) >= 0.8]
    assert all(2 * i in kept for i in range(len(pairs)))
    return len(near), sum(2 * i + 1 in kept for i in near)


def test_copies_with_repeated_lines(spark):
    """How often a line is repeated does not matter, as similarity is that of sets of shingles."""
    draw = random.Random(21)
    pairs = []
    for times in (5, 10, 15, 40):
        for _ in range(15):
            words = [f"v{draw.randrange(4000)}" for _ in range(draw.randint(300, 900))]
            line = " ".join(words[-40:])
            pairs.append((" ".join(words), " ".join(words) + f"\n{line}" * times))
    near, stay = kept_copies(spark, pairs)
    assert near == len(pairs) and stay <= 0.02 * near


@pytest.mark.parametrize(("size", "groups"), [(30, 60), (400, 60), (6000, 10)])
def test_copies_by_any_edit(spark, size, groups):
    """Appended, cut, inserted and mistyped copies at 0.8 or more go, short and long."""
    draw = random.Random(size)
    word = lambda: f"v{draw.randrange(400 if draw.random() < 0.5 else 20000)}"
    pairs = []
    for _ in range(groups):
        words = [word() for _ in range(size)]
        more, i = [word() for _ in range(round(size * draw.uniform(0.05, 0.2)))], draw.randrange(size)
        wrong = list(words)
        for k in range(max(1, round(size * 0.015))):
            wrong[draw.randrange(size)] += f"q{draw.randrange(10**6)}"
        copies = (words + more, words[: round(size * draw.uniform(0.85, 0.95))], words[:i] + more + words[i:], wrong)
        pairs += [(" ".join(words), " ".join(c)) for c in [copies[len(pairs) % 4]]]
    near, stay = kept_copies(spark, pairs)
    assert near >= 0.5 * len(pairs) and stay <= 0.04 * near


def test_large_blocks_are_split_exactly(spark, monkeypatch):
    monkeypatch.setattr(neardup, "PART", 7)
    draw = random.Random(10)
    words = [f"v{draw.randrange(3000)}" for _ in range(400)]
    rows = []
    for i in range(60):
        copy = list(words)
        copy[draw.randrange(400)] = f"x{i}"
        rows.append((i, " ".join(copy), "en", "s", 1))
    assert [r["doc_id"] for r in neardup.keep_one(spark.createDataFrame(rows, DOCS)).collect()] == [0]


# ---- 6 ----------------------------------------------------------------------------------------------


def without_repeats(rows, size):
    words = [WORD.findall(t or "") for _, t in rows]
    seen = collections.Counter(tuple(w[i : i + size]) for w in words for i in range(len(w) - size + 1))
    out = []
    for (d, _), w in zip(rows, words, strict=True):
        gone = set()
        for i in range(len(w) - size + 1):
            if seen[tuple(w[i : i + size])] > 1:
                gone |= set(range(i, i + size))
        out.append((d, len(w), len(gone), " ".join(x for i, x in enumerate(w) if i not in gone)))
    return collections.Counter(out)


@pytest.mark.parametrize(("size", "k"), [(35, 12), (6, 3), (5, 2)])
def test_substring_dedup(spark, size, k):
    df = docs_frame(spark, random_docs(size)).unionByName(odd_rows(spark)).repartition(5)
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    got = collections.Counter(tuple(r) for r in debruijn.remove_repeats(df, window=size, k=k).collect())
    assert got == without_repeats(rows, size)
    spared = debruijn.remove_repeats(df, window=size, k=k, layout="original")
    assert collections.Counter((r[0], r[1], r[2], " ".join(WORD.findall(r[3] or ""))) for r in spared.collect()) == got
    assert all((r["doc_id"], r["kept_text"]) in set(rows) for r in spared.where("n_removed = 0").collect())
    assert debruijn.remove_repeats(df.limit(0), window=size, k=k).count() == 0


def test_substring_ids_of_any_type(spark):
    df = docs_frame(spark, random_docs(5)).withColumn("doc_id", F.concat(F.lit("id-"), "doc_id")).unionByName(docs_frame(spark, ["a b c d e f g", None]).withColumn("doc_id", F.lit(None).cast("string")))
    rows = [(r["doc_id"], r["text"]) for r in df.collect()]
    assert collections.Counter(tuple(r) for r in debruijn.remove_repeats(df, window=5, k=2).collect()) == without_repeats(rows, 5)


def test_substring_query(spark):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    want = {(d, n, m, hashlib.sha256(t.encode()).hexdigest()) for d, n, m, t in without_repeats(rows, 35)}
    assert {tuple(r) for r in queries.op6_substring_dedup(spark, SF).collect()} == want


# ---- 9 ----------------------------------------------------------------------------------------------


def test_ids_equal_the_tokenizer():
    from loadlens import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tokenizer = Tokenizer.from_file(path)
    draw = random.Random(1)
    alphabet = ["'", "s", "re", "ll", " ", "  ", "\n", "\t", "a", "é", "1", "²", "!", "?", " ", "　", "日", "😀", "ve", "'t", "''", "<|endoftext|>", "x́", "​", "d", "m", "\x1c", "\x85"]
    texts = ["".join(draw.choice(alphabet) for _ in range(draw.randint(0, 25))) for _ in range(1500)] + [None, "", "x" * 5000]
    got = []
    for lo, hi, ids, ends in encoded(pa.array(texts), path, 2):
        got += [ids[ends[i] : ends[i + 1]].tolist() for i in range(hi - lo)]
    assert got == [tokenizer.encode(t or "", add_special_tokens=False).ids + [2] for t in texts]


def test_best_fit_plan_fills_sequences():
    draw = random.Random(3)
    counts = {n: draw.randint(1, 40) for n in range(1, 129)}
    used = collections.defaultdict(list)
    ranks = collections.defaultdict(set)
    for length, a, b, first, each, offset in packing.best_fit_plan(counts, 128):
        for rank in range(a, b):
            assert rank not in ranks[length]
            ranks[length].add(rank)
            j = rank - a
            used[first + j // each].append((offset + j % each * length, length))
    assert {n: len(r) for n, r in ranks.items()} == counts
    for spans in used.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 128
    assert len(used) <= 1.02 * sum(n * c for n, c in counts.items()) / 128 + 1


def test_packing(spark):
    from loadlens import _tokenizer_assets

    df = spark.read.parquet(f"{SF}/documents.parquet").unionByName(odd_rows(spark))
    out = packing.pack(df, _tokenizer_assets.path("byte_bpe_50k.json"), 256, with_ids=True).collect()
    place = collections.defaultdict(list)
    for r in out:
        assert r["length"] == len(r["ids"]) <= 256 and r["ids_crc32"] == zlib.crc32(np.array(r["ids"], "<u4").tobytes())
        place[r["sequence_id"]].append((r["offset"], r["length"]))
    for spans in place.values():
        spans.sort()
        assert spans[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(spans, spans[1:])) and sum(spans[-1]) <= 256
    by_doc = collections.defaultdict(list)
    for r in out:
        by_doc[r["doc_id"]].append((r["piece"], r["start"], r["length"]))
    for pieces in by_doc.values():
        assert all(n == 256 for p, _, n in pieces if p > 0)
    assert len(place) <= 1.05 * sum(r["length"] for r in out) / 256 + 1
    assert packing.pack(df.limit(0), _tokenizer_assets.path("byte_bpe_50k.json")).count() == 0


# ---- 1 ----------------------------------------------------------------------------------------------


def test_mixing(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet").unionByName(odd_rows(spark)).withColumn("extra", F.lit(1))
    out = mixing.mix(df)
    rows = out.collect()
    assert len(rows) == df.count() and {"taken", "copies", "extra"} <= set(out.columns)
    by = collections.defaultdict(lambda: [0, 0, 0, 0])
    for r in rows:
        assert r["size"] == len(WORD.findall(r["text"] or "")) and r["taken"] == r["copies"] * r["size"] <= 2 * r["size"]
        s = by[r["source"]]
        s[0] += r["size"]
        s[1] = r["target"]
        s[2] += r["taken"]
        s[3] = max(s[3], r["size"])
    assert sum(s[1] for s in by.values()) == pytest.approx(1.5 * sum(s[0] for s in by.values()))
    assert all(s[1] <= 2 * s[0] + 1e-6 and abs(s[2] - s[1]) <= s[3] / 2 + 1 for k, s in by.items() if k not in ("a",))
    again = sorted((str(r["doc_id"]), r["taken"]) for r in mixing.mix(df.repartition(7)).collect())
    assert again == sorted((str(r["doc_id"]), r["taken"]) for r in rows)
    assert mixing.mix(df.limit(0)).count() == 0


def test_mixing_columns_that_clash(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    names = ["weight", "w", "e", "z", "rate", "size", "target", "taken", "copies", "_u", "bin", "last", "edge_bin", "n.m", "_source"]
    odd = df.withColumns({c: F.lit("mine") for c in names})
    out = mixing.mix(odd)
    assert sorted(out.columns) == sorted([*odd.columns, "source_size"])
    key = lambda rows: sorted((r["doc_id"], r["size"], r["target"], r["taken"]) for r in rows)
    assert key(out.collect()) == key(mixing.mix(df).collect())
    assert out.where("weight = 'mine' AND z = 'mine' AND `n.m` = 'mine'").count() == df.count()


def test_mixing_by_weight(spark):
    texts = ["word " * (5 + i % 20) for i in range(400)]
    df = docs_frame(spark, texts).withColumn("quality", F.when(F.col("doc_id") % 10 == 0, 9.0).otherwise(1.0)).drop("n_chars")
    rows = mixing.mix(df.unionByName(df.withColumn("source", F.lit("t"))), budget=0.8, weight="quality").collect()
    good = [r["copies"] for r in rows if r["quality"] > 1]
    rest = [r["copies"] for r in rows if r["quality"] == 1]
    assert np.mean(good) > 1.9 and np.mean(rest) < 1.0
    for s in "st":
        own = [r for r in rows if r["source"] == s]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= 30


@pytest.mark.parametrize("name", sorted(queries.SQL))
def test_queries_equal_sql(spark, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.sql(f"create view {t} as select * from '{SF}/{t}.parquet'")
    want = con.sql(queries.SQL[name])
    got = queries.QUERIES[name](spark, SF)
    assert sorted(want.columns) == sorted(got.columns)
    assert collections.Counter(tuple(r) for r in got.select(*want.columns).collect()) == collections.Counter(want.fetchall())


def test_mixing_by_quality_takes_good_documents_more_often(spark):
    rows = queries.source_mixing_by_quality(spark, "/root/testdata/sf0.01").collect()
    good, rest = ([r["copies"] for r in rows if (r["odds"] > 1) == x] for x in (True, False))
    assert np.mean(good) > 2 * np.mean(rest) and max(r["taken"] - 2 * r["size"] for r in rows) <= 0


# ---- 8 ----------------------------------------------------------------------------------------------


def test_language_of_documents(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    got = language.identify(df, declared="lang", host="source").collect()
    assert np.mean([r["language"] == r["lang"] for r in got]) > 0.99 and not any(r["rejected"] for r in got if WORD.search(r["text"] or ""))
    model = language.train_text_model(df)
    blind = language.identify(df, declared=None, host=None, model=model).collect()
    assert np.mean([r["language"] == r["lang"] for r in blind if len(r["text"]) > 100]) > 0.97


def test_language_evidence_and_edges(spark):
    model = language.TextModel(["de", "fr"], [spark.sparkContext.broadcast(np.zeros((2, language.BUCKETS + 1), np.float32))])
    rows = [(1, "https://x.example.fr/a", "abc"), (2, "https://x.example.de/", "abc"), (3, None, "abc"), (4, "https://y.example.fr", None), (5, "nonsense", "12 34")]
    df = spark.createDataFrame(rows, "doc_id long, url string, text string")
    got = {r["doc_id"]: r for r in language.identify(df, declared=None, url="url", host=None, model=model).collect()}
    assert got[1]["language"] == "fr" and got[2]["language"] == "de" and got[4]["rejected"] and got[5]["rejected"]
    odd = language.identify(odd_rows(spark), declared="lang", host="source").collect()
    assert len(odd) == 9 and all(r["rejected"] for r in odd if not re.search(r"[^\W\d]", r["text"] or ""))
    assert language.identify(odd_rows(spark).limit(0), declared="lang", host="source").count() == 0
    names = {"a.b.example.com": "example.com", "shop.example.co.uk": "example.co.uk", "example.co.uk": "example.co.uk", "localhost": "localhost", "10.0.0.1": "10.0.0.1", "x.com.br": "x.com.br", "news.example.fr": "example.fr"}
    got = spark.createDataFrame([(n,) for n in names], "n string").select("n", language.domain_of(F.col("n")).alias("d")).collect()
    assert {r["n"]: r["d"] for r in got} == names


def test_language_of_rows_whose_language_is_hidden(spark):
    """A fifth of the rows declare nothing, in training and in the result."""
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").withColumn("said", F.when(F.xxhash64("doc_id") % 5 != 0, F.col("lang")))
    got = language.identify(df, declared="said", host="source").where("said IS NULL AND n_chars > 40").collect()
    assert len(got) > 100 and np.mean([r["language"] == r["lang"] for r in got]) > 0.98
    alone = language.identify(df, declared=None, host=None, model=language.train_text_model(df, language="said")).where("said IS NULL AND n_chars > 100").collect()
    assert np.mean([r["language"] == r["lang"] for r in alone]) > 0.97


def test_language_columns_labels_and_many_languages(spark, monkeypatch):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    odd = df.withColumns({"letters": F.lit("mine"), "language": F.lit("mine"), "_host": F.lit("mine"), "_p": F.lit(1), "n.m": F.lit(2)})
    out = language.identify(odd)
    assert sorted(out.columns) == sorted([*odd.columns, "confidence", "rejected"])
    want = {r["doc_id"]: (r["language"], r["letters"]) for r in language.identify(df).collect()}
    assert {r["doc_id"]: (r["language"], r["letters"]) for r in out.collect()} == want
    named = df.withColumn("lang", F.concat(F.upper("lang"), F.lit("-XX")))
    assert {r["doc_id"]: (r["language"], r["letters"]) for r in language.identify(named).collect()} == want
    label = F.concat(F.lit("q"), *[F.chr(97 + F.floor((F.col("doc_id") % 1000) / 26**i) % 26) for i in range(3)])
    many = df.unionByName(spark.range(2000).select((F.col("id") + 10**6).alias("doc_id"), F.lit("abc def").alias("text"), F.lit("").alias("lang"), F.lit("s").alias("source"), F.lit(7).cast("long").alias("n_chars")).withColumn("lang", label))
    model = language.train_text_model(many)
    assert len(model.languages) == 1004 and len(model.tables) == -(-1004 // language.GROUP)
    got = language.identify(many, model=model).where("doc_id < 1000000 AND n_chars > 100").collect()
    assert np.mean([r["language"] == r["lang"] for r in got]) > 0.97
    monkeypatch.setattr(language, "GROUP", 3)
    assert {r["doc_id"]: (r["language"], r["letters"]) for r in language.identify(df).collect()} == want


def test_host_prior_leaves_the_row_out(spark):
    """A page alone on its host has the prior of the rest of the collection, not its own text's."""
    model = language.TextModel(["de", "fr"], [spark.sparkContext.broadcast(np.zeros((2, language.BUCKETS + 1), np.float32))])
    rows = [(1, "a.example", "abc"), (2, "b.example", "abc"), (3, "b.example", "abc")]
    source = spark.createDataFrame(rows, "doc_id long, host string, text string")
    got = {r["doc_id"]: r["confidence"] for r in language.identify(source, declared=None, host="host", model=model).collect()}
    assert all(c == pytest.approx(0.5) for c in got.values())


# ---- 2 ----------------------------------------------------------------------------------------------


def test_near_vectors(spark):
    draw = np.random.default_rng(5)
    base = draw.standard_normal((60, 32))
    vectors = [list(map(float, b + e * draw.standard_normal(32))) for b in base for e in (0, 0.05, 0.1, 0.25, 0.45)]
    rows = [(i, v) for i, v in enumerate(vectors)] + [(900 + i, vectors[3]) for i in range(5)] + [(910, [x * 3 for x in vectors[3]])]
    rows += [(950, None), (951, []), (952, [0.0] * 32), (953, [float("nan")] + [1.0] * 31), (954, [None] + [1.0] * 31), (955, [float("inf")] * 32), (956, [1.0, 2.0]), (957, [2.0, 4.0]), (None, vectors[9])]
    got = {r["vec_id"]: r for r in embedding.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), recall=0.99).collect()}
    good = [(i, np.array(v, float)) for i, v in rows if v and None not in v and np.isfinite(v).all() and np.any(v)]
    found = total = 0
    for i, v in good:
        near = [j for j, u in good if len(u) == len(v) and u @ v >= 0.9 * np.linalg.norm(u) * np.linalg.norm(v)]
        total += len(near) - 1
        found += got[i]["n_links"]
        assert got[i]["n_links"] <= len(near) - 1
    assert found >= 0.95 * total
    assert got[900]["component_id"] <= 3 and not got[900]["kept"] and got[910]["component_id"] == got[900]["component_id"]
    assert all(got[i]["n_links"] == 0 and got[i]["component_id"] == i and got[i]["kept"] for i in range(950, 956))
    assert got[957]["component_id"] == 956 and got[None]["component_id"] == got[9]["component_id"]
    assert embedding.near_vectors(spark.createDataFrame([], "vec_id long, embedding array<double>")).count() == 0


def test_large_buckets_are_split_exactly(spark, monkeypatch):
    monkeypatch.setattr(embedding, "BLOCK", 16)
    draw = np.random.default_rng(6)
    centre = draw.standard_normal(16)
    rows = [(i, list(map(float, centre + 0.1 * draw.standard_normal(16)))) for i in range(200)]
    v = np.array([r[1] for r in rows])
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    want = (v @ v.T >= 0.9).sum(axis=1) - 1
    got = embedding.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), recall=0.999).orderBy("vec_id").collect()
    assert sum(r["n_links"] for r in got) >= 0.99 * want.sum() and {r["component_id"] for r in got} == {0}


def test_buckets_are_the_same_in_any_batch():
    draw = np.random.default_rng(8)
    for length in (1, 3, 64, 700):
        tables = embedding.Tables(length, 7, 9, 2.0, 7)
        v = draw.standard_normal((500, length)).astype(np.float32)
        whole = tables.buckets(embedding._unit(v))
        assert all((tables.buckets(embedding._unit(v[c : c + n])) == whole[c : c + n]).all() for c in range(0, 500, 37) for n in (1, 2, 36))


def test_signs_of_pairs_at_the_threshold():
    draw = np.random.default_rng(9)
    for threshold in (0.8, 0.9, 0.95):
        x, y = (embedding._unit(draw.standard_normal((20000, 32))) for _ in range(2))
        y = embedding._unit(y - (x * y).sum(axis=1, keepdims=True) * x)
        z = threshold * x + math.sqrt(1 - threshold**2) * y
        # one set of signs would be one draw: pairs here are many, projections 64
        differ = np.mean([(np.bitwise_count(t.code(x) ^ t.code(z)) > embedding.most_differing(threshold)).mean() for t in (embedding.Tables(32, 1, 1, 2.0, seed) for seed in range(5))])
        assert differ < 5 * embedding.MISSED


def test_near_vectors_lose_no_link_of_the_table(spark):
    df = spark.read.parquet(f"{SF}/embeddings.parquet")
    rows = df.collect()
    v = np.array([r["embedding"] for r in rows], float)
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    want = dict(zip([r["vec_id"] for r in rows], (v @ v.T >= 0.9).sum(axis=1) - 1))
    got = {r["vec_id"]: r["n_links"] for r in embedding.near_vectors(df).collect()}
    assert all(got[i] <= want[i] for i in want) and sum(got.values()) >= 0.95 * sum(want.values())


def test_vector_columns_that_clash(spark):
    rows = [(1, [1.0, 0.0], 5, "x"), (1, [1.0, 0.01], 6, "y"), (2, [0.0, 1.0], 7, "z")]
    got = embedding.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, class long, bucket string"))
    assert got.columns == ["vec_id", "n_links", "component_id", "kept"]
    assert sorted(map(tuple, got.collect())) == [(1, 1, 1, True), (1, 1, 1, True), (2, 0, 2, True)]


# ---- 3 ----------------------------------------------------------------------------------------------


def plain(text):
    words = WORD.findall(text or "")
    lines, seen, dup = (text or "").split("\n"), set(), 0
    for line in lines:
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    windows = collections.Counter(tuple(words[i : i + 8]) for i in range(len(words) - 7))
    again = set()
    for i in range(len(words) - 7):
        if windows[tuple(words[i : i + 8])] > 1:
            again |= set(range(i, i + 8))
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text or "")), dup, len(again)


def test_plain_rules(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet").unionByName(odd_rows(spark)).unionByName(docs_frame(spark, ["a\nb\na\n\n\na", "x #* y\n x #* y\nx #* y\n", "one " * 40, "\n\n", "é\né"]))
    got = collections.Counter((r["doc_id"], r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in perplexity.judge(df).collect())
    assert got == collections.Counter((r["doc_id"], *plain(r["text"])) for r in df.collect())
    assert perplexity.judge(df.limit(0)).count() == 0


def kneser_ney_by_hand(rows, order):
    """Log perplexity of each (language, text) by a plain interpolated model with modified discounts, in dictionaries."""
    stream = lambda t: perplexity.BEGIN * (order - 1) + "".join(x + " " for x in WORD.findall(t or ""))
    models = {}
    for lang in {l for l, _ in rows}:
        levels = {order: collections.Counter()}
        for l, t in rows:
            n = plain(t)
            if l == lang and n[0] >= 20 and 100 * n[4] <= 30 * n[0]:
                s = stream(t)
                levels[order].update(s[i - order + 1 : i + 1] for i in range(order - 1, len(s)))
        for k in range(order - 1, 0, -1):
            levels[k] = collections.Counter(g[1:] for g in levels[k + 1])
        off, per_ctx = {}, {}
        for k, own in levels.items():
            t = collections.Counter(own.values())
            y = t[1] / (t[1] + 2 * t[2]) if t[1] else 0.5
            off[k] = [0.0] + [min(i, max(0.1 * i, i - (i + 1) * y * t[i + 1] / t[i])) if t[i] and t[i + 1] else 0.5 * i for i in (1, 2, 3)]
            for g, n in own.items():
                c = per_ctx.setdefault((k, g[:-1]), [0, 0.0])
                c[0] += n
                c[1] += off[k][min(n, 3)]
        models[lang] = levels, off, per_ctx

    def p(lang, gram):
        levels, off, per_ctx = models[lang]
        k = len(gram)
        if not k:
            return 1.0 / len(levels[1]) if levels[1] else None
        lower, c = p(lang, gram[1:]), per_ctx.get((k, gram[:-1]))
        if k == 1 and gram not in levels[1]:
            return None  # an unseen character has a floor of its own
        if c is None:
            return lower
        n = levels[k].get(gram, 0)
        if lower is None:
            return None
        return (n - off[k][min(n, 3)] if n else 0) / c[0] + c[1] / c[0] * lower

    out = []
    for l, t in rows:
        s = stream(t)
        got = [p(l, s[i - order + 1 : i + 1]) for i in range(order - 1, len(s))]
        out.append(None if None in got or not got else -sum(map(math.log, got)) / len(got))
    return out


@pytest.mark.parametrize("order", [2, 4])
def test_perplexity_by_hand(spark, order):
    df = spark.read.parquet(f"{SF}/documents.parquet").where("length(text) < 4000").limit(60).unionByName(odd_rows(spark)).cache()
    rows = df.collect()
    want = collections.Counter((r["doc_id"], None if x is None else round(x, 4)) for r, x in zip(rows, kneser_ney_by_hand([(r["lang"] or "", r["text"]) for r in rows], order), strict=True) if x is not None)
    for shard in (10**6, 3000):
        got = perplexity.judge(df, order=order, shard=shard).collect()
        have = collections.Counter((r["doc_id"], round(r["log_perplexity"], 4)) for r in got if r["log_perplexity"] is not None)
        assert sum((want - have).values()) <= 0.02 * sum(want.values())  # the last digit may round the other way
    bands = {}
    for lang in {r["lang"] for r in got}:
        own = sorted(r["log_perplexity"] for r in got if r["lang"] == lang and not r["base_failed"])
        if own:
            q = [own[max(math.ceil(x * len(own)) - 1, 0)] for x in (0.25, 0.75)]
            spread = 3.0 * max(0.05, q[1] - q[0])
            bands[lang] = q[0] - spread, q[1] + spread
    for r in got:
        n = plain(next(x["text"] for x in rows if x["doc_id"] == r["doc_id"] and plain(x["text"])[0] == r["n_words"]))
        base = n[0] < 20 or 100 * n[4] > 30 * n[0]
        low, high = bands.get(r["lang"], (1, 0))
        assert r["base_failed"] == base and r["kept"] == (not base and low <= r["log_perplexity"] <= high)


def test_word_order_counts(spark):
    """Prose from a small grammar against the same words shuffled."""
    draw = random.Random(12)
    nouns = "river engineer garden letter window doctor village machine teacher forest captain kitchen painter harbour mountain lantern carpenter orchard soldier library".split()
    verbs = "carried painted followed opened repaired watched measured borrowed described forgot".split()
    kinds = "old quiet narrow heavy bright distant broken gentle".split()
    places = ["behind the mill", "under the bridge", "across the square", "beside the road", "near the station", "inside the church"]
    sentence = lambda: f"the {draw.choice(kinds)} {draw.choice(nouns)} {draw.choice(verbs)} a {draw.choice(kinds)} {draw.choice(nouns)} {draw.choice(places)} ."
    texts = [" ".join(sentence() for _ in range(draw.randint(6, 12))) for _ in range(300)]
    mixed = []
    for t in texts[:10]:
        ws = t.split()
        draw.shuffle(ws)
        mixed.append(" ".join(ws))
    got = {r["doc_id"]: r for r in perplexity.judge(docs_frame(spark, texts + mixed)).collect()}
    prose, salad = [got[i] for i in range(300)], [got[300 + i] for i in range(10)]
    assert min(r["log_perplexity"] for r in salad) > max(r["log_perplexity"] for r in prose)
    passed = [r for r in prose if not r["base_failed"]]
    assert not any(r["kept"] for r in salad) and len(passed) > 280 and np.mean([r["kept"] for r in passed]) > 0.99


def test_model_learns_from_texts_that_pass(spark):
    """Junk that fails the plain rules leaves no n-grams."""
    texts = ["the quick fox ran over the long hill and then it went home again to sleep in the warm sun all day"] * 3 + ["qqqq zzzz", "qz " * 200]
    grams = {r["gram"] for r in perplexity.count_grams(docs_frame(spark, texts), "text", "lang", 3).collect()}
    assert grams and not any("q" in g and "u" not in g and g.strip() != "q" for g in grams if "z" in g)
    assert not any("z" in g for g in grams)


def test_perplexity_rejects_noise_and_keeps_prose(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    draw = random.Random(7)
    noise = [" ".join("".join(draw.choice("qxzjkvwyp0987") for _ in range(draw.randint(4, 9))) for _ in range(80)) for _ in range(5)]
    rows = spark.createDataFrame([(10**6 + i, t, "en", "n", len(t)) for i, t in enumerate(noise)], DOCS)
    got = {r["doc_id"]: r for r in perplexity.judge(df.unionByName(rows)).collect()}
    assert not any(got[10**6 + i]["kept"] for i in range(5))
    passed = [r for d, r in got.items() if d < 10**6 and not r["base_failed"]]
    assert np.mean([r["kept"] for r in passed]) > 0.97


# ---- 4 ----------------------------------------------------------------------------------------------


def test_warc_round_trip(spark, tmp_path):
    rows = [(i, f"http://h.example/{i % 3}", ["<p>a</p>", "", None, "x\r\n\r\nWARC/1.1\r\ny", "ü" * 50, f"only {i}"][i % 6]) for i in range(60)] + [(61, None, "<p>a</p>"), (None, "http://n.example/", "<p>a</p>"), (None, None, "alone"), (3, "http://h.example/0", "x\r\n\r\nWARC/1.1\r\ny")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest_of", F.lit(1))
    got = collections.Counter(tuple(r) for r in warc.round_trip(pages, str(tmp_path / "w")).collect())
    first = {}
    for i, _, h in rows:
        if i is not None:
            first[h or ""] = min(i, first.get(h or "", i))
    want = collections.Counter()
    for i, _, h in rows:
        raw = (h or "").encode()
        response = first.get(h or "") == i
        want[(i, len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode(), "response" if response else "revisit", None if response else first[h or ""])] += 1
    assert got == want
    read = warc.read_records(spark, str(tmp_path / "w"))
    kinds = {r["record_type"]: r["count"] for r in read.groupBy("record_type").count().collect()}
    assert kinds["request"] == kinds["metadata"] == len(rows) and read.where("NOT sound").count() == 0
    bodies = {bytes(r["payload"]) for r in read.where("record_type = 'response'").collect()}
    assert bodies == {(h or "").encode() for _, _, h in rows}
    assert warc.transactions(read).where("request IS NULL OR metadata IS NULL").count() == 0
    assert warc.round_trip(pages.limit(0), str(tmp_path / "e")).count() == 0


def test_warc_members_ids_and_other_archives(spark, tmp_path, monkeypatch):
    """Every record is a gzip member; long records are several; negative ids come back; plain and whole-file gzip are read too."""
    import gzip

    pages = spark.createDataFrame([(-5, "http://a.example/", "x"), (-4, "http://a.example/", "x"), (7, "http://b.example/", "y" * 40_000)], "page_id long, url string, html string")
    out = {r["page_id"]: (r["record_type"], r["refers_to"], r["payload_bytes"]) for r in warc.round_trip(pages, str(tmp_path / "w")).collect()}
    assert out == {-5: ("response", None, 1), -4: ("revisit", -5, 1), 7: ("response", None, 40_000)}
    files = sorted((tmp_path / "w").glob("*.warc.gz"))
    assert files and not list((tmp_path / "w").glob("*.txt"))
    texts = []
    for f in files:
        raw = f.read_bytes()
        while raw:
            member = zlib.decompressobj(31)
            texts.append(member.decompress(raw))
            assert member.eof and texts[-1].startswith(b"WARC/1.1\r\n") and texts[-1].endswith(b"\r\n\r\n")
            raw = member.unused_data
    assert len(texts) == 9
    (tmp_path / "p").mkdir()
    (tmp_path / "p" / "plain.warc").write_bytes(b"".join(texts))
    (tmp_path / "p" / "whole.warc.gz").write_bytes(gzip.compress(b"".join(texts)))
    read = warc.read_records(spark, str(tmp_path / "p"))
    assert read.count() == 18 and read.where("NOT sound").count() == 0
    monkeypatch.setattr(warc, "MEMBER_BYTES", 100)
    record = b"WARC/1.1\r\nContent-Length: 300\r\n\r\n" + bytes(range(256)) + b"z" * 44 + b"\r\n\r\n"
    packed = warc._members(record) * 2
    assert packed.endswith(b"\0") and b"".join(warc._unpacked(packed)) == record * 2
    assert [(len(b), s) for _, b, s in warc._parsed(warc._unpacked(packed))] == [(300, True)] * 2


def test_warc_damage(spark):
    import gzip

    record = b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    pieces = lambda raw, n: iter([raw[i : i + n] for i in range(0, len(raw), n)])
    for n in (1, 7, 1000):
        got = [(h.get("warc-type"), b, s) for h, b, s in warc._parsed(pieces(record + record[:-8], n))]
        assert got == [("response", b"hello", True), ("response", b"h", False)]
        junk = [s for _, _, s in warc._parsed(pieces(b"junk\r\n" + record, n))]
        assert junk == [False, True]
    assert b"".join(warc._unpacked(gzip.compress(record) + gzip.compress(record))) == record * 2
    assert record.startswith(b"".join(warc._unpacked(gzip.compress(record)[:-12])))
    assert list(warc._parsed(iter([]))) == []


# ---- 5 ----------------------------------------------------------------------------------------------


def test_licences(spark):
    texts = ["prose here\nLicensed under the Apache License, Version 2.0.\nmore", "This work is licensed under the GNU General Public License, version 3.", "Licensed under CC BY-NC 4.0.", "Released under the MIT License.", "The driver lost a license in the accident.", None, "", "nothing at all", "permission " * 500, "My fishing license has expired and the copyright debate goes on."]
    df = docs_frame(spark, texts, extra=True).unionByName(docs_frame(spark, texts[:1], extra=True))
    got = collections.defaultdict(list)
    for r in licences.scan(df).collect():
        got[r["doc_id"]].append(r["family"])
    assert [got[i][0] for i in range(10)] == ["apache", "gpl", "cc", "mit", None, None, None, None, None, None] and got[0] == ["apache"] * 2
    assert licences.scan(df.limit(0)).count() == 0
    plan = licences.scan(df)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_every_notice_is_found(spark):
    """Each notice alone on a line, in prose, and wrapped every few words."""
    prose = "the old bridge over the river was repaired in spring and people walked across it again every day"
    texts, want = [], []
    for family, ws in licences.notices():
        t = " ".join(ws)
        wrapped = "\n".join(" ".join(ws[i : i + 4]) for i in range(0, len(ws), 4))
        texts += [t.capitalize() + ".", f"{prose}\n{t}\n{prose}", f"{prose}\n\n{wrapped}\n\n{prose}"]
        want += [family] * 3
    got = {r["doc_id"]: r for r in licences.scan(docs_frame(spark, texts)).collect()}
    found = [want[i] in got[i]["families"] for i in range(len(want))]
    first = [got[i]["family"] == want[i] for i in range(len(want))]
    assert np.mean(found) > 0.98 and np.mean(first) > 0.96, [texts[i] for i in range(len(want)) if not first[i]]


NOTICES = {
    "gpl": ["This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.", "GNU GENERAL PUBLIC LICENSE\nVersion 3, 29 June 2007", "# SPDX-License-Identifier: GPL-2.0-or-later", "Este programa es software libre: puede redistribuirlo y/o modificarlo bajo los términos de la Licencia Pública General de GNU publicada por la Fundación.", "Dieses Programm ist freie Software. Sie können es unter den Bedingungen der GNU General Public License weitergeben und/oder modifizieren."],
    "mit": ["// SPDX-License-Identifier: MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files (the \"Software\"), to deal\nin the Software without restriction, including without limitation the rights", "The library is released under the MIT License, see LICENSE."],
    "apache": ["Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.", "Unless required by applicable law or agreed to in writing, software\ndistributed under the License is distributed on an \"AS IS\" BASIS,\nWITHOUT WARRANTIES OR CONDITIONS OF ANY KIND"],
    "bsd": ["Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions are met:", "SPDX-License-Identifier: BSD-3-Clause"],
    "isc": ["Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice appear in all copies."],
    "public domain": ["This is free and unencumbered software released into the public domain.", "To the extent possible under law, the author has waived all copyright and related or neighboring rights to this work."],
    "agpl": ["under the terms of the GNU Affero General Public License as published by the Free Software Foundation", "SPDX-License-Identifier: AGPL-3.0-only"],
    "epl": ["This program and the accompanying materials are made available under the terms of the Eclipse Public License 2.0"],
    "cc": ["This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License.", "Licensed under CC BY-NC 4.0."],
    "mpl": ["This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."],
    "proprietary": ["Copyright 2019 Example Corp. All rights reserved.", "Confidential and proprietary. Unauthorized copying is prohibited."],
}
ORDINARY = ["The permit office issued a licence to the bakery last week.", "Copyright reform was on the agenda of the council.", "He distributed leaflets under the terms of the agreement.", "The general public was invited to the opening of the library.", "You can modify the garden plan in any later version.", "Permission to use the hall was refused by the owner.", "The software was released under the old name.", "Anyone is free to use the path along the river.", "All rights and duties were reserved for the next meeting.", "La licencia del bar fue retirada por el ayuntamiento.", "Der Verein hat die Lizenz für die nächste Saison erhalten.", "Le permis et les droits de pêche sont réservés aux membres.", "The Apache pilots obtained a copy of the map.", "She studied at MIT and later got a driving license.", "The source of the creek is open to the public.", "The foundation published the list of conditions on Monday."]


def test_licence_recall_and_precision(spark):
    """Notices as they are found in files, in prose, and ordinary sentences that use their words."""
    prose = "People crossed the bridge every day and talked about the weather."
    texts = [t for own in NOTICES.values() for t in own]
    want = [f for f, own in NOTICES.items() for _ in own]
    df = docs_frame(spark, [f"{prose}\n\n{t}\n\n{prose}" for t in texts] + ORDINARY + [f"{prose}\n{t}\n{prose}" for t in ORDINARY])
    got = {r["doc_id"]: r["families"] for r in licences.scan(df).collect()}
    missed = [t for i, t in enumerate(texts) if want[i] not in got[i]]
    assert len(missed) <= 1, missed
    assert not [got[i] for i in range(len(texts), len(got)) if got[i]]


def test_licence_gate_loses_nothing(spark):
    """Every text that confirms a notice, by counting its bigrams, passes the gate."""
    draw, seen, raw = random.Random(3), re.compile(licences.gate()), re.compile(licences.words_of_gate())
    for _, words in licences.notices():
        pairs = set(licences._pairs(words))
        for _ in range(30):
            kept = [w for w in words if draw.random() > 0.25]
            written = f"So, {draw.choice([' ', '  ', chr(10), ' // ', '. ', '.. '])}{draw.choice([' ', '  ', chr(10), ', ', '. ', '-']).join(kept)}. Then"
            text = licences._normal(written)
            if len(pairs & set(licences._pairs(text))) >= licences.needed(len(pairs)):
                assert seen.search(" ".join(text)) and raw.search(written.lower())


# ---- 10 ---------------------------------------------------------------------------------------------


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    scored = toxicity.score(docs, model).where(toxicity.held_out("doc_id")).join(labels, "doc_id").select("score", "toxic", "sentences").collect()
    hit = [r for r in scored if r["score"] >= 0.5]
    assert np.mean([r["toxic"] for r in hit]) > 0.9 and sum(r["toxic"] for r in hit) > 0.65 * sum(r["toxic"] for r in scored)
    assert all(r["score"] >= s["score"] - 1e-9 for r in scored for s in r["sentences"])


def test_toxicity_finds_sentences_and_edges(spark):
    draw = random.Random(8)
    word = lambda: f"w{draw.randint(0, 300)}"
    texts, toxic = [], []
    for i in range(600):
        bad = i % 4 == 0
        sentences = [" ".join(word() for _ in range(8)) + "." for _ in range(5)]
        if bad:
            sentences[2] = "you are " + draw.choice(["scum", "vermin"]) + "!"
        texts.append(" ".join(sentences))
        toxic.append(int(bad))
    df = docs_frame(spark, texts)
    labels = spark.createDataFrame([(i, 1, t) for i, t in enumerate(toxic)] + [(None, 1, 1), (3, 1, None)], "doc_id long, quality int, toxic int")
    model = toxicity.fit(df, labels)
    rows = toxicity.score(df, model).collect()
    for r in rows:
        assert (r["score"] >= 0.5) == bool(toxic[r["doc_id"]])
        for s in r["sentences"]:
            assert texts[r["doc_id"]].encode()[s["start"] : s["start"] + s["length"]].decode().startswith("you are")
    odd = toxicity.score(odd_rows(spark), model).collect()
    assert len(odd) == 9 and all(0 <= r["score"] <= 1 for r in odd)
    none = toxicity.fit(df, labels.limit(0))
    assert {r["score"] for r in toxicity.score(df.limit(3), none).collect()} == {0.5}
    got = spark.createDataFrame([(i,) for i in range(50)], "doc_id long").select("doc_id", toxicity.held_out("doc_id").alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)


# ---- all together -----------------------------------------------------------------------------------


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = corpus_pipeline.run(spark, SF)
    ids = {r["doc_id"] for r in docs.collect()}
    assert out.count() and {r["doc_id"] for r in out.collect()} <= ids
    # of the odd rows: those without letters go; one of equal texts stays; nothing repeats but a row that is one word
    kept = {"language_id": ["2", "2", "3", "5", "None"], "simhash_near_dedup": ["0", "2", "3", "5", "None"], "substring_dedup": ["0", "1", "2", "2", "4", "5", "None", "None"]}
    for name, stage in corpus_pipeline.STAGES[:4]:
        got = stage(spark, docs, SF)
        assert got.columns == docs.columns
        odd = sorted(str(r["doc_id"]) for r in stage(spark, odd_rows(spark), SF).collect())
        if name in kept:
            assert odd == kept[name], name
        assert stage(spark, docs.limit(0), SF).count() == 0
        extra = docs.withColumns({c: F.lit("mine") for c in ("letters", "size", "weight", "fp", "_key", "node", "z", "language")})
        assert sorted(map(str, stage(spark, extra, SF).select("doc_id").collect())) == sorted(map(str, got.select("doc_id").collect()))
    assert len(corpus_pipeline.STAGES) == 5


def test_pipeline_packs_what_the_stages_keep(spark):
    """The last stage's pieces are those of the documents that the mix takes, as often as it takes them."""
    import corpus_pipeline
    from loadlens import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:4]:
        docs = spark.createDataFrame(stage(spark, docs, SF).collect(), DOCS)
    rows = docs.collect()
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    want = collections.Counter()
    for r in rows:
        want[r["doc_id"]] += len(tokenizer.encode(r["text"] or "", add_special_tokens=False).ids) + 1
    got = collections.Counter()
    for r in corpus_pipeline.run(spark, SF).collect():
        got[r["doc_id"]] += r["length"]
    assert got == want


@pytest.mark.parametrize("name", ["op1_source_mixing", "op5_licence_scan"])
def test_native_plans(spark, name):
    plan = queries.QUERIES[name](spark, SF)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Cartesian" not in plan
