"""Queries of this subpackage: name -> (spark, sf_dir) -> DataFrame, and SQL where it can express them."""

from __future__ import annotations

from loadlens import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import debruijn, embedding, language, licences, mixing, packing, perplexity, simhash, toxicity, warc


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "copies")


def op2_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding.near_vectors(_table(spark, sf_dir, "embeddings"), threshold=0.9)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = perplexity.judge(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", *perplexity.STATS, "base_failed", "kept", "lang", F.round("log_perplexity", 6).alias("log_perplexity"))


def op4_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(_table(spark, sf_dir, "pages"))


def op5_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(_table(spark, sf_dir, "documents"))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = debruijn.remove_repeats(_table(spark, sf_dir, "documents"), window=35, layout="words")
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


def op7_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = simhash.simhash_dedup(_table(spark, sf_dir, "documents"), width=3, distance=2)
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = language.identify(_table(spark, sf_dir, "documents"), declared="lang", host="source")
    return out.select("doc_id", "language", F.round("confidence", 6).alias("confidence"), "letters", "rejected")


def language_id_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages, with the language their markup declares, their address and host; the text model comes from documents."""
    pages = _table(spark, sf_dir, "pages")
    visible = F.regexp_replace(F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1>|<!--.*?-->", " "), r"<[^>]*>", " ")
    declared = F.nullif(F.regexp_extract("html", r"(?i)<html[^>]*\blang=[\"']?([A-Za-z]+)", 1), F.lit(""))
    read = pages.select("page_id", "url", visible.alias("text"), declared.alias("declared"))
    out = language.identify(read, declared="declared", url="url", host=None, model=language.train_text_model(_table(spark, sf_dir, "documents")))
    return out.select("page_id", "declared", "language", F.round("confidence", 6).alias("confidence"), "rejected")


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.fit(docs, _table(spark, sf_dir, "labels")))
    return scored.select("doc_id", toxicity.held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), capacity=1024, end_id=2)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def quality_base_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The statistics and plain rules of op3 alone, which SQL can express."""
    out = perplexity.judge(_table(spark, sf_dir, "documents"))
    return out.select("doc_id", *perplexity.STATS, "base_failed")


def source_mixing_by_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A mix with unequal inclusion odds inside a source: documents labelled good weigh four times, others and unlabelled ones once."""
    labels = _table(spark, sf_dir, "labels").groupBy("doc_id").agg((1 + 3 * F.max("quality")).cast("double").alias("_w"))
    docs = _table(spark, sf_dir, "documents").join(labels, "doc_id", "left").withColumn("odds", F.coalesce("_w", F.lit(1.0))).drop("_w")
    return mixing.mix(docs, budget=0.5, weight="odds").select("doc_id", "odds", "size", "source_size", "target", "taken", "copies")


QUERIES = {f.__name__: f for f in (op1_source_mixing, quality_base_rules, source_mixing_by_quality, op2_near_vectors, op3_quality_rules, op4_warc_round_trip, op5_licence_scan, op6_substring_dedup, op7_simhash_near_dedup, op8_language_id, language_id_pages, op9_best_fit_packing, op10_toxicity, pipeline)}

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

SQL = {
    "op4_warc_round_trip": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages), d AS (SELECT page_id, octet_length(encode(body))::BIGINT AS payload_bytes, sha1(body) AS digest FROM p),
        b AS (SELECT *, list_transform(range(8), lambda g: ('0x' || substr(digest, 5 * g + 1, 5))::BIGINT) AS parts, min(page_id) OVER (PARTITION BY digest) AS first FROM d)
        SELECT page_id, payload_bytes, array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((parts[i // 4 + 1] >> (15 - 5 * (i % 4))) & 31)::BIGINT + 1, 1)), '') AS payload_digest,
               CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to FROM b""",
    "op6_substring_dedup": f"""
        WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents), a AS (SELECT doc_id, unnest(range(1, len(w) - 33)) AS pos, w FROM d WHERE len(w) >= 35),
        h AS (SELECT doc_id, pos, md5(array_to_string(w[pos : pos + 34], ' ')) AS h FROM a), r AS (SELECT doc_id, pos FROM h WHERE h IN (SELECT h FROM h GROUP BY h HAVING count(*) > 1)),
        g AS (SELECT DISTINCT doc_id, pos + k AS pos FROM r, range(35) v(k)), n AS (SELECT doc_id, count(*) AS n_removed FROM g GROUP BY doc_id),
        u AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS pos, unnest(w) AS word FROM d), k AS (SELECT u.doc_id, string_agg(word, ' ' ORDER BY u.pos) AS kept FROM u LEFT JOIN g ON g.doc_id = u.doc_id AND g.pos = u.pos WHERE g.pos IS NULL GROUP BY u.doc_id)
        SELECT d.doc_id, len(w)::BIGINT AS n_words, coalesce(n_removed, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN k ON k.doc_id = d.doc_id""",
    "quality_base_rules": rf"""
        WITH d AS (SELECT doc_id, coalesce(text, '') AS t, {_WORDS} AS w FROM documents), a AS (SELECT doc_id, unnest(range(1, len(w) - 6)) AS pos, w FROM d WHERE len(w) >= 8),
        h AS (SELECT doc_id, pos, array_to_string(w[pos : pos + 7], ' ') AS h FROM a), c AS (SELECT doc_id, h FROM h GROUP BY ALL HAVING count(*) > 1),
        g AS (SELECT DISTINCT h.doc_id, pos + k AS pos FROM h JOIN c ON c.doc_id = h.doc_id AND c.h = h.h, range(8) v(k)), n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
        l AS (SELECT doc_id, unnest(string_split(t, chr(10))) AS line FROM d), m AS (SELECT doc_id, line, count(*) - 1 AS n FROM l WHERE regexp_matches(line, '[^\x20\x09-\x0D]') GROUP BY ALL), s AS (SELECT doc_id, sum(n)::BIGINT AS n FROM m GROUP BY doc_id),
        o AS (SELECT d.doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, coalesce(s.n, 0)::BIGINT AS n_dup_lines, coalesce(n.n, 0)::BIGINT AS n_repeat_words
              FROM d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN s ON s.doc_id = d.doc_id)
        SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM o""",
    "op1_source_mixing": r"""
        WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
                          (('0x' || substr(md5(concat_ws('|', 'mix', doc_id::VARCHAR, text)), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u FROM documents),
        s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
        w AS (SELECT source, source_size, 2.0::DOUBLE * source_size AS cap,
                     [3.0::DOUBLE, 1.0::DOUBLE, 2.0::DOUBLE][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS weight FROM s),
        l AS (SELECT *, (sum(1.5::DOUBLE * source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
                     / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
        f AS (SELECT level AS share FROM l WHERE level <= cap / weight ORDER BY cap / weight, source NULLS LAST LIMIT 1),
        t AS (SELECT source, source_size, CASE WHEN (SELECT count(*) FROM f) = 0 THEN cap ELSE least(cap, weight * (SELECT share FROM f)) END AS target FROM l),
        r AS (SELECT *, CASE WHEN source_size > 0 THEN least(2.0::DOUBLE, target / source_size) ELSE 0 END AS e FROM t),
        z AS (SELECT d.doc_id, d.size, r.source, r.source_size, r.target, floor(r.e) AS sure, r.target - floor(r.e) * r.source_size AS lack,
                     CASE WHEN r.e - floor(r.e) > 0 THEN (u / (1 - u)) * ((1 - (r.e - floor(r.e))) / (r.e - floor(r.e))) END AS z
              FROM d JOIN r ON d.source IS NOT DISTINCT FROM r.source),
        c AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY z, doc_id) AS upto FROM z)
        SELECT doc_id, size, source_size, target, (size * (sure + CASE WHEN z IS NOT NULL AND upto - size / 2.0 <= lack THEN 1 ELSE 0 END))::BIGINT AS taken,
               (sure + CASE WHEN z IS NOT NULL AND upto - size / 2.0 <= lack THEN 1 ELSE 0 END)::BIGINT AS copies FROM c""",
}
