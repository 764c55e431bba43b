"""A corpus pipeline of five stages over ``documents``: language ID, near-dedup, substring dedup, mixing, packing.

Every stage reads whole texts of all rows that the one before kept, gives an empty result for an empty table, and all but
the last give the columns of documents; further columns are left out. Rows are never taken to be unique: repeated
rows and null ids are handled as each stage says.
"""

from __future__ import annotations

from loadlens import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loadlens.llm import debruijn, language, mixing, neardup, packing
from loadlens.llm.work import new_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that language ID does not reject.

    Null and empty texts and those without letters go, as they have no language, and so do texts whose best language has
    less than half of the posterior. Null languages and sources are no evidence; repeated rows are judged alike.
    """
    return language.identify(docs, declared="lang", host="source").where(~F.col("rejected")).select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (five-word shingles, similarity 0.8): the smallest doc_id, null ids last.

    Null and empty texts are copies of one another; of repeated rows one stays; a very long text is one set of shingles.
    """
    return neardup.keep_one(docs, width=5).select(*COLUMNS)


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the windows of 35 words that repeat; those left without a word go. n_chars is counted anew.

    Texts without a repeat stay as they are, null and empty ones too. Windows of repeated rows repeat, so all of them
    go; a text that repeats itself loses its repeats.
    """
    left = debruijn.remove_repeats(docs, keep=tuple(COLUMNS), layout="original")
    changed = F.col("n_removed") > 0
    out = left.where(~changed | (F.col("n_removed") < F.col("n_words")))
    return out.select("doc_id", F.when(changed, F.col("kept_text")).otherwise(F.col("text")).alias("text"), "lang", "source", F.when(changed, F.length("kept_text").cast("long")).otherwise(F.col("n_chars")).alias("n_chars"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them.

    Null texts have no words and are taken like empty ones; a null source is a source of its own, the last; equal rows
    are taken or left together.
    """
    mixed = mixing.mix(docs).where("copies > 0")
    return mixed.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select(*COLUMNS)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their sequences of at most 1024 tokens.

    A null text is an empty one and holds the end token only; long texts are cut; equal pieces of repeated rows are
    packed each.
    """
    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), capacity=1024, end_id=2)


STAGES = [
    ("language_id", identify_language),
    ("simhash_near_dedup", drop_near_copies),
    ("substring_dedup", drop_repeated_passages),
    ("source_mixing", mix_sources),
    ("best_fit_packing", pack_sequences),
]

#: word segmentation, XXH64 fingerprints and byte-level BPE are beyond SQL
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = new_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
