"""The corpus pipeline: five stages over ``documents``, each working on all its predecessor kept.

language ID -> near-dedup -> suffix-array dedup -> benchmark decontamination -> packing.
All stages but the last return the columns of ``documents``; each result is written as Parquet to the
shared checkpoint folder and read again.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walkrank.llm import decontamination, hyperlang, near_copies, packing, suffix_dedup
from walkrank.llm.text import NO_ID, shared_folder


def _columns(docs: DataFrame) -> list[str]:
    return ["doc_id", "text", "lang", "source", "n_chars"]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with letters; ``lang`` becomes the predicted one. No score is too low: the cosine to a
    prototype falls with the length of the text."""
    languages, prototypes = hyperlang.train(docs.where(~hyperlang.held_out()))
    found = hyperlang.label(docs, languages, prototypes)
    kept = found.where(F.col("lang_pred") != hyperlang.UNKNOWN)
    return kept.withColumn("lang", F.col("lang_pred")).select(*_columns(docs))


def _text_key() -> Column:
    return F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (5-word shingles, similarity 0.8 or more): the one with
    the smallest id. Rows count by id and text, so rows with one id or none but other texts stay apart."""
    key = (F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("k1"), _text_key().alias("k2"))
    own = docs.select("*", *key)
    return own.join(near_copies.kept_keys(docs), ["k1", "k2"], "left_semi").dropDuplicates(["k1", "k2"]).select(*_columns(docs))


def suffix_array_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the byte strings of 100 and more that start earlier; emptied documents go."""
    cleaned = suffix_dedup.clean(docs)
    return cleaned.where(~((F.col("n_removed") > 0) & (F.trim("text") == ""))).withColumn("n_chars", F.length("text").cast("long")).select(*_columns(docs))


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item; what counts is a row's own text, not its id."""
    return decontamination.decontaminate(docs.select(*_columns(docs)), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Training sequences of power-of-two lengths, with their token ids."""
    from walkrank import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language_id),
    ("near_dedup", near_dedup),
    ("suffix_array_dedup", suffix_array_dedup),
    ("benchmark_decontamination", benchmark_decontamination),
    ("packing", pack),
]

#: Language profiles, suffix sorting and tokenizers are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
