"""The ten registered operator queries, on whole tables with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontamination, fingerprint_index, html_extract, hyperlang, packing, repetition, simhash, suffix_dedup, token_counts, toxicity
from .text import documents


def _vocabulary(name: str) -> str:
    from walkrank import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.token_counts(documents(spark, sf_dir), _vocabulary("piece_bpe_32k.model"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.fit(toxicity.labelled(docs, labels))
    return toxicity.score_toxicity(docs, model)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition.repetition_rules(documents(spark, sf_dir), with_spans=False)


def op4_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), _vocabulary("word_bpe_49k.json"), keep_ids=False)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    languages, prototypes = hyperlang.train(docs.where(~hyperlang.held_out()))
    found = hyperlang.identify(docs, languages, prototypes)
    return found.select("doc_id", hyperlang.held_out().alias("held_out"), "lang_pred", "score", "margin")


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(documents(spark, sf_dir))


def op7_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.deduplicate(documents(spark, sf_dir), with_text=False)


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint_index.deduplicate(documents(spark, sf_dir), with_text=False)


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    ops = (op1_token_counts, op2_toxicity, op3_quality_rules, op4_packing, op5_language_id, op6_simhash, op7_suffix_dedup, op8_decontamination, op9_substring_dedup, op10_html_extraction)
    return {f.__name__: f for f in ops}


def oracle_sql() -> dict[str, str]:
    return {}


