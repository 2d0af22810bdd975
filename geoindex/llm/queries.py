"""Registered queries of the subpackage, with their SQL where SQL can express them."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, jaccard, langid, licenses, mixing, packing, quality, token_files, toxicity, warc
from .common import read_table


def vocabulary_path(name: str = "word_bpe_49k.json") -> str:
    """Place of a public tokenizer file; ``TOKENIZER_DIR`` overrides the installed package."""
    folder = os.environ.get("TOKENIZER_DIR")
    if folder:
        return os.path.join(folder, name)
    from geoindex import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents interleaved by source, targets being the square roots of the sources' sizes."""
    return mixing.mix_sources(read_table(spark, sf_dir, "documents").select("doc_id", "source"))


def op2_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard.jaccard_components(read_table(spark, sf_dir, "documents"))


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.best_fit_pack(read_table(spark, sf_dir, "documents"), vocabulary_path())


def op4_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(read_table(spark, sf_dir, "documents"))


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_round_trip(read_table(spark, sf_dir, "pages"))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.score_toxicity(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return langid.identify(read_table(spark, sf_dir, "documents"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(read_table(spark, sf_dir, "documents"))


def op8_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(read_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op9_token_id_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_files.token_files(read_table(spark, sf_dir, "documents"), vocabulary_path())


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_mix_sources, op2_ngram_jaccard_join, op3_best_fit_packing, op4_license_scan, op5_warc, op6_toxicity, op7_language_id, op8_nearest_neighbours, op9_token_id_files, op10_quality_rules)}


def oracle_sql() -> dict[str, str]:
    return {"op4_license_scan": licenses.oracle_sql(), "op5_warc": warc.oracle_sql(), "op10_quality_rules": quality.oracle_sql()}
