"""The queries of the text operators, with the parameters of production runs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import read_table
from . import decontaminate, language_id, licences, lm_scoring, mpeg_audio, ngram_join, packing, pii, secrets, token_shards


def op1_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from meshlod import _tokenizer_assets

    return token_shards.token_digests(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=2)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan(read_table(spark, sf_dir, "documents"))


def op3_mpeg_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mpeg_audio.digests(read_table(spark, sf_dir, "documents"))


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    good = read_table(spark, sf_dir, "labels").where(F.col("quality") == 1)
    return lm_scoring.cross_entropy_difference(read_table(spark, sf_dir, "documents"), good, words=None, leave_out=True)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.held_out_predictions(read_table(spark, sf_dir, "documents"))


def op6_licence_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.scan(read_table(spark, sf_dir, "documents"))


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan(read_table(spark, sf_dir, "documents"))


def op8_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.link(read_table(spark, sf_dir, "documents"), n=3, percent=90)


def op9_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(read_table(spark, sf_dir, "documents"))


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))


def queries() -> dict:
    found = (op1_token_shards, op2_secret_scan, op3_mpeg_audio, op4_lm_scoring, op5_language_id, op6_licence_scan, op7_pii, op8_ngram_jaccard_join, op9_best_fit_packing, op10_decontaminate)
    return {f.__name__: f for f in found}


def oracle_sql() -> dict[str, str]:
    return {}
