"""Queries opN of the operators, over whole tables, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from . import bpe, common, decontam, language, maxent, quality, sharding, simhash, tokenfiles, toxicity, webtext


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    common.ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_decontamination(spark, d):
    return decontam.contamination_digest(decontam.find_contamination(_t(spark, d, "documents"), _t(spark, d, "benchmark")))


def op2_maxent(spark, d):
    return maxent.score(_t(spark, d, "documents"))


def op3_tokenfiles(spark, d):
    return tokenfiles.round_trip(_t(spark, d, "documents"))


def op7_webtext(spark, d):
    return webtext.extract(_t(spark, d, "pages"))


def op4_simhash(spark, d):
    return simhash.simhash_digest(simhash.near_duplicates(_t(spark, d, "documents")))


def op5_bpe(spark, d):
    return bpe.bpe_round_trip(_t(spark, d, "documents"), with_ids=False)


def op6_quality(spark, d):
    return quality.quality(_t(spark, d, "documents"), _t(spark, d, "labels"))


def op8_sharding(spark, d):
    return sharding.assign_shards(_t(spark, d, "documents"))


def op9_toxicity(spark, d):
    return toxicity.score_toxicity(_t(spark, d, "documents"), _t(spark, d, "labels"))


def op10_language(spark, d):
    return language.identify(_t(spark, d, "documents"))


QUERIES = {f.__name__: f for f in (op1_decontamination, op2_maxent, op3_tokenfiles, op7_webtext, op4_simhash, op5_bpe, op6_quality, op8_sharding, op9_toxicity, op10_language)}
SQL: dict[str, str] = {}
