"""Corpus pipeline: quality rules, language ID, SimHash near-dedup, benchmark decontamination, BPE encoding.

Every stage reads the Parquet that its predecessor wrote and works on all of it; all but the last keep the columns of
documents. An empty table passes through every stage as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from expectra.llm import bpe, common, decontam, language, quality, simhash

#: No SQL: SimHash grouping and byte-pair encoding are not expressible; tests/llm checks the stages.
ORACLE_SQL = None


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    common.ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality_rules(spark, docs, sf_dir):
    return quality.keep_good(docs, _table(spark, sf_dir, "labels"))


def language_id(spark, docs, sf_dir):
    common.ship(spark)
    return language.keep_known(docs)


def simhash_dedup(spark, docs, sf_dir):
    common.ship(spark)
    return simhash.keep_one_per_group(docs)


def decontamination(spark, docs, sf_dir):
    return decontam.drop_contaminated(docs, _table(spark, sf_dir, "benchmark"))


def bpe_encoding(spark, docs, sf_dir):
    common.ship(spark)
    return bpe.bpe_round_trip(docs)


STAGES = [("quality", quality_rules), ("language", language_id), ("simhash", simhash_dedup), ("decontamination", decontamination), ("bpe", bpe_encoding)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; a stage's input is deleted once its output is written."""
    docs, before = _table(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        docs = common.materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
        common.discard(before)
        before = docs
    return docs
