"""Corpus preparation: quality rules, near copies, personal data, mixing, tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from deltaq.llm import bpe, mixing, order_minhash, pii, quality
from deltaq.llm.common import Scratch, table

#: Tables that the last stage's result was still read from.  A stage's result is written
#: before the next stage is called, so they go when it starts.
_open: list[Scratch] = []


def fresh(spark: SparkSession) -> Scratch:
    """Room for a stage's own tables; those of the stage before go."""
    while _open:
        old = _open.pop()
        if old.spark is spark:
            old.drop_all()
    _open.append(Scratch(spark))
    return _open[-1]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    fresh(spark)
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def near_copies_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return order_minhash.keep_one(docs, fresh(spark))


def personal_data_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pii.redact(docs, fresh(spark))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    fresh(spark)
    return mixing.apply_mix(docs)


def tokens_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    fresh(spark)
    return bpe.digests(docs)


STAGES = [
    ("quality_rules", quality_stage),
    ("near_copies", near_copies_stage),
    ("personal_data", personal_data_stage),
    ("mixing", mixing_stage),
    ("tokens", tokens_stage),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, kept = table(spark, sf_dir, "documents"), Scratch(spark)
    for name, stage in STAGES:
        before, docs = docs, kept.write(stage(spark, docs, sf_dir), f"stage-{name}")
        kept.drop(before)
    fresh(spark)
    return docs
