"""The corpus pipeline: documents to a mixed, cleaned training corpus, stage by stage.

Every stage takes null texts as empty, keeps the columns that it gets whatever their names, gives an empty
table for an empty one, and treats rows that repeat as its docstring says."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from vecstat.llm import decontaminate, exactdedup, mixing, neardup, quality
from vecstat.llm.common import Scratch, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go; a score that ties with the threshold stays, and rows
    that repeat stay or go together."""
    return quality.keep_good(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the one with the smallest id stays, null ids last; of rows that repeat in full, one."""
    return exactdedup.exact_dedup(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the smallest id stays; documents without words and
    rows without an id stay."""
    return neardup.near_dedup(docs)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go; rows that repeat stay or go together."""
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix by source weights: a row for each copy of a document, with its shard. Where an id repeats, the
    most copies that one of its rows has hold for each of them."""
    return mixing.mixed(docs, mixing.mixing_plan(docs))


STAGES = [
    ("quality", quality_stage),
    ("exact_dedup", exact_stage),
    ("near_dedup", near_stage),
    ("decontaminate", decontamination_stage),
    ("mix", mixing_stage),
]

#: A fitted classifier and keyed permutations have no SQL form; tests/llm compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written as Parquet and read again."""
    scratch, docs = Scratch(spark), table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k == len(STAGES) - 1:
            return out
        docs = scratch.land(out, name)
        if k:
            scratch.drop(STAGES[k - 1][0])
    return docs
