"""Cubes, roll-ups, grouping sets and cross-tabs; reach and cohort comparisons."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cube(df: DataFrame, dims: list[str], measures: dict[str, Column]) -> DataFrame:
    """dims..., level (grouping id), measures"""
    return df.cube(*dims).agg(F.grouping_id().alias("level"), *(m.alias(k) for k, m in measures.items()))


def rollup(df: DataFrame, dims: list[str], measures: dict[str, Column]) -> DataFrame:
    return df.rollup(*dims).agg(F.grouping_id().alias("level"), *(m.alias(k) for k, m in measures.items()))


def grouping_sets(df: DataFrame, sets: list[list[str]], dims: list[str], measures: dict[str, Column]) -> DataFrame:
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in dims]).agg(F.grouping_id().alias("level"), *(m.alias(k) for k, m in measures.items()))


def crosstab(df: DataFrame, row: str, col: str, values: list, measure: Column) -> DataFrame:
    """One row for each `row`, one column for each of the given values of `col`."""
    return df.groupBy(row).pivot(col, values).agg(measure)


def overlap(a: DataFrame, b: DataFrame, key: str) -> DataFrame:
    """One row: n_a, n_b, n_both, jaccard of the distinct keys of two cohorts."""
    both = a.select(key, F.lit(1).alias("a")).distinct().join(b.select(key, F.lit(1).alias("b")).distinct(), key, "full_outer")
    n = both.agg(F.count("a").alias("n_a"), F.count("b").alias("n_b"), F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("n_both"), F.count(F.lit(1)).alias("n"))
    return n.select("n_a", "n_b", "n_both", F.try_divide(F.col("n_both"), F.col("n")).alias("jaccard"))


def mix_cosine(a: DataFrame, b: DataFrame, outcome: str) -> DataFrame:
    """One row: the cosine of two cohorts' outcome counts."""
    counts = a.groupBy(outcome).agg(F.count(F.lit(1)).cast("double").alias("x")).join(b.groupBy(outcome).agg(F.count(F.lit(1)).cast("double").alias("y")), outcome, "full_outer").fillna(0.0)
    return counts.agg(F.try_divide(F.sum(F.col("x") * F.col("y")), F.sqrt(F.sum(F.col("x") * F.col("x")) * F.sum(F.col("y") * F.col("y")))).alias("cosine"))
