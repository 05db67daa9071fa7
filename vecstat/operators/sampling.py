"""Samples that every engine and every rerun draws alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..resample import rng


def hash_sample(df: DataFrame, key: str, share: float, seed: int = 42) -> DataFrame:
    """Bernoulli by the portable generator over an integer key."""
    return df.where(rng.uniform_int(F.col(key), seed) < F.lit(int(share * rng.P)))


def stratified_sample(df: DataFrame, stratum: str, key: str, per_stratum: int, seed: int = 42) -> DataFrame:
    """The rows with the smallest keyed values of each stratum, exactly per_stratum where there are enough."""
    w = Window.partitionBy(stratum).orderBy(rng.uniform_int(F.col(key), seed), key)
    return df.withColumn("_k", F.row_number().over(w)).where(F.col("_k") <= per_stratum).drop("_k")


def reservoir(df: DataFrame, key: str, n: int, seed: int = 42) -> DataFrame:
    """n rows, each set of n as likely as any other: those of the smallest keyed numbers. Each task keeps
    its own n, so n rows a task are all that moves."""
    return df.orderBy(rng.uniform_int(F.col(key), seed), key).limit(n)


def tail_loss(df: DataFrame, group: str, key: str, share: float, seed: int = 42) -> DataFrame:
    """One row: groups, groups_in_sample, groups_lost: what a sample loses of the rare groups."""
    whole = df.groupBy(group).agg(F.count(F.lit(1)).alias("n"))
    part = hash_sample(df, key, share, seed).select(F.col(group).alias("_g")).distinct()
    both = whole.join(part, whole[group].eqNullSafe(part["_g"]), "left")
    return both.agg(F.count(F.lit(1)).alias("groups"), F.count("_g").alias("groups_in_sample"), (F.count(F.lit(1)) - F.count("_g")).alias("groups_lost"))
