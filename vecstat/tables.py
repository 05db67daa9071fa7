"""The given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .session import ship


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")
