"""Joins that plain SQL lacks a plan for: as-of joins and interval joins, by keys and order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, values: list[str], strict: bool = False) -> DataFrame:
    """left with the latest right row of its key at or before its time (before it, when strict): a union
    ordered by time within the key, so each side is shuffled once. Rows of left without one get nulls."""
    side = 0 if strict else 1
    packed = F.struct(F.col(right_time).alias("at"), *values)
    a = left.select(F.col(key).alias("_k"), F.col(left_time).alias("_t"), F.lit(side).alias("_o"), F.struct("*").alias("_l"), F.lit(None).cast(right.select(packed).schema[0].dataType).alias("_r"))
    b = right.select(F.col(key).alias("_k"), F.col(right_time).alias("_t"), F.lit(1 - side).alias("_o"), F.lit(None).cast(left.select(F.struct("*")).schema[0].dataType).alias("_l"), packed.alias("_r"))
    w = Window.partitionBy("_k").orderBy("_t", "_o").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where(F.col("_l").isNotNull())
    return both.select("_l.*", F.col("_r.at").alias("matched_at"), *(F.col(f"_r.{v}").alias(v) for v in values))


def interval_join(points: DataFrame, bands: DataFrame, value: str, lo: str, hi: str, width: float) -> DataFrame:
    """points x bands with lo <= value < hi: both sides meet on cells of the given width, an equi-join,
    then the exact condition. A band appears in each cell that it touches."""
    cell = lambda c: F.floor(c / F.lit(width)).cast("long")
    b = bands.withColumn("_c", F.explode(F.sequence(cell(F.col(lo)), cell(F.col(hi)))))
    p = points.withColumn("_cp", cell(F.col(value)))
    return p.join(b, p["_cp"] == b["_c"]).where((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("_c", "_cp")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """An equi-join for a left side with very hot keys: left rows draw a salt, right rows come once for each."""
    a = left.withColumn("_s", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).withColumn("_s", F.col("_s").cast("long"))
    return a.join(b, [key, "_s"]).drop("_s")
