"""Ranks without a global window: distinct values with counts, ranges of them, offsets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..storage import landed

#: Distinct values that a range should hold.
RANGE = 200_000


def collapse(df: DataFrame, value: str, counts: dict[str, Column]) -> DataFrame:
    """One row for each distinct value with the sums of `counts`; partial sums shrink ties before the shuffle."""
    return df.groupBy(F.col(value).alias("value")).agg(*(F.sum(c.cast("long")).alias(name) for name, c in counts.items()))


def with_below(collapsed: DataFrame, total: str = "c", ascending: bool = True, per_range: int = RANGE, also: tuple[str, ...] = ()) -> DataFrame:
    """The collapsed rows with `below`, the count of all rows of smaller value (of greater value when not
    ascending), and below_x for each further count x in `also`. Values are dealt to ranges of about
    `per_range` by sampled bounds; a range's rows meet in a window, and the ranges' offsets are a small table."""
    values = landed(collapsed, "collapsed")
    parts = max(1, -(-values.count() // per_range))
    if parts > 1:
        values = landed(values.repartitionByRange(parts, "value").withColumn("_range", F.spark_partition_id()), "ranges")
    else:
        values = values.withColumn("_range", F.lit(0))
    names = {total: "below", **{c: f"below_{c}" for c in also}}
    offsets, run = [], dict.fromkeys(names, 0)
    for row in sorted(values.groupBy("_range").agg(*(F.sum(c).alias(c) for c in names)).collect(), key=lambda r: r["_range"], reverse=not ascending):
        offsets.append((row["_range"], *(run[c] for c in names)))
        run = {c: run[c] + row[c] for c in names}
    schema = "_range int, " + ", ".join(f"`_offset_{c}` long" for c in names)
    table = values.sparkSession.createDataFrame(offsets or [(0, *(0 for _ in names))], schema)
    order = F.col("value").asc() if ascending else F.col("value").desc()
    w = Window.partitionBy("_range").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    inside = values.select("*", *(F.coalesce(F.sum(c).over(w), F.lit(0)).alias(f"_inside_{c}") for c in names))
    out = inside.join(F.broadcast(table), "_range")
    return out.select(*collapsed.columns, *((F.col(f"_inside_{c}") + F.col(f"_offset_{c}")).alias(n) for c, n in names.items()))


def midrank(total: str = "c") -> Column:
    return F.col("below") + (F.col(total) + 1) / 2
