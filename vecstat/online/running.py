"""Estimates that sharpen as more of the data is read: prefixes in hashed order with intervals."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..resample import rng

Z95 = 1.959963984540054
#: Groups whose sizes may be broadcast.
MOST_GROUPS = 1_000_000


def batches(df: DataFrame, key: str, steps: int, seed: int = 42) -> DataFrame:
    """df with `step`, 1 to steps: a random batch for each row by the portable generator."""
    return df.withColumn("step", (rng.below(F.col(key), seed, steps) + 1).cast("int"))


def running_mean(df: DataFrame, key: str, value: str, steps: int = 10, seed: int = 42, by: list[str] | None = None) -> DataFrame:
    """by..., step, n, mean, half_width: after each batch the mean so far and its 95 % half-width with the
    finite-population factor (0 at the end). One pass gives batch states; windows run over those few."""
    x = F.col(value).cast("double")
    st = batches(df, key, steps, seed).groupBy(*(by or []), "step").agg(F.count(x).alias("n"), F.sum(x).alias("s"), F.sum(x * x).alias("q"))
    parts = by or [F.lit(1)]
    upto = Window.partitionBy(*parts).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy(*parts)
    run = st.select(*(by or []), "step", F.sum("n").over(upto).alias("n"), F.sum("s").over(upto).alias("s"), F.sum("q").over(upto).alias("q"), F.sum("n").over(whole).alias("big_n"))
    var = F.greatest(F.lit(0.0), F.try_divide(F.col("q") - F.col("s") * F.col("s") / F.col("n"), F.col("n") - 1))
    fpc = F.try_divide(F.col("big_n") - F.col("n"), F.greatest(F.col("big_n") - 1, F.lit(1)))
    return run.select(*(by or []), "step", "n", (F.col("s") / F.col("n")).alias("mean"), (Z95 * F.sqrt(var / F.col("n") * fpc)).alias("half_width"))


def running_ols(df: DataFrame, key: str, x: str, y: str, steps: int = 10, seed: int = 42) -> DataFrame:
    """step, n, intercept, slope: the least-squares line over all batches so far."""
    a, b = F.col(x).cast("double"), F.col(y).cast("double")
    sums = {"n": F.count(F.lit(1)), "sx": F.sum(a), "sy": F.sum(b), "sxx": F.sum(a * a), "sxy": F.sum(a * b)}
    st = batches(df.where(a.isNotNull() & b.isNotNull()), key, steps, seed).groupBy("step").agg(*(v.alias(k) for k, v in sums.items()))
    upto = Window.partitionBy(F.lit(1)).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    run = st.select("step", *(F.sum(k).over(upto).alias(k) for k in sums))
    slope = F.try_divide(F.col("n") * F.col("sxy") - F.col("sx") * F.col("sy"), F.col("n") * F.col("sxx") - F.col("sx") * F.col("sx"))
    return run.withColumn("slope", slope).select("step", "n", ((F.col("sy") - F.col("slope") * F.col("sx")) / F.col("n")).alias("intercept"), "slope")


def rare_first(df: DataFrame, key: str, group: str, steps: int = 10, seed: int = 42) -> DataFrame:
    """df with `step`, rows of rare groups first: a group's rows all come in the first batches until its
    share is served, so that tail groups are complete early."""
    n = df.groupBy(F.col(group).alias("_g")).agg(F.count(F.lit(1)).alias("_n"))
    total = n.agg(F.sum("_n").alias("_t"), F.count(F.lit(1)).alias("_k"))
    few = n.limit(MOST_GROUPS + 1).count() <= MOST_GROUPS
    sizes = n.crossJoin(F.broadcast(total))
    joined = df.join(F.broadcast(sizes) if few else sizes, df[group].eqNullSafe(F.col("_g")))
    quota = F.greatest(F.lit(1), F.ceil(F.col("_n") / (F.col("_t") / F.col("_k")) * steps / F.lit(1)))
    span = F.least(F.lit(steps), quota).cast("long")
    u = rng.uniform_u01(F.col(key), seed)
    return joined.withColumn("step", (F.floor(u * span) + 1).cast("int")).drop("_g", "_n", "_t", "_k")
