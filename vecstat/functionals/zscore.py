"""z-scores against a target law, and how well data fit one."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def z_of(x: Column, mu, sd, n=1) -> Column:
    """(x - mu) sqrt(n) / sd; null for sd = 0."""
    lit = lambda v: v if isinstance(v, Column) else F.lit(float(v))
    return F.try_divide((x.cast("double") - lit(mu)) * F.sqrt(lit(n)), lit(sd))


def z_score(df: DataFrame, col: str, mu: float, sd: float, n: int = 1, out: str = "z") -> DataFrame:
    return df.withColumn(out, z_of(F.col(col), mu, sd, n))


def z_score_by(df: DataFrame, col: str, params: DataFrame, out: str = "z") -> DataFrame:
    """params: one row (mu, sd, n), broadcast to every row."""
    p = params.select(F.col("mu").alias("_mu"), F.col("sd").alias("_sd"), F.col("n").alias("_n")).limit(1)
    return df.crossJoin(F.broadcast(p)).withColumn(out, z_of(F.col(col), F.col("_mu"), F.col("_sd"), F.col("_n"))).drop("_mu", "_sd", "_n")


def describe(df: DataFrame, col: str, by: list[str] | None = None, quantiles=(0.25, 0.5, 0.75), exact: bool = True) -> DataFrame:
    x = F.col(col).cast("double")
    q = F.percentile if exact else lambda c, p: F.percentile_approx(c, p, 10_000)
    return df.groupBy(*(by or [])).agg(F.count(x).alias("n"), F.avg(x).alias("mean"), F.var_samp(x).alias("variance"), F.min(x).alias("least"), F.max(x).alias("greatest"), *(q(x, F.lit(p)).alias(f"q{int(p * 100)}") for p in quantiles))


def ks_distance(df: DataFrame, col: str, mu: float, sd: float) -> float:
    """The Kolmogorov-Smirnov distance: the greatest gap between the data's distribution and the normal law,
    over distinct values with the counts below them, so without a window over all rows."""
    from .ranks import collapse, with_below
    from .tails import norm_sf

    x = F.col(col).cast("double")
    ranked = with_below(collapse(df.where(x.isNotNull() & ~F.isnan(x)).select(x.alias("v")), "v", {"c": F.lit(1)}))
    n = ranked.agg(F.sum("c")).first()[0]
    if not n:
        return math.nan
    law = 1 - norm_sf((F.col("value") - F.lit(float(mu))) / F.lit(float(sd)))
    return ranked.agg(F.max(F.greatest(F.abs(F.col("below") / n - law), F.abs((F.col("below") + F.col("c")) / n - law)))).first()[0]


def fit_report(df: DataFrame, col: str, mu: float, sd: float) -> DataFrame:
    """Shares of values within 1, 2 and 3 sd, beside those of the normal law."""
    z = F.abs(z_of(F.col(col), mu, sd))
    row = df.agg(*(F.avg((z <= k).cast("double")) for k in (1, 2, 3))).first()
    return df.sparkSession.createDataFrame([(k, row[k - 1], math.erf(k / math.sqrt(2))) for k in (1, 2, 3)], "within int, share double, normal double")
