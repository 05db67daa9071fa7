"""Likelihoods and log-likelihood ratios: sums of log-densities in one pass."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .density import Density
from .tails import chi2_sf


def _density(d: Density | Callable[[Column], Column]) -> Density:
    return d if isinstance(d, Density) else Density.custom(d)


def _value(df: DataFrame, col: str) -> tuple[DataFrame, Column]:
    if dict(df.dtypes)[col] in ("float", "double", "int", "bigint", "smallint") or dict(df.dtypes)[col].startswith("decimal"):
        x = F.col(col).cast("double")
        return df.where(x.isNotNull() & ~F.isnan(x)), x
    return df.where(F.col(col).isNotNull()), F.col(col)


def likelihood(df: DataFrame, col: str, density, by: list[str] | None = None) -> DataFrame:
    """by..., n, loglik"""
    df, x = _value(df, col)
    return df.groupBy(*(by or [])).agg(F.count(F.lit(1)).alias("n"), F.sum(_density(density).log(x)).alias("loglik"))


def llr(df: DataFrame, col: str, null, alt, by: list[str] | None = None, extra_params: int = 1) -> DataFrame:
    """by..., n, ll_null, ll_alt, llr, df, p: llr is twice the gain of `alt` over `null`, whose law for
    large n is chi-squared with `extra_params` degrees of freedom (p is null for a negative llr)."""
    df, x = _value(df, col)
    null, alt = _density(null), _density(alt)
    sums = df.groupBy(*(by or [])).agg(F.count(F.lit(1)).alias("n"), F.sum(null.log(x)).alias("ll_null"), F.sum(alt.log(x)).alias("ll_alt")).withColumn("llr", 2 * (F.col("ll_alt") - F.col("ll_null"))).withColumn("df", F.lit(extra_params))
    return with_chi2(sums, "llr", "df")


def with_chi2(few: DataFrame, stat: str, dof: str) -> DataFrame:
    """Adds p of a chi-squared statistic; for tables of few rows (one for each group)."""

    def run(frames):
        for f in frames:
            f["p"] = [chi2_sf(x, d) if x is not None and not math.isnan(x) and x >= 0 else None for x, d in zip(f[stat], f[dof], strict=True)]
            yield f

    return few.mapInPandas(run, few.withColumn("p", F.lit(None).cast("double")).schema)


def compare_models(df: DataFrame, col: str, models: list[Density]) -> DataFrame:
    """(model, n, loglik, n_params, aic, bic), every model in the same pass."""
    df, x = _value(df, col)
    row = df.agg(F.count(F.lit(1)).alias("n"), *(F.sum(m.log(x)).alias(f"l{i}") for i, m in enumerate(models))).first()
    n = row["n"]
    rows = [(m.name, n, row[f"l{i}"], m.n_params, 2 * m.n_params - 2 * row[f"l{i}"], m.n_params * math.log(max(n, 1)) - 2 * row[f"l{i}"]) for i, m in enumerate(models) if row[f"l{i}"] is not None]
    return df.sparkSession.createDataFrame(rows, "model string, n long, loglik double, n_params int, aic double, bic double")
