"""Jackknife replicates from totals minus a group's own state: one pass, no copies of the data."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: theta as a function of state columns (n, s, q): count, sum, sum of squares; or of named sums.
Theta = Callable[[dict[str, Column]], Column]

THETA: dict[str, Theta] = {
    "mean": lambda s: F.try_divide(s["s"], s["n"]),
    "variance": lambda s: F.try_divide(s["q"] - F.try_divide(s["s"] * s["s"], s["n"]), s["n"] - 1),
    "total": lambda s: s["s"],
}


def states(df: DataFrame, group: Column, sums: dict[str, Column]) -> DataFrame:
    return df.groupBy(group.alias("g")).agg(*(F.sum(c).alias(k) for k, c in sums.items()))


def value_sums(value: str) -> dict[str, Column]:
    x = F.col(value).cast("double")
    ok = x.isNotNull() & ~F.isnan(x)
    return {"n": F.when(ok, 1.0).otherwise(0.0), "s": F.when(ok, x).otherwise(0.0), "q": F.when(ok, x * x).otherwise(0.0)}


def replicates(df: DataFrame, group: Column, sums: dict[str, Column], theta: Theta) -> DataFrame:
    """(g, theta, theta_hat): theta without each group, and of all rows. The totals are one small row,
    broadcast to the group states."""
    st = states(df, group, sums)
    totals = df.agg(*(F.sum(c).alias(f"_{k}") for k, c in sums.items()))
    both = st.crossJoin(F.broadcast(totals))
    return both.select("g", theta({k: F.col(f"_{k}") - F.col(k) for k in sums}).alias("theta"), theta({k: F.col(f"_{k}") for k in sums}).alias("theta_hat"))


def jackknife(df: DataFrame, value: str, stat: str = "mean", groups: int | None = None, row_id: str | None = None, by: str | None = None, seed: int | None = None) -> DataFrame:
    """Replicates of a statistic with one group left out each time: `groups` groups of rows by id (hashed
    with a seed), or the values of `by`, or (neither) single rows of row_id."""
    if by:
        g = F.col(by)
    elif groups:
        g = F.pmod(F.xxhash64(F.lit(seed), F.col(row_id)) if seed is not None else F.col(row_id), F.lit(groups)).cast("long")
    else:
        g = F.col(row_id)
    return replicates(df, g, value_sums(value), THETA[stat])


def jackknife_summary(reps: DataFrame) -> DataFrame:
    """One row: g, theta_hat, mean, bias, se, sd_replicates."""
    n = F.count("theta")
    return reps.agg(n.alias("g"), F.max("theta_hat").alias("theta_hat"), F.avg("theta").alias("mean"), ((n - 1) * (F.avg("theta") - F.max("theta_hat"))).alias("bias"), F.sqrt((n - 1) * F.var_pop("theta")).alias("se"), F.stddev_samp("theta").alias("sd_replicates"))


def jackknife_ratio(df: DataFrame, num: str, den: str, group: Column) -> DataFrame:
    sums = {"a": F.col(num).cast("double"), "b": F.col(den).cast("double")}
    return replicates(df, group, sums, lambda s: F.try_divide(s["a"], s["b"]))


def jackknife_quantile(df: DataFrame, value: str, row_id: str, p: float = 0.5, groups: int = 20) -> DataFrame:
    """For a statistic without sums: the quantile of all groups but one from mergeable KLL sketches, one
    sketch for each group and a merge of g - 1 of them for each replicate."""
    part = df.groupBy(F.pmod(F.col(row_id), F.lit(groups)).cast("long").alias("g")).agg(F.kll_sketch_agg_double(F.col(value).cast("double")).alias("k"))
    others = part.select(F.col("g").alias("o"), "k")
    left = part.select("g").join(others, F.col("g") != F.col("o"))
    merged = left.groupBy("g").agg(F.collect_list("k").alias("ks"))
    fold = F.aggregate(F.slice("ks", 2, groups), F.element_at("ks", 1), lambda a, b: F.kll_sketch_merge_double(a, b))
    return merged.select("g", F.kll_sketch_get_quantile_double(fold, F.lit(p)).alias("theta"))


def naive_summary(df: DataFrame, value: str) -> DataFrame:
    """The plain mean, standard deviation and standard error."""
    x = F.col(value).cast("double")
    return df.agg(F.count(x).alias("n"), F.avg(x).alias("mean"), F.stddev_samp(x).alias("sd"), (F.stddev_samp(x) / F.sqrt(F.count(x))).alias("se"))


def robust_summary(df: DataFrame, value: str, trim: float = 0.05) -> DataFrame:
    """median, mad, trimmed and winsorised mean: a pass for the quantiles, one for the rest."""
    x = F.col(value).cast("double")
    lo, med, hi = df.agg(F.percentile(x, F.array(F.lit(trim), F.lit(0.5), F.lit(1 - trim)))).first()[0]
    inside = F.greatest(F.lit(lo), F.least(F.lit(hi), x))
    return df.agg(F.lit(med).alias("median"), F.percentile(F.abs(x - med), F.lit(0.5)).alias("mad"), F.avg(F.when((x >= lo) & (x <= hi), x)).alias("trimmed"), F.avg(inside).alias("winsorised"))


def window_totals(st: DataFrame, sums: list[str]) -> DataFrame:
    """The same totals by a window over the group states, for chaining."""
    w = Window.partitionBy(F.lit(1))
    return st.select("*", *(F.sum(k).over(w).alias(f"_{k}") for k in sums))
