"""Outcome shares, and how likely one table of counts is under another's shares."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .tails import chi2_sf


def outcome_shares(df: DataFrame, outcome: str, by: list[str] | None = None) -> DataFrame:
    """by..., outcome, n, p: the window runs over the few grouped rows only."""
    n = df.where(F.col(outcome).isNotNull()).groupBy(*(by or []), F.col(outcome).alias("outcome")).agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy(*(by or [F.lit(1)]))))


def multinomial_llr(observed: DataFrame, base: DataFrame, missing: str = "infinite", alpha: float = 0.5, orientation: str = "usual") -> DataFrame:
    """(llr, df, n_missing, p): twice the sum of n (ln p_observed - ln p_base) over the outcomes of
    observed (outcome, n) and base (outcome, p). It is at least 0, and 0 for equal shares.

    Outcomes that the base lacks: 'infinite' gives infinity, 'error' raises, 'drop' leaves them out,
    'smooth' adds alpha to each outcome of the base as if it had as many rows. n_missing counts their rows.
    orientation='printed' changes the sign (null and alternative exchanged)."""
    o = observed.groupBy("outcome").agg(F.sum("n").cast("double").alias("n"))
    b = base.groupBy("outcome").agg(F.sum("p").cast("double").alias("q"))
    both = o.join(b, "outcome", "full_outer").select("outcome", F.coalesce("n", F.lit(0.0)).alias("n"), F.coalesce("q", F.lit(0.0)).alias("q"))
    lost = (F.col("q") <= 0) & (F.col("n") > 0)
    if missing == "drop":
        both = both.where(~lost)
    t = both.agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("k"), F.sum(F.when(lost, F.col("n")).otherwise(0.0)).alias("gone"), F.count_if((F.col("q") > 0) | (F.col("n") > 0)).alias("cells")).first()
    gone = t["gone"] or 0.0
    if missing == "error" and gone:
        raise ValueError(f"{gone:g} rows have outcomes that the base lacks")
    total, k = t["total"] or 0.0, t["k"]
    q = (F.col("q") * F.lit(total) + alpha) / (total + alpha * k) if missing == "smooth" else F.col("q")
    value = both.where("n > 0").agg(F.sum(F.when(q > 0, F.col("n") * (F.ln(F.col("n") / F.lit(total or 1.0)) - F.ln(q))).otherwise(F.lit(float("inf"))))).first()[0] or 0.0
    g, dof = 2 * value, max(0, t["cells"] - 1)
    sign = -1.0 if orientation == "printed" else 1.0
    return observed.sparkSession.createDataFrame([(sign * g, dof, int(gone), 0.0 if math.isinf(g) else chi2_sf(g, dof))], "llr double, df int, n_missing long, p double")


def g_test(df: DataFrame, outcome: str, predicate: Column) -> DataFrame:
    """multinomial_llr of the rows that satisfy the predicate against all rows."""
    return multinomial_llr(outcome_shares(df.where(predicate), outcome).select("outcome", "n"), outcome_shares(df, outcome).select("outcome", "p"))


def lift_test(df: DataFrame, attribute: str, predicate: Column) -> DataFrame:
    """attribute, n, n_sub, p, p_sub, lift: shares in the subpopulation against all rows, in one pass."""
    n = df.where(F.col(attribute).isNotNull()).groupBy(F.col(attribute).alias("attribute")).agg(F.count(F.lit(1)).alias("n"), F.count_if(predicate).alias("n_sub"))
    w = Window.partitionBy(F.lit(1))
    shares = n.withColumn("p", F.col("n") / F.sum("n").over(w)).withColumn("p_sub", F.try_divide(F.col("n_sub"), F.sum("n_sub").over(w)))
    return shares.withColumn("lift", F.try_divide(F.col("p_sub"), F.col("p")))


def multinomial_logpmf(counts: dict, shares: dict) -> float:
    """The log-probability of a table of counts, coefficient included."""
    n = sum(counts.values())
    total = math.lgamma(n + 1)
    for outcome, c in counts.items():
        p = shares.get(outcome, 0.0)
        if c and p <= 0:
            return -math.inf
        total += (c * math.log(p) if c else 0.0) - math.lgamma(c + 1)
    return total
