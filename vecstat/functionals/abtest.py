"""A response compared between two arms, by the test that suits the metric."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .mannwhitney import mann_whitney
from .multinomial import multinomial_llr, outcome_shares
from .tails import norm_sf_value
from .ttest import moments, t_test

SCHEMA = "arm string, control string, n long, n_control long, response double, response_control double, lift double, stat double, p double"


def ab_test(df: DataFrame, arm: str, metric: str, kind: str = "rate", test: str | None = None, control: str | None = None) -> DataFrame:
    """kind: 'rate' (0/1 metric, pooled z), 'mean' (Welch), 'rank' (Mann-Whitney z), 'llr' (G of the arm's
    outcomes against the control's shares), 'boot' (difference of Poisson bootstrap means over its spread).
    lift is the arm's mean response over the control's."""
    arms = sorted(r[0] for r in df.where(F.col(arm).isNotNull()).select(F.col(arm).cast("string")).distinct().limit(3).collect())
    control, test = control or arms[0], test or next(a for a in arms if a != (control or arms[0]))
    m = moments(df, arm, metric) if kind != "llr" else {}
    row = None
    if kind == "llr":
        base, seen = (outcome_shares(df.where(F.col(arm).cast("string") == a), metric) for a in (control, test))
        g = multinomial_llr(seen.select("outcome", "n"), base.select("outcome", "p")).first()
        n = {r[0]: r[1] for r in df.groupBy(F.col(arm).cast("string")).count().collect()}
        return df.sparkSession.createDataFrame([(test, control, n[test], n[control], None, None, None, g["llr"], g["p"])], SCHEMA)
    (n1, m1, _), (n0, m0, _) = m[test], m[control]
    if kind == "rate":
        pooled = (n1 * m1 + n0 * m0) / (n1 + n0)
        se = math.sqrt(pooled * (1 - pooled) * (1 / n1 + 1 / n0))
        z = (m1 - m0) / se if se else math.nan
        row = (z, min(1.0, 2 * norm_sf_value(abs(z))))
    elif kind == "mean":
        t = t_test(df, arm, metric, test, control).first()
        row = (t["t"], t["p"])
    elif kind == "rank":
        two = df.where(F.col(arm).cast("string").isin(test, control))
        u = next(r for r in mann_whitney(two, arm, metric).collect() if r["sample"] == test)
        row = (u["z"], u["p"])
    elif kind == "boot":
        from ..resample.bootstrap import poisson_spread

        s1, s0 = (poisson_spread(df.where(F.col(arm).cast("string") == a), metric) for a in (test, control))
        z = (m1 - m0) / math.sqrt(s1**2 + s0**2) if s1 or s0 else math.nan
        row = (z, min(1.0, 2 * norm_sf_value(abs(z))))
    else:
        raise ValueError(f"no kind {kind}")
    return df.sparkSession.createDataFrame([(test, control, n1, n0, m1, m0, m1 / m0 if m0 else None, *map(float, row))], SCHEMA)
