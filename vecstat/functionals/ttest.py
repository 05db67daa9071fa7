"""t-tests from one pass of counts, means and variances."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tails import t_sf

SCHEMA = "sample1 string, sample2 string, n1 long, n2 long, m1 double, m2 double, t double, df double, p double"


def moments(df: DataFrame, sample: str, value: str) -> dict[str, tuple[int, float, float]]:
    x = F.col(value).cast("double")
    rows = df.where(F.col(sample).isNotNull() & x.isNotNull() & ~F.isnan(x)).groupBy(F.col(sample).cast("string").alias("s")).agg(F.count(F.lit(1)), F.avg(x), F.var_samp(x)).collect()
    return {r[0]: (r[1], r[2], r[3]) for r in rows}


def t_test(df: DataFrame, sample: str, value: str, first: str | None = None, second: str | None = None, equal_var: bool = False) -> DataFrame:
    """Two samples, Welch's form or (equal_var) Student's. A sample of one row gives a null t."""
    m = moments(df, sample, value)
    first, second = (first, second) if first is not None else sorted(m)[:2]
    (n1, m1, v1), (n2, m2, v2) = m[str(first)], m[str(second)]
    t = dof = math.nan
    if n1 > 1 and n2 > 1:
        if equal_var:
            dof = n1 + n2 - 2
            se2 = ((n1 - 1) * v1 + (n2 - 1) * v2) / dof * (1 / n1 + 1 / n2)
        else:
            se2 = v1 / n1 + v2 / n2
            dof = se2**2 / ((v1 / n1) ** 2 / (n1 - 1) + (v2 / n2) ** 2 / (n2 - 1)) if se2 else math.nan
        t = (m1 - m2) / math.sqrt(se2) if se2 > 0 else math.nan
    return df.sparkSession.createDataFrame([(str(first), str(second), n1, n2, m1, m2, t, float(dof), 2 * t_sf(abs(t), dof))], SCHEMA)


def t_test_one(df: DataFrame, value: str, mu0: float = 0.0) -> DataFrame:
    n, m, v = next(iter(moments(df.withColumn("_s", F.lit("all")), "_s", value).values()))
    t = (m - mu0) / math.sqrt(v / n) if n > 1 and v else math.nan
    return df.sparkSession.createDataFrame([("all", f"mu0={mu0}", n, 0, m, mu0, t, float(n - 1), 2 * t_sf(abs(t), n - 1))], SCHEMA)


def t_test_paired(df: DataFrame, a: str, b: str) -> DataFrame:
    return t_test_one(df.select((F.col(a) - F.col(b)).alias("d")), "d")
