"""Ordinary least squares from sums of products: coefficients and R^2 in one pass."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..linalg import gram as G
from ..linalg.pinv import solve_scaled


@dataclass
class OLSResult:
    names: list[str]
    beta: np.ndarray
    n: int
    rank: int
    ssr: float  # explained sum of squares
    tss: float
    r2: float | None
    r2_uncentered: float | None
    condition: float
    std_error: np.ndarray
    dropped: int

    def t_values(self) -> np.ndarray:
        with np.errstate(divide="ignore", invalid="ignore"):
            return self.beta / self.std_error

    def to_df(self, spark) -> DataFrame:
        """(beta_idx, name, beta, std_error, n, rank, ssr, tss, r2)"""
        rows = [(i, name, float(b), float(e), self.n, self.rank, self.ssr, self.tss, self.r2) for i, (name, b, e) in enumerate(zip(self.names, self.beta, self.std_error, strict=True))]
        return spark.createDataFrame(rows, "beta_idx int, name string, beta double, std_error double, n long, rank int, ssr double, tss double, r2 double")


def from_gram(state: G.Gram, names: list[str], intercept: bool, l2: float = 0.0) -> OLSResult:
    """state: over (x..., y), the shift of its sums being near the means."""
    k, n = len(names), state.n
    if not n:
        nothing = np.full(k + intercept, np.nan)
        return OLSResult((["intercept"] if intercept else []) + names, nothing, 0, 0, 0.0, 0.0, None, None, np.nan, nothing, state.dropped)
    total, cross = state.about_zero()
    yy, sy = cross[k, k], total[k]
    if intercept:
        mean = state.total / n
        centred = state.cross - n * np.outer(mean, mean)
        a, b = centred[:k, :k] + l2 * np.eye(k), centred[:k, k]
        slope, rank, inverse = solve_scaled(a, b) if k else (np.zeros(0), 0, np.zeros((0, 0)))
        full_mean = total / n
        singular = rank < k
        if singular:  # least norm over the intercept too, as one system
            z = np.block([[np.array([[n]]), total[None, :k]], [total[:k, None], cross[:k, :k] + l2 * np.eye(k)]])
            beta, rank, inverse = solve_scaled(z, np.concatenate(([sy], cross[:k, k])))
            slope = beta[1:]
        else:
            beta, rank = np.concatenate(([full_mean[k] - slope @ full_mean[:k]], slope)), rank + 1
        tss = max(0.0, float(centred[k, k]))
        explained = float(2 * slope @ centred[:k, k] - slope @ centred[:k, :k] @ slope)
        r2 = explained / tss if tss > 0 else None
        if not singular:
            m = full_mean[:k]
            inverse = np.block([[np.array([[1 / n + m @ inverse @ m]]), -(m @ inverse)[None, :]], [-(inverse @ m)[:, None], inverse]])
        matrix, names = centred[:k, :k], ["intercept", *names]
    else:
        matrix = cross[:k, :k]
        beta, rank, inverse = solve_scaled(matrix + l2 * np.eye(k), cross[:k, k])
        explained, tss, r2 = float(beta @ cross[:k, k]), float(yy), None
    s = np.linalg.svd(matrix, compute_uv=False) if len(matrix) else np.ones(1)
    residual = max(0.0, tss - explained)
    sigma2 = residual / (n - rank) if n > rank else np.nan
    return OLSResult(names, beta, int(round(n)), rank, explained, tss, r2, explained / tss if not intercept and tss > 0 else None, float(s[0] / s[-1]) if s[-1] > 0 else np.inf, np.sqrt(np.clip(sigma2 * np.diag(inverse), 0, None)), state.dropped)


def ols(df: DataFrame, y: str | Column, x: list[str | Column], names: list[str] | None = None, intercept: bool = True, weights: str | None = None, l2: float = 0.0, center: bool = True) -> OLSResult:
    """Least squares of y on x. One scan gives coefficients and R^2 together, from sums about the means
    (`center`) or, to compare, about zero. Rows with a null or NaN are left out and counted.
    A collinear design gives the solution of least norm and its rank."""
    names = names or [c if isinstance(c, str) else f"x{i}" for i, c in enumerate(x)]
    cols = [(F.col(c) if isinstance(c, str) else c).cast("double") for c in [*x, y]]
    weight = F.col(weights).cast("double") if weights else None
    return from_gram((G.centred_gram if center else G.gram)(df, cols, weight), names, intercept, l2)


def ols_vector(df: DataFrame, y: str, vector: str, k: int, intercept: bool = True) -> OLSResult:
    """Least squares on an array column."""
    both = df.select(F.concat(F.transform(vector, lambda v: v.cast("double")), F.array(F.col(y).cast("double"))).alias("z"))
    return from_gram(G.vector_gram(both, "z", k + 1), [f"x{i}" for i in range(k)], intercept)


def ols_by(df: DataFrame, by: list[str], y: str | Column, x: list[str | Column], names: list[str] | None = None, intercept: bool = True) -> DataFrame:
    """A fit for each group from one scan: one shuffle of group states, each about its own means, solved where
    they are. Gives by..., beta_idx, name, beta, n, rank, r2."""
    names = names or [c if isinstance(c, str) else f"x{i}" for i, c in enumerate(x)]
    cols = [(F.col(c) if isinstance(c, str) else c).cast("double") for c in [*x, y]]
    k = len(cols)
    used = df.where(G.used_rows(cols))
    states = used.groupBy(*by).agg(*G.covariance_exprs(cols))
    schema = T.StructType([*(df.schema[c] for c in by), *T._parse_datatype_string("beta_idx int, name string, beta double, n long, rank int, r2 double").fields])

    def run(frames):
        import pandas as pd

        for frame in frames:
            rows = []
            for row in frame.to_dict("records"):
                fit = from_gram(G.from_covariances(row, k), names, intercept)
                rows += [(*(row[c] for c in by), i, m, float(b), fit.n, fit.rank, fit.r2) for i, (m, b) in enumerate(zip(fit.names, fit.beta, strict=True))]
            yield pd.DataFrame(rows, columns=schema.fieldNames())

    return states.mapInPandas(run, schema)


def polyfit(df: DataFrame, x: str | Column, y: str | Column, degree: int) -> OLSResult:
    """y on 1, z, ..., z^degree with z = (x - mean) / sd, which keeps the powers well scaled; `names` say
    so, and beta are for z."""
    c = (F.col(x) if isinstance(x, str) else x).cast("double")
    mean, sd = df.agg(F.avg(c), F.stddev_samp(c)).first()
    z = (c - F.lit(mean or 0.0)) / F.lit(sd or 1.0)
    return ols(df, y, [F.pow(z, F.lit(float(p))) for p in range(1, degree + 1)], [f"z^{p}" for p in range(1, degree + 1)])


def trend_design(t: str | Column, degree: int, period: float, harmonics: int) -> tuple[list[Column], list[str]]:
    c = (F.col(t) if isinstance(t, str) else t).cast("double")
    cols = [F.pow(c, F.lit(float(p))) for p in range(1, degree + 1)]
    names = [f"t^{p}" for p in range(1, degree + 1)]
    for h in range(1, harmonics + 1):
        w = F.lit(2 * np.pi * h / period)
        cols += [F.sin(c * w), F.cos(c * w)]
        names += [f"sin{h}", f"cos{h}"]
    return cols, names


def trend_fit(df: DataFrame, t: str | Column, y: str | Column, degree: int, period: float, harmonics: int) -> OLSResult:
    """A polynomial trend with a season of `harmonics` sine and cosine pairs."""
    cols, names = trend_design(t, degree, period, harmonics)
    return ols(df, y, cols, names)


def register_sql(spark) -> list[str]:
    """Grouped aggregates ols_coef(y, vector) and ols_r2(y, vector), intercept included, for groups that
    fit a worker; ols() and ols_by() are the ways without that bound."""
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    def design(y: pd.Series, vector: pd.Series):
        x = np.array([np.asarray(v, float) for v in vector])
        return np.c_[np.ones(len(x)), x], y.to_numpy(float)

    def ols_coef(y: pd.Series, vector: pd.Series) -> list:
        x, z = design(y, vector)
        return np.linalg.lstsq(x, z, rcond=None)[0].tolist()

    def ols_r2(y: pd.Series, vector: pd.Series) -> float:
        x, z = design(y, vector)
        e = z - x @ np.linalg.lstsq(x, z, rcond=None)[0]
        tss = ((z - z.mean()) ** 2).sum()
        return float(1 - (e @ e) / tss) if tss > 0 else float("nan")

    coef = pandas_udf(ols_coef, "array<double>", functionType=202)
    r2 = pandas_udf(ols_r2, "double", functionType=202)
    spark.udf.register("ols_coef", coef)
    spark.udf.register("ols_r2", r2)
    return ["ols_coef", "ols_r2"]
