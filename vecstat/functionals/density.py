"""Densities as objects: a name, parameters and an expression for the log-density."""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _c(x) -> Column:
    return x if isinstance(x, Column) else F.col(x)


class Density:
    """log(x) is the log-density of a column. `d1 + d2` is the joint log-density of independent parts (pass
    a pair of columns); `d1 - d2` a log ratio, both usable wherever a density is."""

    def __init__(self, name: str, log: Callable[[Column], Column], n_params: int = 0, **params):
        self.name, self._log, self.n_params, self.params = name, log, n_params, params

    def log(self, x) -> Column:
        return self._log(x if isinstance(x, tuple) else _c(x))

    def __add__(self, other: Density) -> Density:
        return Density(f"{self.name}+{other.name}", lambda xy: self.log(xy[0]) + other.log(xy[1]), self.n_params + other.n_params)

    def __sub__(self, other: Density) -> Density:
        return Density(f"{self.name}-{other.name}", lambda x: self.log(x) - other.log(x), self.n_params - other.n_params)

    @classmethod
    def normal(cls, mu: float, sd: float) -> Density:
        return cls("normal", lambda x: F.lit(-0.5 * math.log(2 * math.pi * sd * sd)) - (x - mu) * (x - mu) / (2 * sd * sd), 2, mu=mu, sd=sd)

    @classmethod
    def lognormal(cls, mu: float, sd: float) -> Density:
        return cls("lognormal", lambda x: F.when(x > 0, F.lit(-0.5 * math.log(2 * math.pi * sd * sd)) - F.ln(x) - (F.ln(x) - mu) * (F.ln(x) - mu) / (2 * sd * sd)).otherwise(F.lit(float("-inf"))), 2, mu=mu, sd=sd)

    @classmethod
    def exponential(cls, rate: float) -> Density:
        return cls("exponential", lambda x: F.when(x >= 0, F.lit(math.log(rate)) - rate * x).otherwise(F.lit(float("-inf"))), 1, rate=rate)

    @classmethod
    def poisson(cls, rate: float) -> Density:
        return cls("poisson", lambda x: x * math.log(rate) - rate - log_factorial(x), 1, rate=rate)

    @classmethod
    def bernoulli(cls, p: float) -> Density:
        return cls("bernoulli", lambda x: F.when(x == 1, F.lit(math.log(p))).otherwise(F.lit(math.log1p(-p))), 1, p=p)

    @classmethod
    def multinomial(cls, shares: dict) -> Density:
        """The log-probability of one outcome; -inf for an outcome without a share."""

        def log(x):
            out = F.lit(float("-inf"))
            for outcome, p in shares.items():
                out = F.when(x == outcome, F.lit(math.log(p))).otherwise(out)
            return out

        return cls("multinomial", log, len(shares) - 1, shares=shares)

    @classmethod
    def mvnormal(cls, mu, sigma) -> Density:
        """Of an array column, through the inverse Cholesky factor."""
        mu, low = np.asarray(mu, float), np.linalg.inv(np.linalg.cholesky(np.asarray(sigma, float)))
        const = float(np.log(np.diag(low)).sum() - 0.5 * len(mu) * math.log(2 * math.pi))

        def log(v):
            total = F.lit(const)
            for i in range(len(mu)):
                part = F.lit(0.0)
                for j in range(i + 1):
                    part = part + (v[j] - float(mu[j])) * float(low[i, j])
                total = total - part * part / 2
            return total

        return cls("mvnormal", log, len(mu) * (len(mu) + 3) // 2, mu=mu, sigma=sigma)

    @classmethod
    def custom(cls, log: Callable[[Column], Column], name: str = "custom", n_params: int = 0) -> Density:
        return cls(name, log, n_params)

    @classmethod
    def of_density(cls, density: Callable[[Column], Column], floor: float = 0.0, name: str = "custom") -> Density:
        """From a plain density; values under `floor` count as the floor (0: as -inf)."""

        def log(x):
            d = F.greatest(density(x), F.lit(float(floor)))
            return F.when(d > 0, F.ln(d)).otherwise(F.lit(float("-inf")))

        return cls(name, log)

    @classmethod
    def fit(cls, family: str, df: DataFrame, col: str) -> Density:
        """Maximum likelihood parameters, from one pass."""
        x = F.col(col).cast("double")
        x = F.when(~F.isnan(x), x)
        if family == "normal":
            return cls.normal(*df.agg(F.avg(x), F.stddev_pop(x)).first())
        if family == "lognormal":
            return cls.lognormal(*df.agg(F.avg(F.ln(x)), F.stddev_pop(F.ln(x))).first())
        if family == "exponential":
            return cls.exponential(1 / df.agg(F.avg(x)).first()[0])
        if family == "poisson":
            return cls.poisson(df.agg(F.avg(x)).first()[0])
        if family == "bernoulli":
            return cls.bernoulli(df.agg(F.avg(x)).first()[0])
        if family == "multinomial":
            rows = df.where(F.col(col).isNotNull()).groupBy(col).count().collect()
            n = sum(r[1] for r in rows)
            return cls.multinomial({r[0]: r[1] / n for r in rows})
        raise ValueError(f"no family {family}")


def log_factorial(x: Column) -> Column:
    """ln x! by Stirling's series, exact sums below 10."""
    small = F.array(*(F.lit(math.lgamma(i + 1)) for i in range(10)))
    n = x.cast("double")
    series = n * F.ln(n) - n + F.ln(2 * math.pi * n) / 2 + 1 / (12 * n) - 1 / (360 * n * n * n)
    return F.when(n < 10, F.element_at(small, (F.least(n, F.lit(9.0)) + 1).cast("int"))).otherwise(series)
