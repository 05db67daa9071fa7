"""Registration of query ids."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(oracle: str | None = None) -> Callable[[Query], Query]:
    """Registers a function under its name, with the SQL it must agree with."""

    def keep(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if oracle:
            ORACLES[f.__name__] = oracle
        return f

    return keep


def determinant(m: list[list[str]]) -> str:
    """A determinant written out as SQL, by expansion along the first row."""
    if len(m) == 1:
        return m[0][0]
    parts = []
    for j, x in enumerate(m[0]):
        minor = determinant([row[:j] + row[j + 1 :] for row in m[1:]])
        parts.append(f"{'-' if j % 2 else '+'} {x} * ({minor})")
    return " ".join(parts)


def cramer_sql(source: str, y: str, xs: dict[str, str], digits: int, by: str | None = None, r2_digits: int = 8) -> str:
    """Least squares with intercept in SQL: centred moments and Cramer's rule, an independent route. Gives
    [by,] name, beta, n, r2 in long form."""
    names = list(xs)
    cols = {**xs, "y": y}
    keys = list(cols)
    select = ", ".join(f"({e})::DOUBLE AS {k}" for k, e in cols.items())
    g = f"{by} AS g, " if by else "0 AS g, "
    moments = ", ".join(f"covar_pop({a}, {b}) AS c_{a}_{b}" for i, a in enumerate(keys) for b in keys[i:])
    c = lambda a, b: f"c_{a}_{b}" if keys.index(a) <= keys.index(b) else f"c_{b}_{a}"
    a = [[c(p, q) for q in names] for p in names]
    whole = determinant(a)
    beta = []
    for j, name in enumerate(names):
        swapped = [[c(p, "y") if k == j else a[i][k] for k in range(len(names))] for i, p in enumerate(names)]
        beta.append(f"({determinant(swapped)}) / ({whole}) AS b_{name}")
    means = ", ".join(f"avg({k}) AS m_{k}" for k in keys)
    r2 = "(" + " + ".join(f"b_{p} * {c(p, 'y')}" for p in names) + ") / nullif(c_y_y, 0)"
    intercept = "m_y - (" + " + ".join(f"b_{p} * m_{p}" for p in names) + ")"
    out = " UNION ALL ".join([f"SELECT g, 'intercept' AS name, {intercept} AS beta, n, {r2} AS r2 FROM f", *(f"SELECT g, '{p}', b_{p}, n, {r2} FROM f" for p in names)])
    head = f"g AS {by}, " if by else ""
    return f"""WITH d AS (SELECT {g}{select} FROM {source}), s AS (SELECT g, count(*) AS n, {means}, {moments} FROM d GROUP BY g),
f AS (SELECT *, {", ".join(beta)} FROM s)
SELECT {head}name, round(beta, {digits}) + 0.0 AS beta, n::BIGINT AS n, round(r2, {r2_digits}) + 0.0 AS r2 FROM ({out})"""
