"""Array columns as vectors: expressions that stay inside whole-stage code generation.

Widths must agree; a mismatch raises instead of padding with nulls. A null vector gives null."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _c(x) -> Column:
    return x if isinstance(x, Column) else F.col(x)


def doubles(a) -> Column:
    return F.transform(_c(a), lambda x: x.cast("double"))


def _paired(a, b, f: Callable[[Column, Column], Column]) -> Column:
    a, b = _c(a), _c(b)
    return F.when(F.size(a) == F.size(b), F.zip_with(a, b, f)).when(a.isNotNull() & b.isNotNull(), F.raise_error(F.lit("vectors of different width")).cast("array<double>"))


def vec_add(a, b) -> Column:
    return _paired(a, b, lambda x, y: x + y)


def vec_sub(a, b) -> Column:
    return _paired(a, b, lambda x, y: x - y)


def vec_mul(a, b) -> Column:
    return _paired(a, b, lambda x, y: x * y)


def vec_div(a, b) -> Column:
    """Elementwise quotient; null where the divisor is 0."""
    return _paired(a, b, lambda x, y: F.try_divide(x, y))


def vec_scale(a, s) -> Column:
    s = s if isinstance(s, Column) else F.lit(float(s))
    return F.transform(_c(a), lambda x: x * s)


def _fold(a: Column) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda t, x: t + x)


def vec_dot(a, b) -> Column:
    return _fold(vec_mul(a, b))


def vec_sum_of(a) -> Column:
    return _fold(_c(a))


def vec_norm2(a) -> Column:
    return _fold(F.transform(_c(a), lambda x: x * x))


def vec_norm(a, p: float = 2) -> Column:
    if p == 2:
        return F.sqrt(vec_norm2(a))
    if p == 1:
        return _fold(F.transform(_c(a), F.abs))
    if p == float("inf"):
        return F.array_max(F.transform(_c(a), F.abs))
    return F.pow(_fold(F.transform(_c(a), lambda x: F.pow(F.abs(x), F.lit(p)))), 1.0 / p)


def vec_unit(a) -> Column:
    """Null for the zero vector."""
    n = vec_norm(a)
    return F.when(n > 0, F.transform(_c(a), lambda x: x / n))


def cosine(a, b) -> Column:
    """Null where either vector is zero."""
    return F.try_divide(vec_dot(a, b), vec_norm(a) * vec_norm(b))


def squared_norm_ratio(a, b) -> Column:
    """The dot product over the product of squared norms: a named variant that depends on scale."""
    return F.try_divide(vec_dot(a, b), vec_norm2(a) * vec_norm2(b))


def angle(a, b) -> Column:
    return F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), cosine(a, b))))


def vec_outer(a, b) -> Column:
    """a b' as a flat array, row by row."""
    b = _c(b)
    return F.flatten(F.transform(_c(a), lambda x: F.transform(b, lambda y: x * y)))


def vec_outer_upper(a) -> Column:
    """The upper triangle of a a', row by row."""
    a = _c(a)
    return F.flatten(F.transform(a, lambda x, i: F.transform(F.slice(a, i + 1, F.size(a)), lambda y: x * y)))


def vec_append(a, *values) -> Column:
    return F.concat(_c(a), F.array(*(v if isinstance(v, Column) else F.lit(float(v)) for v in values)))


def vec_poly(x, degree: int) -> Column:
    """(x, x^2, ..., x^degree)"""
    x = _c(x).cast("double")
    powers, out = x, []
    for _ in range(degree):
        out.append(powers)
        powers = powers * x
    return F.array(*out)


def vec_harmonics(t, period: float, harmonics: int) -> Column:
    """(sin, cos) of the first harmonics of a period."""
    t = _c(t).cast("double")
    return F.array(*(f(t * F.lit(2 * 3.141592653589793 * h / period)) for h in range(1, harmonics + 1) for f in (F.sin, F.cos)))


def array_place(entries: Column, size: int, fill: float = 0.0) -> Column:
    """Aggregate: a dense array from structs (position, value) with positions 0 to size - 1, sorted into
    place with `fill` for those that are missing. Two entries for one position, or one outside, raise."""
    got = F.collect_list(entries)
    at = F.transform(got, lambda e: e.getField("_p"))
    missing = F.transform(F.array_except(F.sequence(F.lit(0).cast("long"), F.lit(size - 1).cast("long")), at), lambda i: F.struct(i.alias("_p"), F.lit(float(fill)).alias("_v")))
    placed = F.sort_array(F.concat(got, missing))
    return F.when(F.size(placed) == size, F.transform(placed, lambda e: e.getField("_v"))).otherwise(F.raise_error(F.lit("positions repeat or lie outside")).cast("array<double>"))


def entry(position: Column | str, value: Column | str) -> Column:
    """An entry for array_place."""
    return F.struct(_c(position).cast("long").alias("_p"), _c(value).cast("double").alias("_v"))


def vec_aggregate(col: str, k: int, f=F.sum) -> Column:
    """Elementwise aggregate (sum by default) of vectors of width k, in one pass with partial results."""
    return F.array(*(f(F.col(col)[i]) for i in range(k)))


def vec_mean(col: str, k: int) -> Column:
    return vec_aggregate(col, k, F.avg)


def vec_min(col: str, k: int) -> Column:
    return vec_aggregate(col, k, F.min)


def vec_max(col: str, k: int) -> Column:
    return vec_aggregate(col, k, F.max)


def vec_nonzero(col: str, k: int) -> Column:
    """How many vectors are not 0 at each place."""
    return vec_aggregate(col, k, lambda x: F.count_if(x != 0))


def series(spark: SparkSession, lo: int, hi: int, name: str = "i") -> DataFrame:
    return spark.range(lo, hi + 1).withColumnRenamed("id", name)


#: Bodies of the SQL functions that register_sql() creates.
SQL_FUNCTIONS = {
    "vec_add": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "zip_with(a, b, (x, y) -> x + y)"),
    "vec_sub": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "zip_with(a, b, (x, y) -> x - y)"),
    "vec_scale": ("a ARRAY<DOUBLE>, s DOUBLE", "ARRAY<DOUBLE>", "transform(a, x -> x * s)"),
    "vec_dot": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (t, x) -> t + x)"),
    "vec_norm2": ("a ARRAY<DOUBLE>", "DOUBLE", "aggregate(transform(a, x -> x * x), 0D, (t, x) -> t + x)"),
    "vec_outer": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "ARRAY<DOUBLE>", "flatten(transform(a, x -> transform(b, y -> x * y)))"),
    "vec_cosine": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "try_divide(aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (t, x) -> t + x), sqrt(aggregate(transform(a, x -> x * x), 0D, (t, x) -> t + x)) * sqrt(aggregate(transform(b, x -> x * x), 0D, (t, x) -> t + x)))"),
    "array_place": ("entries ARRAY<STRUCT<p: BIGINT, v: DOUBLE>>, size INT, fill DOUBLE", "ARRAY<DOUBLE>", "transform(sequence(0L, CAST(size - 1 AS BIGINT)), i -> coalesce(try_element_at(map_from_entries(entries), i), fill))"),
    "z_score": ("x DOUBLE, mu DOUBLE, sd DOUBLE, n DOUBLE", "DOUBLE", "try_divide((x - mu) * sqrt(n), sd)"),
    "logpdf_normal": ("x DOUBLE, mu DOUBLE, sd DOUBLE", "DOUBLE", "-0.5D * ln(2 * pi() * sd * sd) - (x - mu) * (x - mu) / (2 * sd * sd)"),
}


def register_sql(spark: SparkSession) -> list[str]:
    """Registers the vector functions for use in SQL; Catalyst inlines their bodies."""
    for name, (arguments, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
    return sorted(SQL_FUNCTIONS)


class Vec:
    """Array columns with operators: a + b, a - b, 2 * a, a @ b."""

    def __init__(self, column):
        self.column = _c(column)

    def __add__(self, other):
        return Vec(vec_add(self.column, other.column))

    def __sub__(self, other):
        return Vec(vec_sub(self.column, other.column))

    def __mul__(self, s):
        return Vec(vec_mul(self.column, s.column) if isinstance(s, Vec) else vec_scale(self.column, s))

    __rmul__ = __mul__

    def __matmul__(self, other) -> Column:
        return vec_dot(self.column, other.column)
