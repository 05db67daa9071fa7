"""Random numbers as pure functions of a seed and a counter, equal in every engine with 64-bit integers.

Two affine maps and two fifth powers modulo the prime 2^31 - 1. Since 5 has no common factor with p - 1,
the map is a bijection of the counters, so over a whole period every value comes once."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values of the generator.
P = 2_147_483_647
A1, C1, A2 = 48_271, 11, 69_621
#: Counters and row numbers for which the period is ample; beyond it use the hashed generator.
PORTABLE_LIMIT = 100_000_000


def _mod(x: Column) -> Column:
    return F.pmod(x, F.lit(P).cast("long"))


def _fifth(x: Column) -> Column:
    two = _mod(x * x)
    return _mod(_mod(two * two) * x)


def uniform_int(counter: Column, seed: int) -> Column:
    """A value of 0 to P - 1 for each counter."""
    a = _fifth(_mod(counter.cast("long") * A1 + C1))
    return _fifth(_mod(a * A2 + int(seed)))


def uniform_u01(counter: Column, seed: int) -> Column:
    return uniform_int(counter, seed) / F.lit(float(P))


def uniform_array(counter, seed: int):
    """uniform_int() of a numpy array of counters."""
    import numpy as np

    def fifth(x):
        two = x * x % P
        return two * two % P * x % P

    return fifth((fifth((np.asarray(counter, np.int64) * A1 + C1) % P) * A2 + int(seed)) % P)


def below(counter: Column, seed: int, n: int) -> Column:
    """A whole number of 0 to n - 1, in integers only."""
    x = uniform_int(counter, seed) * F.lit(int(n)).cast("long")
    return F.call_function("div", x, F.lit(P).cast("long"))


def below_sql(counter: str, seed: int, n: int | str) -> str:
    """below() in SQL for engines with `//` on 64-bit integers."""
    return f"({uniform_sql(counter, seed)} * {n} // {P})"


def uniform_sql(counter: str, seed: int) -> str:
    """uniform_int() in SQL for engines with `%` on 64-bit integers."""

    def fifth(x: str) -> str:
        two = f"((({x}) * ({x})) % {P})"
        return f"((({two} * {two}) % {P}) * ({x}) % {P})"

    return fifth(f"(({fifth(f'((({counter})::BIGINT * {A1} + {C1}) % {P})')} * {A2} + {int(seed)}) % {P})")


def hashed_int(n: int, seed: int, *keys) -> Column:
    """A whole number of 0 to n - 1 from a 64-bit hash, for designs beyond the portable period. The high 52
    bits are scaled, so n must stay under 2^50."""
    if n >= 1 << 50:
        raise ValueError("n is too large for the hashed generator")
    high = F.shiftrightunsigned(F.xxhash64(F.lit(int(seed)), *keys), 12)
    return F.floor(high / F.lit(float(1 << 52)) * F.lit(float(n))).cast("long")


def uniformity_check(spark, n: int, seed: int, bins: int = 100) -> DataFrame:
    """(bin, n, chi2_over_df): how evenly the first n counters fall."""
    counts = spark.range(n).select(F.floor(uniform_u01(F.col("id"), seed) * bins).cast("int").alias("bin")).groupBy("bin").agg(F.count(F.lit(1)).alias("n"))
    chi2 = counts.agg((F.sum(F.pow(F.col("n") - n / bins, 2)) + (bins - F.count(F.lit(1))) * F.lit((n / bins) ** 2)).alias("x")).first()[0] / (n / bins) / (bins - 1)
    return counts.withColumn("chi2_over_df", F.lit(chi2))
