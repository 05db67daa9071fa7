"""The Mann-Whitney U test over collapsed ranks, for two samples or for many."""

from __future__ import annotations

import math
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import ranks as R
from .tails import norm_sf_value

#: Rows above which the normal approximation is taken as good, and n1 * n2 up to which exact p are given.
LARGE, EXACT = 5000, 2500
#: Sums that one aggregation holds.
TOGETHER = 300

SCHEMA = "sample string, other string, n long, avg double, rank_sum double, u double, z double, p double, auc double, approx_ok boolean"


def exact_sf(u: float, n1: int, n2: int) -> float:
    """P(U >= u) without ties, from the number of ways to each value of U."""
    ways = [[0] * (n1 * n2 + 1) for _ in range(n1 + 1)]
    ways[0][0] = 1
    for _, j in enumerate(range(1, n1 + n2 + 1)):
        for k in range(min(n1, j), 0, -1):
            shift = j - k  # observations of the other sample below
            if shift > n2:
                continue
            row, before = ways[k], ways[k - 1]
            for x in range(n1 * n2, shift - 1, -1):
                row[x] += before[x - shift]
    total = sum(ways[n1])
    return sum(ways[n1][math.ceil(u - 1e-9) :]) / total


def _p(z: float, alternative: str) -> float:
    if math.isnan(z):
        return math.nan
    return {"two-sided": min(1.0, 2 * norm_sf_value(abs(z))), "greater": norm_sf_value(z), "less": norm_sf_value(-z)}[alternative]


def _test(a: str, b: str, n1: int, n2: int, avg: float, rank_sum: float, ties: float, alternative: str, correct_ties: bool, min_n: int, tied: bool, continuity: bool = False) -> tuple:
    """Ranks are among the n1 + n2 rows of both samples; ties is the sum of t^3 - t. With `continuity` U is
    taken half a unit nearer to its mean."""
    n = n1 + n2
    u = rank_sum - n1 * (n1 + 1) / 2
    var = n1 * n2 / 12 * ((n + 1) - (ties / (n * (n - 1)) if correct_ties and n > 1 else 0.0))
    gap = u - n1 * n2 / 2
    if continuity:
        gap = math.copysign(max(0.0, abs(gap) - 0.5), gap)
    z = gap / math.sqrt(var) if var > 0 else math.nan
    p = _p(z, alternative)
    if not tied and 0 < n1 * n2 <= EXACT:
        up, down = exact_sf(u, n1, n2), exact_sf(n1 * n2 - u, n1, n2)
        p = {"two-sided": min(1.0, 2 * min(up, down)), "greater": up, "less": down}[alternative]
    return (a, b, n1, avg, rank_sum, u, z, p, u / (n1 * n2) if n1 * n2 else math.nan, n > min_n)


def mann_whitney(df: DataFrame, sample: str, value: str, ties: str = "mid", order: str = "asc", alternative: str = "two-sided", multi: str = "auto", tie_correction: bool = True, min_n: int = LARGE, tiebreak: str | None = None, engine: str = "collapsed", continuity: bool = False) -> DataFrame:
    """A row for each sample: sample, other, n, avg, rank_sum, u, z, p, auc, approx_ok.

    ties='mid' gives tied rows their mean rank and corrects the variance; ties='arbitrary' ranks them by
    `tiebreak`, a column, over ranges of both. `continuity` corrects z by half a unit. multi: 'ovr' compares each sample with all others together, 'pairs' every two;
    'auto' is 'ovr'. Rows with a null sample or a null or NaN value are left out.
    engine='window' is the baseline: one window over all rows, so one task."""
    x = F.col(value).cast("double")
    used = df.where(F.col(sample).isNotNull() & x.isNotNull() & ~F.isnan(x)).select(F.col(sample).cast("string").alias("sample"), x.alias("value"), *([F.col(tiebreak).alias("tiebreak")] if tiebreak else []))
    last = (alternative, tie_correction, min_n, continuity)
    if engine == "window":
        return _by_window(used, ties, order, *last)
    if ties == "arbitrary":
        return _by_range(used, order, *last)
    spark, ascending = df.sparkSession, order == "asc"
    names = sorted(r[0] for r in used.select("sample").distinct().collect())
    counts = {f"c{i}": (F.col("sample") == s).cast("int") for i, s in enumerate(names)}
    collapsed = R.collapse(used, "value", {"c": F.lit(1), **counts})
    if multi == "pairs":
        return spark.createDataFrame(_pairs(R.with_below(collapsed, ascending=ascending, also=tuple(counts)), names, *last), SCHEMA)
    ranked = R.with_below(collapsed, ascending=ascending)
    return spark.createDataFrame(_finish(ranked, [(s, "rest", f"c{i}") for i, s in enumerate(names)], *last), SCHEMA)


def _pairs(ranked: DataFrame, names: list[str], *last) -> list[tuple]:
    """Every two samples from one ranked table: U of a against b adds up, for each value, a's rows times b's
    rows below and half of those beside."""
    c = lambda i: F.col(f"c{i}").cast("double")
    both = [(i, j) for i, j in combinations(range(len(names)), 2)]
    one = {}
    for k in range(0, len(names), TOGETHER):
        some = range(k, min(len(names), k + TOGETHER))
        one |= ranked.agg(*(x for i in some for x in (F.sum(f"c{i}").alias(f"n{i}"), F.sum(c(i) * F.col("value")).alias(f"v{i}")))).first().asDict()
    out = []
    for k in range(0, len(both), TOGETHER):
        some = both[k : k + TOGETHER]
        tied = lambda i, j: c(i) + c(j)
        row = ranked.agg(*(x for i, j in some for x in (F.sum(c(i) * (F.col(f"below_c{j}") + c(j) / 2)).alias(f"u{i}_{j}"), F.sum(F.pow(tied(i, j), 3) - tied(i, j)).alias(f"t{i}_{j}")))).first()
        for i, j in some:
            n1, n2, u, ties = one[f"n{i}"], one[f"n{j}"], row[f"u{i}_{j}"], row[f"t{i}_{j}"]
            for a, b, m1, m2, v, x in ((i, j, n1, n2, one[f"v{i}"], u), (j, i, n2, n1, one[f"v{j}"], n1 * n2 - u)):
                out.append(_test(names[a], names[b], m1, m2, v / m1, x + m1 * (m1 + 1) / 2, ties, *last[:3], ties > 0, last[3]))
    return out


def _by_range(used: DataFrame, order: str, alternative: str, tie_correction: bool, min_n: int, continuity: bool) -> DataFrame:
    """Ranks of (value, tiebreak) over ranges of both, however many rows share a value."""
    from ..resample.bootstrap import with_dense_id

    keyed = used.withColumn("_v", F.col("value") if order == "asc" else -F.col("value"))
    ranked = with_dense_id(keyed, ["_v", "tiebreak" if "tiebreak" in used.columns else "sample"], "r")
    rows = ranked.groupBy("sample").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("avg"), F.sum(F.col("r") + 1).cast("double").alias("rank_sum")).collect()
    n = sum(r["n"] for r in rows)
    out = [_test(r["sample"], "rest", r["n"], n - r["n"], r["avg"], r["rank_sum"], 0.0, alternative, tie_correction, min_n, True, continuity) for r in sorted(rows, key=lambda r: r["sample"])]
    return used.sparkSession.createDataFrame(out, SCHEMA)


def _finish(ranked: DataFrame, samples: list[tuple[str, str, str]], alternative: str, tie_correction: bool, min_n: int, continuity: bool = False) -> list[tuple]:
    c = F.col("c").cast("double")
    row = ranked.agg(
        F.sum("c").alias("n"), F.sum(c * c * c - c).alias("ties"),
        *(f(F.col(k)).alias(f"{m}_{k}") for _, _, k in samples for m, f in (("n", F.sum), ("r", lambda x: F.sum(x * R.midrank())), ("v", lambda x: F.sum(x * F.col("value"))))),
    ).first()
    out = []
    for s, other, k in samples:
        n1 = row[f"n_{k}"] or 0
        if n1:
            out.append(_test(s, other, n1, row["n"] - n1, row[f"v_{k}"] / n1, row[f"r_{k}"], row["ties"], alternative, tie_correction, min_n, row["ties"] > 0, continuity))
    return out


def _by_window(used: DataFrame, ties: str, order: str, alternative: str, tie_correction: bool, min_n: int, continuity: bool) -> DataFrame:
    direction = F.col("value").asc() if order == "asc" else F.col("value").desc()
    if ties == "mid":
        w = Window.orderBy(direction)
        ranked = used.withColumn("t", F.count(F.lit(1)).over(Window.partitionBy("value")).cast("double")).withColumn("r", F.rank().over(w) + (F.col("t") - 1) / 2)
    else:
        keys = [direction, *([F.col("tiebreak")] if "tiebreak" in used.columns else [F.col("sample")])]
        ranked = used.withColumn("t", F.lit(1.0)).withColumn("r", F.row_number().over(Window.orderBy(*keys)).cast("double"))
    rows = ranked.groupBy("sample").agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("avg"), F.sum("r").alias("rank_sum"), F.sum(F.col("t") * F.col("t") - 1).alias("ties")).collect()
    n, tied = sum(r["n"] for r in rows), sum(r["ties"] for r in rows)
    out = [_test(r["sample"], "rest", r["n"], n - r["n"], r["avg"], r["rank_sum"], tied, alternative, tie_correction, min_n, tied > 0 or ties != "mid", continuity) for r in sorted(rows, key=lambda r: r["sample"])]
    return used.sparkSession.createDataFrame(out, SCHEMA)


def kruskal_wallis(df: DataFrame, sample: str, value: str) -> tuple[float, int, float]:
    """(H, degrees of freedom, p) with the tie correction."""
    from .tails import chi2_sf

    rows = mann_whitney(df, sample, value, multi="ovr").collect()
    n = sum(r["n"] for r in rows)
    x = F.col(value).cast("double")
    used = df.where(F.col(sample).isNotNull() & x.isNotNull() & ~F.isnan(x)).groupBy(x.alias("v")).count()
    ties = used.agg(F.sum(F.pow(F.col("count").cast("double"), 3) - F.col("count"))).first()[0] or 0.0
    h = 12 / (n * (n + 1)) * sum(r["rank_sum"] ** 2 / r["n"] for r in rows) - 3 * (n + 1)
    h /= 1 - ties / (n**3 - n) if ties < n**3 - n else math.inf
    return h, len(rows) - 1, chi2_sf(h, len(rows) - 1)


def binned_u(df: DataFrame, sample: str, value: str, first: str, second: str, edges: list[float]) -> tuple[float, float]:
    """Bounds of U of `first` against `second` from counts in fixed bins: one pass, no ordering. In a bin
    all pairs count for neither (lower) or for the first sample (upper)."""
    x = F.col(value).cast("double")
    b = F.size(F.filter(F.array(*map(F.lit, map(float, edges))), lambda e: e <= x))
    rows = df.where(F.col(sample).isin(first, second) & x.isNotNull() & ~F.isnan(x)).groupBy(b.alias("b")).agg(F.count_if(F.col(sample) == first).alias("p"), F.count_if(F.col(sample) == second).alias("q")).collect()
    below = low = high = 0
    for r in sorted(rows, key=lambda r: r["b"]):
        low += r["p"] * below
        high += r["p"] * (below + r["q"])
        below += r["q"]
    return float(low), float(high)
