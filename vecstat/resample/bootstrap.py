"""Bootstrap: a design of (trial, row) drawn beforehand, joined once, aggregated by trial.

Statistics are sums of weighted states, so a row drawn several times in a trial costs one design row."""

from __future__ import annotations

import math
import warnings
from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import rng

#: Rows of a design that may be broadcast; larger ones are joined by a shuffle.
BROADCAST_DESIGN = 8_000_000
#: Cells (rows x trials) that a task weighs at a time.
CELLS = 2_000_000


@dataclass(frozen=True)
class Stat:
    """A statistic of weighted rows: sums of weight times each state, and what becomes of the sums."""

    states: Callable[[], list[Column]]
    final: Callable[..., Column]

    def __call__(self, w: Column) -> Column:
        return self.final(*(F.sum(w * s) for s in self.states()))


def _value(name: str) -> Column:
    return F.col(name).cast("double")


def stat_mean(value: str) -> Stat:
    return Stat(lambda: [_value(value), F.lit(1.0)], lambda s, n: F.try_divide(s, n))


def stat_ratio(num: str, den: str) -> Stat:
    return Stat(lambda: [_value(num), _value(den)], lambda a, b: F.try_divide(a, b))


def stat_variance(value: str) -> Stat:
    return Stat(lambda: [_value(value) * _value(value), _value(value), F.lit(1.0)], lambda q, s, n: F.try_divide(q - s * s / n, n - 1))


def _sizes(trials: int, size: int | Sequence[int]) -> list[int] | None:
    """The sizes of the trials where they differ. Trials of unequal size do not estimate one sampling
    distribution, so that is warned of."""
    if isinstance(size, int):
        return None
    sizes = [int(x) for x in size]
    if len(sizes) != trials:
        raise ValueError(f"{len(sizes)} sizes for {trials} trials")
    if len(set(sizes)) > 1:
        warnings.warn("trials of unequal size: their spread mixes sampling distributions", stacklevel=3)
    return sizes


def slots(spark, trials: int, size: int | Sequence[int]) -> DataFrame:
    """(trial_id, slot, i); size may be a list with one size for each trial."""
    if sizes := _sizes(trials, size):
        first = np.concatenate(([0], np.cumsum(sizes)[:-1])).tolist()
        plan = spark.createDataFrame([(k, n, i) for k, (n, i) in enumerate(zip(sizes, first, strict=True)) if n > 0], "trial_id long, n long, first long")
        return plan.select("trial_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1)).alias("slot"), "first").select("trial_id", "slot", (F.col("first") + F.col("slot")).alias("i"))
    n = F.lit(int(size)).cast("long")
    return spark.range(trials * size).select(F.call_function("div", F.col("id"), n).alias("trial_id"), F.pmod("id", n).alias("slot"), F.col("id").alias("i"))


def spare_slots(size: int, n_rows: int) -> int:
    """Slots to draw so that `size` distinct rows of n_rows are almost surely among them, up to half the table."""
    return int(math.floor(size / (1 - size / n_rows) + 10 * math.sqrt(size) + 20))


def design(spark, n_rows: int, trials: int, size: int | Sequence[int], seed: int = 42, first_id: int = 0, replacement: str = "slot") -> DataFrame:
    """(trial_id, slot, row_id): each slot draws a row independently ('slot'), or a trial's rows are
    distinct ('trial'): up to half the table drawn with room to spare, repeats dropped and the first `size`
    kept; beyond, the rows of the `size` smallest keyed numbers of each trial, which every row has."""
    if replacement == "trial":
        if not isinstance(size, int):
            raise ValueError("distinct rows are drawn for trials of one size")
        if size > n_rows:
            raise ValueError("a trial without repeats can't be larger than the table")
        if size > n_rows / 2:
            every = spark.range(trials * n_rows).select(F.call_function("div", F.col("id"), F.lit(n_rows).cast("long")).alias("trial_id"), F.pmod("id", F.lit(n_rows).cast("long")).alias("row_id"))
            key = rng.uniform_int(F.col("trial_id") * n_rows + F.col("row_id"), seed) if trials * n_rows <= rng.PORTABLE_LIMIT else F.xxhash64(F.lit(seed), "trial_id", "row_id")
            first = every.select("trial_id", (F.col("row_id") + first_id).alias("row_id"), key.alias("slot"))
        else:
            drawn = design(spark, n_rows, trials, spare_slots(size, n_rows), seed, first_id)
            first = drawn.groupBy("trial_id", "row_id").agg(F.min("slot").alias("slot"))
        ranked = first.withColumn("k", F.row_number().over(Window.partitionBy("trial_id").orderBy("slot", "row_id")))
        return ranked.where(F.col("k") <= size).select("trial_id", (F.col("k") - 1).cast("long").alias("slot"), "row_id")
    s = slots(spark, trials, size)
    portable = (trials * size if isinstance(size, int) else sum(size)) <= rng.PORTABLE_LIMIT and n_rows <= rng.PORTABLE_LIMIT
    row = rng.below(F.col("i"), seed, n_rows) if portable else rng.hashed_int(n_rows, seed, "trial_id", "slot")
    return s.select("trial_id", "slot", (row + first_id).alias("row_id"))


def run_design(df: DataFrame, row_id: str, plan: DataFrame, stats: dict[str, Stat], plan_rows: int) -> DataFrame:
    """(trial_id, a column for each statistic): the design collapsed to weights, joined, aggregated. The
    design is broadcast while its size allows it, so the table is scanned once and not shuffled."""
    weights = plan.groupBy("row_id", "trial_id").agg(F.count(F.lit(1)).cast("double").alias("w"))
    if plan_rows <= BROADCAST_DESIGN:
        weights = F.broadcast(weights)
    joined = df.join(weights, df[row_id] == weights["row_id"])
    return joined.groupBy("trial_id").agg(*(s(F.col("w")).alias(name) for name, s in stats.items()))


def bootstrap(df: DataFrame, row_id: str, stats: dict[str, Stat], trials: int = 1000, size: int | Sequence[int] | None = None, seed: int = 42, mode: str = "design", replacement: str = "slot") -> DataFrame:
    """Trials of each statistic. mode='design' needs dense ids 0..N-1 (with_dense_id makes them);
    mode='poisson' needs any unique key: each row has a Poisson weight in each trial; mode='blb' is the bag
    of little bootstraps. size: rows of a trial (default N), or a list with the rows of each trial, of
    which unequal ones are warned of."""
    if mode == "poisson":
        return poisson(df, row_id, stats, trials, seed)
    if mode == "blb":
        return little_bootstraps(df, row_id, stats, seed=seed, trials=trials)
    lo, hi, n = df.agg(F.min(row_id), F.max(row_id), F.count(row_id)).first()
    if n == 0 or hi - lo + 1 != n:
        raise ValueError("row ids must be dense: use with_dense_id, or mode='poisson'")
    size = size or n
    return run_design(df, row_id, design(df.sparkSession, n, trials, size, seed, lo, replacement), stats, trials * size if isinstance(size, int) else sum(size))


def summary(trials: DataFrame, theta: str, size: int, n: int, theta_hat: float | None = None, level: float = 0.95) -> DataFrame:
    """One row: m, mean, sd_trials, se_full = sd_trials sqrt(size / n), median, lo, hi, bias."""
    a = (1 - level) / 2
    return trials.agg(
        F.count(theta).alias("m"), F.avg(theta).alias("mean"), F.stddev_samp(theta).alias("sd_trials"),
        (F.stddev_samp(theta) * math.sqrt(size / n)).alias("se_full"), F.percentile(theta, F.lit(0.5)).alias("median"),
        F.percentile(theta, F.lit(a)).alias("lo"), F.percentile(theta, F.lit(1 - a)).alias("hi"),
        (F.avg(theta) - F.lit(theta_hat)).alias("bias"),
    )


def poisson_steps(limit: int = rng.P) -> list[int]:
    """The numbers of 0 to limit - 1 from which a Poisson(1) weight is at least 1, 2, ...: inversion, as far
    as the generator's numbers tell weights apart."""
    out, acc, k = [], 0.0, 0
    while True:
        acc += math.exp(-1) / math.factorial(k)
        step = math.ceil(acc * limit)
        if step >= limit or (out and step == out[-1]):
            return out
        out.append(step)
        k += 1


def _weighed(df: DataFrame, key: str, stats: dict[str, Stat], trials: int, weights: Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]], groups: int) -> DataFrame:
    """(trial_id, statistics) of weights(keys) -> (group of each row, rows x trials weights); the trial_id is
    group * trials + trial. A task adds up its own groups x trials x states cells; only those are shuffled."""
    states = [(name, s.states()) for name, s in stats.items()]
    flat = [c for _, cs in states for c in cs]
    source = df.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("_k"), *(c.cast("double").alias(f"s{i}") for i, c in enumerate(flat)))
    rows, k = max(1, CELLS // trials), len(flat)

    def run(batches):
        total = np.zeros((groups, trials, k))
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                part = batch.slice(at, rows)
                group, w = weights(np.asarray(part.column(0), np.int64))
                x = np.column_stack([np.nan_to_num(part.column(i + 1).to_numpy(zero_copy_only=False)) for i in range(k)])
                for g in np.unique(group):
                    total[g] += w[group == g].T @ x[group == g]
        g, t = np.divmod(np.arange(groups * trials), trials)
        yield pa.RecordBatch.from_arrays([pa.array(g * trials + t), *(pa.array(total[:, :, i].ravel()) for i in range(k))], ["trial_id", *(f"s{i}" for i in range(k))])

    schema = "trial_id long, " + ", ".join(f"s{i} double" for i in range(k))
    sums = source.mapInArrow(run, schema).groupBy("trial_id").agg(*(F.sum(f"s{i}").alias(f"s{i}") for i in range(k)))
    out, at = [], 0
    for name, cs in states:
        out.append(stats[name].final(*(F.col(f"s{at + i}") for i in range(len(cs)))).alias(name))
        at += len(cs)
    return sums.select("trial_id", *out)


def poisson(df: DataFrame, key: str, stats: dict[str, Stat], trials: int, seed: int = 42) -> DataFrame:
    """No design and no dense ids: each row has a Poisson(1) weight in each trial, a function of its whole
    key and the trial. Tasks add up trial by trial, so what is shuffled is trials x tasks."""
    steps = np.array(poisson_steps())

    def weights(keys):
        u = rng.uniform_array((keys[:, None] * trials + np.arange(trials)) % rng.P, seed)
        return np.zeros(len(keys), np.int64), np.searchsorted(steps, u, side="right").astype(float)

    return _weighed(df, key, stats, trials, weights, 1)


def poisson_spread(df: DataFrame, value: str, trials: int = 200, seed: int = 7) -> float:
    """The standard error of a mean by the Poisson bootstrap over a hashed row key."""
    keyed = df.select(value).withColumn("_k", F.monotonically_increasing_id())
    return poisson(keyed, "_k", {"t": stat_mean(value)}, trials, seed).agg(F.stddev_samp("t")).first()[0] or 0.0


def little_bootstraps(df: DataFrame, key: str, stats: dict[str, Stat], bags: int = 20, trials: int = 50, seed: int = 42) -> DataFrame:
    """(trial_id, ...): each row falls into one bag by its key; inside a bag a trial weighs rows as if the
    bag stood for the whole table (Poisson with mean `bags`, as a rounded normal). trial_id = bag * trials
    + t."""

    def weights(keys):
        counter = (keys[:, None] * trials + np.arange(trials)) % rng.P
        u1, u2 = (rng.uniform_array(counter, seed + 1) + 1) / (rng.P + 1), rng.uniform_array(counter, seed + 2) / rng.P
        z = np.sqrt(-2 * np.log(u1)) * np.cos(2 * math.pi * u2)
        return rng.uniform_array(keys % rng.P, seed) * bags // rng.P, np.maximum(0.0, np.rint(bags + math.sqrt(bags) * z))

    return _weighed(df, key, stats, trials, weights, bags)


def allocated(df: DataFrame, row_id: str, stats: dict[str, Stat], trials: int, size: int, seed: int = 42) -> DataFrame:
    """The same draws as mode='design' for designs too large to broadcast: the design is dealt to the rows
    by ranges of ids, so each side is shuffled once and no task sees more than a range."""
    lo, _, n = df.agg(F.min(row_id), F.max(row_id), F.count(row_id)).first()
    plan = design(df.sparkSession, n, trials, size, seed, lo)
    width = max(1, n // 512)
    cell = lambda c: F.floor((F.col(c) - lo) / width)
    weights = plan.groupBy("row_id", "trial_id").agg(F.count(F.lit(1)).cast("double").alias("w")).withColumn("_cell", cell("row_id"))
    joined = df.withColumn("_cell2", cell(row_id)).hint("shuffle_hash").join(weights, (F.col("_cell2") == F.col("_cell")) & (df[row_id] == weights["row_id"]))
    return joined.groupBy("trial_id").agg(*(s(F.col("w")).alias(name) for name, s in stats.items()))


def with_dense_id(df: DataFrame, order: list[str], name: str = "row_id") -> DataFrame:
    """Ids 0..N-1 in the given order, without a window over all rows: range partitions, their sizes as
    offsets, and numbers inside each."""
    from ..storage import landed

    ranged = landed(df.repartitionByRange(*order).withColumn("_p", F.spark_partition_id()), "dense")
    offset, run = [], 0
    for p, n in sorted(ranged.groupBy("_p").count().collect()):
        offset.append((p, run))
        run += n
    offsets = df.sparkSession.createDataFrame(offset or [(0, 0)], "_p int, _offset long")
    numbered = ranged.withColumn("_n", F.row_number().over(Window.partitionBy("_p").orderBy(*order)) - 1)
    return numbered.join(F.broadcast(offsets), "_p").withColumn(name, (F.col("_n") + F.col("_offset")).cast("long")).drop("_p", "_n", "_offset")
