"""Sums of products in one pass: plain aggregates for few columns, Arrow partials for many."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Up to this many columns the products are built-in sums in generated code.
SUMS_UP_TO = 12


@dataclass
class Gram:
    """n, the sum of x, and the sum of x x', about `shift` (subtracted before summing)."""

    n: float
    total: np.ndarray
    cross: np.ndarray
    shift: np.ndarray
    dropped: int = 0

    def about_zero(self) -> tuple[np.ndarray, np.ndarray]:
        s, t = self.shift, self.total
        return t + self.n * s, self.cross + np.outer(s, t) + np.outer(t, s) + self.n * np.outer(s, s)

    def covariance(self, ddof: int = 1) -> np.ndarray:
        return (self.cross - np.outer(self.total, self.total) / self.n) / (self.n - ddof)


def covariance_exprs(cols: list[F.Column]) -> list[F.Column]:
    """The same state from the engine's own covariances, whose partial results are merged about their means:
    one pass, and no digits lost to large means."""
    return [
        F.count(cols[0]).cast("double").alias("n"),
        *(F.avg(c).alias(f"t{i}") for i, c in enumerate(cols)),
        *(F.covar_pop(cols[i], cols[j]).alias(f"c{i}_{j}") for i, j in upper(len(cols))),
    ]


def from_covariances(row, k: int, dropped: int = 0) -> Gram:
    n, cross = row["n"] or 0.0, np.zeros((k, k))
    for i, j in upper(k):
        cross[i, j] = cross[j, i] = n * (row[f"c{i}_{j}"] or 0.0)
    return Gram(n, np.zeros(k), cross, np.array([row[f"t{i}"] or 0.0 for i in range(k)]), dropped)


def upper(k: int) -> list[tuple[int, int]]:
    return [(i, j) for i in range(k) for j in range(i, k)]


def sum_exprs(cols: list[F.Column], weight: F.Column | None = None, prefix: str = "") -> list[F.Column]:
    w = F.lit(1.0) if weight is None else weight
    return [
        F.sum(w).alias(f"{prefix}n"),
        *(F.sum(c * w).alias(f"{prefix}t{i}") for i, c in enumerate(cols)),
        *(F.sum(cols[i] * cols[j] * w).alias(f"{prefix}c{i}_{j}") for i, j in upper(len(cols))),
    ]


def from_row(row, k: int, shift: np.ndarray, dropped: int = 0, prefix: str = "") -> Gram:
    cross = np.zeros((k, k))
    for i, j in upper(k):
        cross[i, j] = cross[j, i] = row[f"{prefix}c{i}_{j}"] or 0.0
    return Gram(row[f"{prefix}n"] or 0.0, np.array([row[f"{prefix}t{i}"] or 0.0 for i in range(k)]), cross, shift, dropped)


def used_rows(cols: list[F.Column]) -> F.Column:
    """Rows with no null and no NaN among the columns."""
    ok = F.lit(True)
    for c in cols:
        ok = ok & c.isNotNull() & ~F.isnan(c)
    return ok


def centred_gram(df: DataFrame, cols: list[F.Column], weight: F.Column | None = None) -> Gram:
    """The Gram state about the means, from one scan. Few columns without weights use the engine's
    covariances; otherwise tasks sum about a mean of their own and their states are merged."""
    k, ok = len(cols), used_rows(cols)
    if k <= SUMS_UP_TO and weight is None:
        row = df.agg(*covariance_exprs([F.when(ok, c) for c in cols]), F.count_if(~ok).alias("dropped")).first()
        return from_covariances(row, k, row["dropped"])
    rows = df.select(F.when(ok, F.array(*cols)).alias("v"), (F.lit(1.0) if weight is None else weight).cast("double").alias("w"))

    def run(batches):
        state, dropped = None, 0
        for batch in batches:
            dropped += batch.column(0).null_count
            batch = batch.filter(batch.column(0).is_valid())
            if batch.num_rows:
                x, w = np.asarray(batch.column(0).flatten(), float).reshape(-1, k), np.asarray(batch.column(1), float)
                state = merged(state, _about_mean(x, w))
        yield _state_batch(state, dropped, k)

    def together(batches):
        state, dropped = None, 0
        for batch in batches:
            for row in batch.column(0).to_pylist():
                one = np.array(row)
                dropped += int(one[0])
                if one[1] > 0:
                    state = merged(state, (one[1], one[2 : k + 2], one[k + 2 :].reshape(k, k)))
        yield _state_batch(state, dropped, k)

    # the tasks' states meet in a few tasks first, so the driver gets a bounded number of them
    states = rows.mapInArrow(run, "s array<double>").repartition(32).mapInArrow(together, "s array<double>").collect()
    state, dropped = None, 0
    for (row,) in states:
        one = np.array(row)
        dropped += int(one[0])
        if one[1] > 0:
            state = merged(state, (one[1], one[2 : k + 2], one[k + 2 :].reshape(k, k)))
    n, mean, cross = state or (0.0, np.zeros(k), np.zeros((k, k)))
    return Gram(n, np.zeros(k), cross, mean, dropped)


def _about_mean(x: np.ndarray, w: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    n = w.sum()
    mean = w @ x / n if n else np.zeros(x.shape[1])
    d = x - mean
    return n, mean, (d * w[:, None]).T @ d


def merged(a, b):
    """Two states (n, mean, sums of products about the mean) as one."""
    if a is None or not a[0]:
        return b
    if b is None or not b[0]:
        return a
    n, gap = a[0] + b[0], b[1] - a[1]
    return n, a[1] + gap * (b[0] / n), a[2] + b[2] + np.outer(gap, gap) * (a[0] * b[0] / n)


def _state_batch(state, dropped: int, k: int) -> pa.RecordBatch:
    n, mean, cross = state or (0.0, np.zeros(k), np.zeros((k, k)))
    return pa.RecordBatch.from_arrays([pa.array([np.concatenate(([dropped, n], mean, cross.ravel())).tolist()], pa.list_(pa.float64()))], ["s"])


def gram(df: DataFrame, cols: list[F.Column | str], weight: F.Column | None = None, shift: np.ndarray | None = None) -> Gram:
    """The Gram state of numeric columns: one scan, one row to the driver. Rows with a null or NaN are
    left out and counted."""
    cols = [(F.col(c) if isinstance(c, str) else c).cast("double") for c in cols]
    k = len(cols)
    shift = np.zeros(k) if shift is None else np.asarray(shift, float)
    ok = used_rows(cols)
    if k <= SUMS_UP_TO:
        moved = [F.when(ok, c - float(s)) for c, s in zip(cols, shift, strict=True)]
        w = F.when(ok, F.lit(1.0) if weight is None else weight)
        row = df.agg(*sum_exprs(moved, w), F.count_if(~ok).alias("dropped")).first()
        return from_row(row, k, shift, row["dropped"])
    vector = df.select(F.array(*cols).alias("v"), (F.lit(1.0) if weight is None else weight).cast("double").alias("w"), ok.alias("ok"))
    dropped = vector.where(~F.col("ok")).count()
    return vector_gram(vector.where("ok"), "v", k, "w", shift, dropped)


def vector_gram(df: DataFrame, vector: str, k: int, weight: str | None = None, shift: np.ndarray | None = None, dropped: int = 0) -> Gram:
    """The Gram state of an array column of width k: a partial product for each task, summed cell by cell."""
    shift = np.zeros(k) if shift is None else np.asarray(shift, float)

    def run(batches):
        n, total, cross = 0.0, np.zeros(k), np.zeros((k, k))
        for batch in batches:
            x = np.asarray(batch.column(0).flatten(), float).reshape(batch.num_rows, -1)
            if x.shape[1:] != (k,):
                raise ValueError(f"vectors of width {x.shape[1:]}, not {k}")
            w = np.asarray(batch.column(1), float)
            x = x - shift
            n += w.sum()
            total += w @ x
            cross += (x * w[:, None]).T @ x
        cells = np.concatenate(([n], total, cross.ravel()))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cells))), pa.array(cells)], ["cell", "value"])

    source = df.select(F.transform(vector, lambda x: x.cast("double")).alias("v"), (F.lit(1.0) if weight is None else F.col(weight)).cast("double").alias("w"))
    out = np.zeros(1 + k + k * k)
    for cell, value in source.mapInArrow(run, "cell long, value double").groupBy("cell").agg(F.sum("value")).collect():
        out[cell] = value
    return Gram(out[0], out[1 : k + 1], out[k + 1 :].reshape(k, k), shift, dropped)


def approximate_means(df: DataFrame, cols: list[F.Column]) -> np.ndarray:
    """Column means for shifting sums: exact averages, cheap beside the products."""
    row = df.agg(*(F.avg(c.cast("double")) for c in cols)).first()
    return np.array([x or 0.0 for x in row])
