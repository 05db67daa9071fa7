"""Conjugate gradients for symmetric positive definite systems: minimises x'Ax / 2 - b'x."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg.matrix import CoordMatrix, RowMatrix
from ..storage import landed
from .driver import IterativeDriver


class NotPositiveDefinite(ValueError):
    pass


@dataclass
class State:
    x: np.ndarray
    r: np.ndarray
    z: np.ndarray
    v: np.ndarray
    rz: float
    alpha: float = 0.0


def update_alpha(s: State, av: np.ndarray) -> float:
    """The step along v that minimises the quadratic."""
    curvature = float(s.v @ av)
    if curvature <= 0:
        raise NotPositiveDefinite(f"v'Av = {curvature:g}: the matrix is not positive definite")
    return s.rz / curvature


def update_x(s: State, alpha: float) -> np.ndarray:
    return s.x + alpha * s.v


def update_r(s: State, alpha: float, av: np.ndarray) -> np.ndarray:
    return s.r - alpha * av


def update_v(s: State, z: np.ndarray, rz: float) -> np.ndarray:
    """The next direction, conjugate to the ones before."""
    return z + rz / s.rz * s.v


@dataclass
class CGResult:
    x: np.ndarray
    history: list[tuple[int, float, float]] = field(default_factory=list)  # iteration, step length, |r|^2
    states: list[State] = field(default_factory=list)  # one for each iteration, where asked for

    @property
    def iterations(self) -> int:
        return self.history[-1][0] if self.history else 0

    def solution_df(self, spark) -> DataFrame:
        return spark.createDataFrame([(i, float(x)) for i, x in enumerate(self.x)], "idx long, x double")

    def states_df(self, spark) -> DataFrame:
        """(iter, x, r, v, alpha): the state row of each iteration."""
        rows = [(i, s.x.tolist(), s.r.tolist(), s.v.tolist(), float(s.alpha)) for i, s in enumerate(self.states)]
        return spark.createDataFrame(rows, "iter int, x array<double>, r array<double>, v array<double>, alpha double")

    def history_df(self, spark) -> DataFrame:
        return spark.createDataFrame(self.history, "iter int, alpha double, rr double")


def operator(a) -> Callable[[np.ndarray], np.ndarray]:
    """v -> A v for an array, a RowMatrix (one scan each) or a callable."""
    if isinstance(a, RowMatrix):
        return lambda v: a.matvec(v, out="array")
    return a if callable(a) else lambda v: np.asarray(a, float) @ v


def normal_operator(rows: RowMatrix, l2: float = 0.0) -> Callable[[np.ndarray], np.ndarray]:
    """v -> X'(Xv) + l2 v in one scan, without X'X: vectors of the width only come back."""
    k = rows.k

    def apply(v: np.ndarray) -> np.ndarray:
        shared = rows.df.sparkSession.sparkContext.broadcast(np.asarray(v, float))

        def run(batches):
            total = np.zeros(k)
            for batch in batches:
                x = np.asarray(batch.column(0).flatten(), float).reshape(batch.num_rows, -1)
                total += (x @ shared.value) @ x if batch.num_rows else 0.0
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(k)), pa.array(total)], ["idx", "value"])

        out = np.zeros(k)
        for i, value in rows.df.select("vector").mapInArrow(run, "idx long, value double").groupBy("idx").agg(F.sum("value")).collect():
            out[i] = value
        shared.destroy()
        return out + l2 * v

    return apply


@dataclass
class Metered:
    """An operator that counts its calls and the bytes that its results bring to the driver."""

    apply: Callable[[np.ndarray], np.ndarray]
    calls: int = 0
    bytes: int = 0

    def __call__(self, v: np.ndarray) -> np.ndarray:
        out = self.apply(v)
        self.calls, self.bytes = self.calls + 1, self.bytes + out.nbytes
        return out


def conjugate_gradient(a, b, x0=None, tol: float = 1e-10, abs_eps: float = 0.0, max_iter: int | None = None, precondition: np.ndarray | None = None, refresh: int = 50, keep_states: bool = False) -> CGResult:
    """Solves A x = b with all vectors on the driver. Stops at |r|^2 <= max(tol^2 |b|^2, abs_eps); after n
    iterations at the latest unless max_iter says otherwise; every `refresh` iterations the residual is
    computed anew. precondition: a positive diagonal to divide by (Jacobi). A direction of non-positive
    curvature raises NotPositiveDefinite. A v is computed once an iteration. keep_states keeps every
    iteration's state."""
    av, b = operator(a), np.asarray(b, float)
    x = np.zeros(len(b)) if x0 is None else np.asarray(x0, float).copy()
    d = np.ones(len(b)) if precondition is None else np.asarray(precondition, float)
    r = b - av(x) if x.any() else b.copy()
    limit = max(tol**2 * float(b @ b), abs_eps)
    history = [(0, 0.0, float(r @ r))]

    def step(s: State) -> State:
        w = av(s.v)
        alpha, n = update_alpha(s, w), len(history)
        x = update_x(s, alpha)
        r = b - av(x) if n % refresh == 0 else update_r(s, alpha, w)
        z = r / d
        rz = float(r @ z)
        history.append((n, alpha, float(r @ r)))
        new = State(x, r, z, update_v(s, z, rz), rz, alpha)
        if keep_states:
            states.append(new)
        return new

    z = r / d
    start = State(x, r, z, z, float(r @ z))
    states = [start] if keep_states else []
    driver = IterativeDriver(len(b) if max_iter is None else max_iter)
    end = driver.run(start, step, lambda _: history[-1][2] <= limit)
    return CGResult(end.x, history, states)


def conjugate_gradient_table(a: CoordMatrix, b: DataFrame, tol: float = 1e-10, max_iter: int = 50) -> tuple[DataFrame, DataFrame]:
    """The same with every vector in tables: b is (idx, val); gives (idx, x) and (iter, alpha, rr). A row
    of the state table is (idx, x, r, v); each step is written, which cuts the lineage, and two sums and
    one residual reach the driver."""
    spark = b.sparkSession
    state = landed(b.select(F.col("idx").cast("long").alias("idx"), F.lit(0.0).alias("x"), F.col("val").alias("r"), F.col("val").alias("v")), "cg-0")
    rr = bb = float(state.agg(F.sum(F.col("r") * F.col("r"))).first()[0] or 0.0)
    history = [(0, 0.0, rr)]
    for k in range(1, max_iter + 1):
        if rr <= tol**2 * bb:
            break
        av = a.matvec(state.select("idx", F.col("v").alias("val"))).withColumnRenamed("row_id", "idx").withColumnRenamed("value", "av")
        both = landed(state.join(av, "idx", "left").fillna(0.0, ["av"]), f"cg-av-{k}")
        curvature = float(both.agg(F.sum(F.col("v") * F.col("av"))).first()[0] or 0.0)
        if curvature <= 0:
            raise NotPositiveDefinite(f"v'Av = {curvature:g}: the matrix is not positive definite")
        alpha = rr / curvature
        moved = both.select("idx", (F.col("x") + alpha * F.col("v")).alias("x"), (F.col("r") - alpha * F.col("av")).alias("r"), "v")
        new = float(moved.agg(F.sum(F.col("r") * F.col("r"))).first()[0])
        state = landed(moved.withColumn("v", F.col("r") + (new / rr) * F.col("v")), f"cg-{k}")
        rr = new
        history.append((k, alpha, rr))
    return state.select("idx", "x"), spark.createDataFrame(history, "iter int, alpha double, rr double")
