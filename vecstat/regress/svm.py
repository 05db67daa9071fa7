"""Linear support vector machines and other smooth objectives by Newton steps with conjugate gradients.

Labels {0, 1} or {-1, 1} become signs. Two CG-solvable forms: the squared-hinge machine, whose Newton step
is one positive definite system over the current violators, and the least-squares machine, a single
system. All classes of a one-against-rest fit share every scan: their weights travel as one matrix."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .cg import conjugate_gradient


@dataclass
class LinearModel:
    """weights: classes x k; bias for each class. One row for a two-class model."""

    weights: np.ndarray
    bias: np.ndarray
    classes: list
    outer: list[int]

    def scores(self, vector: str | Column) -> list[Column]:
        v = F.col(vector) if isinstance(vector, str) else vector
        return [F.aggregate(F.zip_with(v, F.array(*map(F.lit, map(float, w))), lambda x, y: x * y), F.lit(float(b)), lambda t, x: t + x) for w, b in zip(self.weights, self.bias, strict=True)]

    def to_df(self, spark) -> DataFrame:
        rows = [(str(c), i, float(x)) for c, w, b in zip(self.classes, self.weights, self.bias, strict=True) for i, x in enumerate([*w, b])]
        return spark.createDataFrame(rows, "class string, idx int, w double")


def _partials(df: DataFrame, f: Callable[[np.ndarray, np.ndarray], np.ndarray], size: int) -> np.ndarray:
    """Sums f(x, label) over all rows: a partial array for each task, added cell by cell."""

    def run(batches):
        total = np.zeros(size)
        for batch in batches:
            if batch.num_rows:
                x = np.asarray(batch.column(0).flatten(), float).reshape(batch.num_rows, -1)
                total += f(np.c_[x, np.ones(len(x))], np.asarray(batch.column(1), float))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size)), pa.array(total)], ["cell", "value"])

    out = np.zeros(size)
    for cell, value in df.mapInArrow(run, "cell long, value double").groupBy("cell").agg(F.sum("value")).collect():
        out[cell] = value
    return out


def _rows(df: DataFrame, label: str, vector: str) -> DataFrame:
    return df.where(F.col(label).isNotNull() & F.col(vector).isNotNull()).select(F.transform(vector, lambda v: v.cast("double")).alias("x"), F.col(label).cast("double").alias("y"))


def svm_fit(df: DataFrame, label: str, vector: str, k: int, c: float = 1.0, method: str = "newton_cg", classes: list | None = None, tol: float = 1e-6, max_outer: int = 25) -> LinearModel:
    """Minimises |w|^2 / 2 + C / n sum max(0, 1 - y (w'x + b))^2 / 2 (newton_cg) or with (1 - y (w'x + b))^2
    (ls). `classes` gives a one-against-rest fit over those labels; otherwise a label above 0 is positive.

    A Newton step takes one scan for the gradients and violator Grams of all classes ((k+1)^2 cells each);
    its system is solved by CG on the driver. A line search keeps the objective falling."""
    data, m = _rows(df, label, vector).cache(), k + 1
    targets = [None] if classes is None else list(classes)
    w = np.zeros((len(targets), m))
    n = data.count()
    penal = np.eye(m)
    penal[k, k] = 1e-8  # the bias is all but free
    cells = m * m + m + 1

    def sign(y: np.ndarray, t) -> np.ndarray:
        return np.where(y > 0, 1.0, -1.0) if t is None else np.where(y == t, 1.0, -1.0)

    def states(w: np.ndarray, which: list[int]) -> np.ndarray:
        def f(x, y):
            out = []
            for i in which:
                s = sign(y, targets[i])
                gap = 1 - s * (x @ w[i])
                on = np.ones(len(x), bool) if method == "ls" else gap > 0
                z = x[on]
                out += [(z.T @ z).ravel(), -(z.T @ (s[on] * gap[on])), [gap[on] @ gap[on]]]
            return np.concatenate(out)

        return _partials(data, f, cells * len(which)).reshape(len(which), cells)

    outer = [0] * len(targets)
    active = list(range(len(targets)))
    value = lambda row, v: 0.5 * v @ penal @ v + 0.5 * c / max(n, 1) * row[-1]
    now = states(w, active)
    for _ in range(max_outer):
        steps, gradients = {}, {}
        for i, row in zip(active, now, strict=True):
            h = penal + c / max(n, 1) * row[: m * m].reshape(m, m)
            g = penal @ w[i] + c / max(n, 1) * row[m * m : -1]
            gradients[i] = g
            if np.abs(g).max() > tol:
                steps[i] = conjugate_gradient(h, -g, tol=1e-10, max_iter=4 * m, precondition=np.diag(h)).x
        active_rows = dict(zip(active, now, strict=True))
        active = [i for i in active if i in steps]
        if not active:
            break
        scale = dict.fromkeys(active, 1.0)
        for _ in range(12):
            trial = w.copy()
            for i in active:
                trial[i] = w[i] + scale[i] * steps[i]
            now = states(trial, active)
            worse = [i for i, row in zip(active, now, strict=True) if value(row, trial[i]) > value(active_rows[i], w[i]) + 1e-4 * scale[i] * gradients[i] @ steps[i]]
            if not worse:
                break
            for i in worse:
                scale[i] /= 2
        w = trial
        for i in active:
            outer[i] += 1
        if method == "ls":
            break
    data.unpersist()
    return LinearModel(w[:, :k], w[:, k], targets if classes is not None else [1], outer)


def svm_predict(df: DataFrame, model: LinearModel, vector: str) -> DataFrame:
    """df with `score` (of the winning class) and `pred`: 1 or 0 for two classes, else the class."""
    scores = model.scores(F.transform(vector, lambda v: v.cast("double")))
    if len(model.classes) == 1:
        return df.withColumn("score", scores[0]).withColumn("pred", (F.col("score") > 0).cast("int"))
    best = F.greatest(*scores)
    pick = F.lit(None)
    for s, c in zip(reversed(scores), reversed(model.classes), strict=True):
        pick = F.when(s == best, F.lit(c)).otherwise(pick)
    return df.withColumn("score", best).withColumn("pred", pick)


def label_table(df: DataFrame, models: dict[str, LinearModel], vector: str) -> DataFrame:
    """df with a boolean column for each named two-class model, from one pass."""
    v = F.transform(vector, lambda x: x.cast("double"))
    return df.select("*", *((m.scores(v)[0] > 0).alias(name) for name, m in models.items()))


def classification_report(df: DataFrame, label: str, pred: str) -> DataFrame:
    """(label, pred, n, share): the confusion table with each cell's share of its label."""
    n = df.groupBy(F.col(label).alias("label"), F.col(pred).alias("pred")).agg(F.count(F.lit(1)).alias("n"))
    total = n.groupBy(F.col("label").alias("_l")).agg(F.sum("n").alias("_t"))
    return n.join(total, n["label"].eqNullSafe(total["_l"])).select("label", "pred", "n", (F.col("n") / F.col("_t")).alias("share"))


def accuracy_and_margin(df: DataFrame, label: str, pred: str, score: str) -> DataFrame:
    """One row for a two-class model: n, accuracy, and the mean and least margin (the score on the label's
    side; negative where the decision is wrong)."""
    side = F.when(F.col(label) > 0, F.col(score)).otherwise(-F.col(score))
    return df.agg(F.count(F.lit(1)).alias("n"), F.avg((F.col(pred) == (F.col(label) > 0).cast("int")).cast("double")).alias("accuracy"), F.avg(side).alias("margin"), F.min(side).alias("least_margin"))


def newton_cg(grad_hess: Callable[[np.ndarray], tuple[float, np.ndarray, np.ndarray]], x0: np.ndarray, tol: float = 1e-8, max_outer: int = 50) -> tuple[np.ndarray, int]:
    """Minimises a smooth objective by its second-order expansion: grad_hess(x) gives value, gradient and
    Hessian; each step solves the quadratic model by CG, with step halving."""
    x = np.asarray(x0, float)
    value, g, h = grad_hess(x)
    for k in range(max_outer):
        if np.abs(g).max() <= tol:
            return x, k
        step = conjugate_gradient(h, -g, tol=1e-12, max_iter=4 * len(x)).x
        t = 1.0
        while t > 1e-6:
            new = grad_hess(x + t * step)
            if new[0] <= value + 1e-4 * t * (g @ step):
                break
            t /= 2
        x, (value, g, h) = x + t * step, new
    return x, max_outer


def logistic_fit(df: DataFrame, label: str, vector: str, k: int, l2: float = 1e-3) -> LinearModel:
    """Logistic regression as an instance of newton_cg: one scan an evaluation."""
    data, m = _rows(df, label, vector).cache(), k + 1
    n = max(1, data.count())

    def grad_hess(w):
        def f(x, y):
            p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
            y = (y > 0).astype(float)
            loss = -(y * np.log(np.clip(p, 1e-300, 1)) + (1 - y) * np.log(np.clip(1 - p, 1e-300, 1))).sum()
            return np.concatenate(([loss], x.T @ (p - y), ((x * (p * (1 - p))[:, None]).T @ x).ravel()))

        s = _partials(data, f, 1 + m + m * m) / n
        return s[0] + l2 / 2 * w @ w, s[1 : m + 1] + l2 * w, s[m + 1 :].reshape(m, m) + l2 * np.eye(m)

    w, outer = newton_cg(grad_hess, np.zeros(m))
    data.unpersist()
    return LinearModel(w[None, :k], w[k:], [1], [outer])
