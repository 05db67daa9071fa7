"""Least squares, conjugate gradients and support vector machines on the given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shapes import SHAPES, shape_vector
from ..linalg import gram as G
from ..regress import cg as CG
from ..regress import ols as O
from ..regress import svm as S
from ..rounding import stable
from ..tables import load
from .base import cramer_sql, query
from .matrices import embeddings


def long_form(spark: SparkSession, fit: O.OLSResult, digits: int) -> DataFrame:
    return fit.to_df(spark).select("name", stable("beta", digits).alias("beta"), "n", stable("r2", 8).alias("r2"))


@query(cramer_sql("lineitem", "l_extendedprice", {"l_quantity": "l_quantity", "l_discount": "l_discount", "l_tax": "l_tax"}, 4))
def ols_lineitem(spark, sf_dir):
    fit = O.ols(load(spark, sf_dir, "lineitem"), "l_extendedprice", ["l_quantity", "l_discount", "l_tax"])
    return long_form(spark, fit, 4)


@query(cramer_sql("part", "p_retailprice", {"p_partkey": "p_partkey", "p_size": "p_size"}, 6))
def ols_part(spark, sf_dir):
    return long_form(spark, O.ols(load(spark, sf_dir, "part"), "p_retailprice", ["p_partkey", "p_size"]), 6)


@query(cramer_sql("lineitem", "l_extendedprice", {"l_quantity": "l_quantity", "l_discount": "l_discount", "l_tax": "l_tax"}, 4, by="l_returnflag"))
def ols_by_flag(spark, sf_dir):
    fits = O.ols_by(load(spark, sf_dir, "lineitem"), ["l_returnflag"], "l_extendedprice", ["l_quantity", "l_discount", "l_tax"])
    return fits.select("l_returnflag", "name", stable("beta", 4).alias("beta"), "n", stable("r2", 8).alias("r2"))


@query("""SELECT round(regr_intercept(l_extendedprice, l_quantity), 6) + 0.0 AS intercept, round(regr_slope(l_extendedprice, l_quantity), 6) + 0.0 AS slope,
round(regr_r2(l_extendedprice, l_quantity), 9) + 0.0 AS r2, regr_count(l_extendedprice, l_quantity)::BIGINT AS n FROM lineitem""")
def ols_simple(spark, sf_dir):
    fit = O.ols(load(spark, sf_dir, "lineitem"), "l_extendedprice", ["l_quantity"])
    return spark.createDataFrame([(*(float(b) for b in fit.beta), fit.r2, fit.n)], "intercept double, slope double, r2 double, n long").select(stable("intercept").alias("intercept"), stable("slope").alias("slope"), stable("r2", 9).alias("r2"), "n")


@query(cramer_sql("(SELECT p_retailprice, (p_size - m) / s AS z FROM part, (SELECT avg(p_size) AS m, stddev_samp(p_size) AS s FROM part))", "p_retailprice", {"z1": "z", "z2": "z * z"}, 6).replace("'z1'", "'z^1'").replace("'z2'", "'z^2'"))
def poly_part(spark, sf_dir):
    return long_form(spark, O.polyfit(load(spark, sf_dir, "part"), "p_size", "p_retailprice", 2), 6)


DAYS = "(SELECT datediff('day', DATE '2024-01-01', ts::DATE) AS t, sum(value) AS total, count(*) AS n FROM events GROUP BY ALL)"


@query(cramer_sql(f"(SELECT t / 30.0::DOUBLE AS t, total FROM {DAYS})", "total", {"a1": "t", "a2": "t * t", "a3": "sin(2 * pi() * 1 / 0.23333333333333334 * t)", "a4": "cos(2 * pi() * 1 / 0.23333333333333334 * t)"}, 4, r2_digits=7).replace("'a1'", "'t^1'").replace("'a2'", "'t^2'").replace("'a3'", "'sin1'").replace("'a4'", "'cos1'"))
def ols_trend_events(spark, sf_dir):
    """Daily event value on a quadratic trend and a weekly season; time in months of 30 days."""
    daily = load(spark, sf_dir, "events").groupBy((F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")) / 30.0).alias("t")).agg(F.sum("value").alias("total"))
    return O.trend_fit(daily, "t", "total", 2, 7 / 30, 1).to_df(spark).select("name", stable("beta", 4).alias("beta"), "n", stable("r2", 7).alias("r2"))


MONTHS = "(SELECT (datediff('month', DATE '1992-01-01', o_orderdate::DATE)) / 12.0::DOUBLE AS t, sum(o_totalprice) / 1e6 AS total FROM orders GROUP BY ALL)"


@query(cramer_sql(MONTHS, "total", {"a1": "t", "a2": "sin(2 * pi() * 1 / 1.0 * t)", "a3": "cos(2 * pi() * 1 / 1.0 * t)"}, 6, r2_digits=7).replace("'a1'", "'t^1'").replace("'a2'", "'sin1'").replace("'a3'", "'cos1'"))
def ols_season_orders(spark, sf_dir):
    """Monthly order totals in millions on a linear trend and a yearly season; time in years."""
    months = (F.year("o_orderdate") - 1992) * 12 + F.month("o_orderdate") - 1
    monthly = load(spark, sf_dir, "orders").groupBy((months / 12.0).alias("t")).agg((F.sum("o_totalprice") / 1e6).alias("total"))
    return O.trend_fit(monthly, "t", "total", 1, 1.0, 1).to_df(spark).select("name", stable("beta", 6).alias("beta"), "n", stable("r2", 7).alias("r2"))


SCALED = {"x1": "1.0", "x2": "l_quantity / 50", "x3": "l_discount * 10", "x4": "l_tax * 10"}


def _cg_oracle() -> str:
    keys = list(SCALED)
    cols = ", ".join(f"({e})::DOUBLE AS {k}" for k, e in SCALED.items())
    m = ", ".join([*(f"avg({a} * {b}) AS c_{a}_{b}" for a in keys for b in keys), *(f"avg({a} * y) AS d_{a}" for a in keys)])
    a = [[f"c_{p}_{q}" for q in keys] for p in keys]
    parts = []
    for j in range(len(keys)):
        swapped = [[f"d_{p}" if k == j else a[i][k] for k in range(len(keys))] for i, p in enumerate(keys)]
        parts.append(f"SELECT {j}::BIGINT AS idx, round(({determinant_(swapped)}) / ({determinant_(a)}), 6) + 0.0 AS x FROM s")
    return f"WITH d AS (SELECT {cols}, (l_extendedprice / 50000)::DOUBLE AS y FROM lineitem), s AS (SELECT {m} FROM d) " + " UNION ALL ".join(parts)


def determinant_(m):
    from .base import determinant

    return determinant(m)


@query(_cg_oracle())
def cg_lineitem(spark, sf_dir):
    """The normal equations of lineitem (four scaled columns) by conjugate gradients."""
    li = load(spark, sf_dir, "lineitem")
    cols = [F.lit(1.0), F.col("l_quantity") / 50, F.col("l_discount") * 10, F.col("l_tax") * 10, F.col("l_extendedprice") / 50000]
    g = G.gram(li, cols)
    a = g.cross / g.n
    fit = CG.conjugate_gradient(a[:4, :4], a[:4, 4], tol=1e-13, max_iter=12)
    return fit.solution_df(spark).select("idx", stable("x").alias("x"))


def spd_system(spark: SparkSession, sf_dir: str, ridge: float = 0.01):
    e = load(spark, sf_dir, "embeddings")
    y = F.when(F.col("label") == 0, 1.0).otherwise(-1.0)
    g = G.vector_gram(e.select(F.concat(F.transform("embedding", lambda x: x.cast("double")), F.array(y)).alias("z")), "z", 65)
    a = g.cross / g.n
    return a[:64, :64] + ridge * np.eye(64), a[:64, 64]


def _cg_sql(mean: str, ridge: float, steps: int, tol: float, out: str) -> str:
    """Conjugate gradients over lists in a recursive query: `mean` is avg or sum, the Gram matrix's scale."""
    return f"""WITH RECURSIVE z AS MATERIALIZED (SELECT embedding::DOUBLE[] AS x, CASE WHEN label = 0 THEN 1.0 ELSE -1.0 END::DOUBLE AS y FROM embeddings), ix AS (SELECT unnest(range(1, 65)) AS i),
flat AS MATERIALIZED (SELECT row_number() OVER () AS r, x, y FROM z), cells AS (SELECT a.i AS i, b.i AS j, {mean}(x[a.i] * x[b.i]) + CASE WHEN a.i = b.i THEN {ridge} ELSE 0.0 END AS v FROM flat, ix a, ix b GROUP BY a.i, b.i),
a AS MATERIALIZED (SELECT list(r ORDER BY i) AS a FROM (SELECT i, list(v ORDER BY j) AS r FROM cells GROUP BY i)), b AS MATERIALIZED (SELECT list(v ORDER BY i) AS b FROM (SELECT i, {mean}(x[i] * y) AS v FROM flat, ix GROUP BY i)),
s(k, x, r, v, rr, t, bb) AS (
  SELECT 0, list_transform(b, lambda q: 0.0::DOUBLE), b, b, list_dot_product(b, b), 0.0::DOUBLE, list_dot_product(b, b) FROM b
  UNION ALL
  SELECT k + 1, nx, nr, list_transform(range(1, 65), lambda i: nr[i] + nrr / rr * v[i]), nrr, t2, bb FROM (
    SELECT *, list_dot_product(nr, nr) AS nrr FROM (
      SELECT *, list_transform(range(1, 65), lambda i: x[i] + t2 * v[i]) AS nx, list_transform(range(1, 65), lambda i: r[i] - t2 * w[i]) AS nr FROM (
        SELECT *, rr / list_dot_product(v, w) AS t2 FROM (SELECT s.*, list_transform(a.a, lambda row: list_dot_product(row, v)) AS w FROM s, a WHERE k < {steps} AND rr > {tol * tol} * bb)))))
{out}"""


_X_OUT = "SELECT (i - 1)::BIGINT AS idx, round(x[i], {digits}) + 0.0 AS x FROM (SELECT x, unnest(range(1, 65)) AS i FROM s WHERE k = (SELECT max(k) FROM s))"


@query(_cg_sql("avg", 0.01, 200, 1e-13, _X_OUT.format(digits=6)))
def cg_solution(spark, sf_dir):
    a, b = spd_system(spark, sf_dir)
    return CG.conjugate_gradient(a, b, tol=1e-13, max_iter=200).solution_df(spark).select("idx", stable("x").alias("x"))


@query(_cg_sql("avg", 0.01, 12, 0.0, "SELECT k::INTEGER AS iter, round(t, 5) + 0.0 AS alpha, round(rr, 8) + 0.0 AS rr FROM s"))
def cg_history(spark, sf_dir):
    """The first twelve iterations: step length and squared residual."""
    a, b = spd_system(spark, sf_dir)
    return CG.conjugate_gradient(a, b, tol=0.0, max_iter=12).history_df(spark).select("iter", stable("alpha", 5).alias("alpha"), stable("rr", 8).alias("rr"))


@query(_cg_sql("avg", 0.1, 200, 1e-13, _X_OUT.format(digits=4)))
def cg_table(spark, sf_dir):
    """A better conditioned system with every vector in tables."""
    from ..linalg.matrix import CoordMatrix

    a, b = spd_system(spark, sf_dir, 0.1)
    cells = spark.createDataFrame([(i, j, float(a[i, j])) for i in range(64) for j in range(64)], "i long, j long, v double")
    rhs = spark.createDataFrame([(i, float(x)) for i, x in enumerate(b)], "idx long, val double")
    return CG.conjugate_gradient_table(CoordMatrix(cells), rhs, tol=1e-8)[0].select("idx", stable("x", 4).alias("x"))


@query(_cg_sql("sum", 1.0, 200, 1e-13, _X_OUT.format(digits=5)))
def cg_normal_equations(spark, sf_dir):
    """(X'X + I) w = X'y by one scan an iteration, without X'X."""
    e = embeddings(spark, sf_dir)
    labels = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), F.when(F.col("label") == 0, 1.0).otherwise(-1.0).alias("val"))
    b = np.array([r[1] for r in sorted(e.rmatvec(labels).collect())])
    return CG.conjugate_gradient(CG.normal_operator(e, 1.0), b, tol=1e-9, max_iter=60).solution_df(spark).select("idx", stable("x", 5).alias("x"))


@query(_cg_sql("avg", 0.01, 8, 0.0, "SELECT k::INTEGER AS iter, round(x[1], 6) + 0.0 AS x0, round(r[1], 6) + 0.0 AS r0, round(v[1], 6) + 0.0 AS v0, round(t, 6) + 0.0 AS alpha FROM s"))
def cg_states(spark, sf_dir):
    """The state row of each of eight iterations, by its first components."""
    a, b = spd_system(spark, sf_dir)
    rows = CG.conjugate_gradient(a, b, tol=0.0, max_iter=8, keep_states=True).states_df(spark)
    return rows.select("iter", *(stable(F.col(c)[0]).alias(f"{c}0") for c in "xrv"), stable("alpha").alias("alpha"))


RECURSIVE = """
WITH RECURSIVE m AS (SELECT avg(l_quantity / 50 * l_quantity / 50) AS a, avg(l_quantity / 50) AS b, avg(l_extendedprice / 50000 * l_quantity / 50) AS p, avg(l_extendedprice / 50000) AS q FROM lineitem),
s(k, x0, x1, r0, r1, v0, v1) AS (
  SELECT 0, 0D, 0D, p, q, p, q FROM m
  UNION ALL
  SELECT k + 1, x0 + t * v0, x1 + t * v1, r0 - t * w0, r1 - t * w1, r0 - t * w0 + u * v0, r1 - t * w1 + u * v1
  FROM (SELECT *, (power(r0 - t * w0, 2) + power(r1 - t * w1, 2)) / (r0 * r0 + r1 * r1) AS u
        FROM (SELECT *, (r0 * r0 + r1 * r1) / (v0 * w0 + v1 * w1) AS t FROM (SELECT s.*, a * v0 + b * v1 AS w0, b * v0 + v1 AS w1 FROM s, m WHERE k < 2)))
)
SELECT CAST(k AS INT) AS step, round(x0, 8) + 0D AS slope, round(x1, 8) + 0D AS intercept FROM s"""


@query(RECURSIVE.replace("0D", "0::DOUBLE"))
def cg_recursive(spark, sf_dir):
    """Iteration inside SQL: conjugate gradients on a system of two, as a recursive query."""
    load(spark, sf_dir, "lineitem").createOrReplaceTempView("lineitem_for_cg")
    return spark.sql(RECURSIVE.replace("FROM lineitem)", "FROM lineitem_for_cg)"))


def quality_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text").join(load(spark, sf_dir, "labels"), "doc_id")
    shaped = docs.select("doc_id", "quality", "toxic", shape_vector("text").alias("raw"))
    m = shaped.agg(*(f(F.col("raw")[i]) for i in range(len(SHAPES)) for f in (F.avg, F.stddev_samp))).first()
    scaled = F.array(*((F.col("raw")[i] - F.lit(m[2 * i] or 0.0)) / F.lit(m[2 * i + 1] or 1.0) for i in range(len(SHAPES))))
    return shaped.select("doc_id", "quality", "toxic", scaled.alias("vector"), (F.pmod(F.xxhash64("doc_id"), F.lit(5)) == 0).alias("held"))


@query()
def svm_quality(spark, sf_dir):
    """Quality from six shape features: confusion on the documents held out."""
    rows = quality_rows(spark, sf_dir)
    model = S.svm_fit(rows.where("not held"), "quality", "vector", len(SHAPES), c=100.0)
    return S.classification_report(S.svm_predict(rows.where("held"), model, "vector"), "quality", "pred")


@query()
def svm_scores(spark, sf_dir):
    rows = quality_rows(spark, sf_dir)
    model = S.svm_fit(rows.where("not held"), "quality", "vector", len(SHAPES), c=100.0, method="ls")
    return S.svm_predict(rows, model, "vector").select("doc_id", "quality", "score", "pred")


@query()
def svm_ovr_confusion(spark, sf_dir):
    """One against rest over the ten embedding labels: mechanics only, the labels carry no signal."""
    e = load(spark, sf_dir, "embeddings")
    model = S.svm_fit(e, "label", "embedding", 64, c=10.0, classes=list(range(10)), max_outer=8)
    return S.classification_report(S.svm_predict(e, model, "embedding"), "label", "pred")


@query()
def trait_chart(spark, sf_dir):
    """Documents by two fitted traits, as a cross-tab."""
    rows = quality_rows(spark, sf_dir)
    models = {t: S.svm_fit(rows.where("not held"), t, "vector", len(SHAPES), c=100.0) for t in ("quality", "toxic")}
    return S.label_table(rows, {f"is_{t}": m for t, m in models.items()}, "vector").groupBy("is_quality", "is_toxic").agg(F.count(F.lit(1)).alias("n"))


@query()
def click_model(spark, sf_dir):
    """Who purchases: a logistic model over users' counts of the other events and their mean value."""
    per = load(spark, sf_dir, "events").groupBy("user_id").agg(*(F.count_if(F.col("event_type") == t).cast("double").alias(t) for t in ("click", "view", "error")), F.avg("value").alias("mean"), (F.count_if(F.col("event_type") == "purchase") > 10).cast("int").alias("label"))
    rows = per.select("user_id", "label", F.array(F.log1p("click"), F.log1p("view"), F.log1p("error"), F.col("mean") / 50).alias("vector"))
    model = S.logistic_fit(rows, "label", "vector", 4)
    return S.svm_predict(rows, model, "vector").select("user_id", "label", "score", "pred")
