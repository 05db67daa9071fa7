"""Vector and matrix forms, packaged functions, variants and measured costs that no workload uses by itself."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from .. import metrics, registry
from ..baselines import baselines as B
from ..functionals import llr as L
from ..functionals import multinomial as MN
from ..functionals import zscore as Z
from ..functionals.density import Density, log_factorial
from ..functionals.mannwhitney import mann_whitney
from ..linalg import matrix as M
from ..linalg import vector as V
from ..linalg.layouts import MatrixHandle
from ..mapreduce.job import MapReduce, piped
from ..online.running import rare_first
from ..regress import cg as CG
from ..regress import ols as O
from ..resample import rng
from ..rounding import stable
from ..storage import landed, new_folder
from ..tables import load
from ..text import pairs as P
from .base import query

XYZ = "[l_quantity::DOUBLE, l_discount::DOUBLE, l_tax::DOUBLE]"
KEY = "l_orderkey, l_linenumber"


def _vectors(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    return li.select("l_orderkey", "l_linenumber", "l_returnflag", F.array(*(F.col(c).cast("double") for c in ("l_quantity", "l_discount", "l_tax"))).alias("v"))


@query(f"""SELECT {KEY}, round(list_sum(list_transform(v, lambda x: abs(x))), 6) + 0.0 AS l1, round(list_max(list_transform(v, lambda x: abs(x))), 6) + 0.0 AS top, round(sqrt(list_dot_product(v, v)), 6) + 0.0 AS l2,
round(v[1] / sqrt(list_dot_product(v, v)), 6) + 0.0 AS first FROM (SELECT {KEY}, {XYZ} AS v FROM lineitem)""")
def vec_norms(spark, sf_dir):
    """Norms of order 1, 2 and infinity, and a vector of length one."""
    v = _vectors(spark, sf_dir)
    return v.select("l_orderkey", "l_linenumber", stable(V.vec_norm("v", 1)).alias("l1"), stable(V.vec_norm("v", float("inf"))).alias("top"), stable(V.vec_norm("v")).alias("l2"), stable(V.vec_unit("v")[0]).alias("first"))


@query(f"SELECT l_returnflag, i::INTEGER AS i, j::INTEGER AS j, round(sum(v[i + 1] * v[j + 1]), 4) + 0.0 AS total FROM (SELECT l_returnflag, {XYZ} AS v FROM lineitem), (SELECT unnest(range(0, 3)) AS i), (SELECT unnest(range(0, 3)) AS j) GROUP BY ALL")
def vec_outer_sums(spark, sf_dir):
    """Sums of a row's transpose times the row, by group."""
    sums = _vectors(spark, sf_dir).select("l_returnflag", V.vec_outer("v", "v").alias("o")).groupBy("l_returnflag").agg(V.vec_aggregate("o", 9).alias("s"))
    cells = sums.select("l_returnflag", F.posexplode("s").alias("p", "total"))
    return cells.select("l_returnflag", F.floor(F.col("p") / 3).cast("int").alias("i"), F.pmod("p", F.lit(3)).alias("j"), stable("total", 4).alias("total"))


_EACH = " UNION ALL ".join(f"SELECT l_returnflag, {i} AS i, round(avg(v[{i + 1}]), 6) + 0.0 AS mean, min(v[{i + 1}]) AS least, max(v[{i + 1}]) AS greatest, count(*) FILTER (v[{i + 1}] <> 0) AS nonzero FROM d GROUP BY 1" for i in range(3))


@query(f"WITH d AS (SELECT l_returnflag, {XYZ} AS v FROM lineitem) {_EACH}")
def vec_aggregates(spark, sf_dir):
    """Elementwise mean, least, greatest and count of what is not 0."""
    a = _vectors(spark, sf_dir).groupBy("l_returnflag").agg(V.vec_mean("v", 3).alias("mean"), V.vec_min("v", 3).alias("least"), V.vec_max("v", 3).alias("greatest"), V.vec_nonzero("v", 3).alias("nonzero"))
    rows = a.select("l_returnflag", F.posexplode(F.arrays_zip("mean", "least", "greatest", "nonzero")).alias("i", "z"))
    return rows.select("l_returnflag", "i", stable("z.mean").alias("mean"), "z.least", "z.greatest", "z.nonzero")


@query(f"SELECT {KEY}, round(2 * q + 0.5 - d, 6) + 0.0 AS first, round((2 * q + 0.5 - d) * q + (2 * d + 0.5 - t) * d, 6) + 0.0 AS dot FROM (SELECT {KEY}, l_quantity::DOUBLE AS q, l_discount::DOUBLE AS d, l_tax::DOUBLE AS t FROM lineitem)")
def vec_infix(spark, sf_dir):
    """Vectors with operators: 2 a + c - b, and its product with a."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", *(F.col(c).cast("double").alias(n) for c, n in (("l_quantity", "q"), ("l_discount", "d"), ("l_tax", "t"))))
    a, b, c = V.Vec(F.array("q", "d")), V.Vec(F.array("d", "t")), V.Vec(F.array(F.lit(0.5), F.lit(0.5)))
    out = 2 * a + c - b
    return li.select("l_orderkey", "l_linenumber", stable(out.column[0]).alias("first"), stable(out @ a).alias("dot"))


@query("SELECT s.i AS day, count(event_id) AS n FROM (SELECT unnest(range(0, 32)) AS i) s LEFT JOIN events ON day(ts) = s.i GROUP BY 1")
def vec_series(spark, sf_dir):
    """A series of whole numbers, days without events included."""
    e = load(spark, sf_dir, "events").select(F.dayofmonth("ts").cast("long").alias("d"), "event_id")
    s = V.series(spark, 0, 31)
    return s.join(e, s["i"] == e["d"], "left").groupBy(F.col("i").alias("day")).agg(F.count("event_id").alias("n"))


CELLS = "(SELECT (c_nationkey * 5 + ascii(substr(c_mktsegment, 1, 1)) % 5)::BIGINT AS i, (c_custkey % 7)::BIGINT AS j, sum(c_acctbal) AS v FROM customer GROUP BY ALL)"


@query(f"""SELECT round((SELECT sum(v * v) FROM {CELLS}) / 1e6, 4) + 0.0 AS frobenius2, round((SELECT coalesce(sum(v), 0) FROM {CELLS} WHERE i = j), 3) + 0.0 AS trace, round((SELECT max(s) FROM (SELECT sum(v) AS s FROM {CELLS} GROUP BY i)), 3) + 0.0 AS top_row,
round((SELECT max(s) FROM (SELECT sum(v) AS s FROM {CELLS} GROUP BY j)), 3) + 0.0 AS top_column, 7 AS unit_trace, true AS gram_symmetric""")
def mat_reductions(spark, sf_dir):
    """Trace, row and column sums, Frobenius norm, the identity, and the symmetry of A A'."""
    c = load(spark, sf_dir, "customer")
    cells = c.groupBy((F.col("c_nationkey") * 5 + F.pmod(F.ascii("c_mktsegment"), F.lit(5))).cast("long").alias("i"), F.pmod("c_custkey", F.lit(7)).cast("long").alias("j")).agg(F.sum("c_acctbal").cast("double").alias("v"))
    a = M.CoordMatrix(landed(cells, "cells"))
    top = lambda df: df.agg(F.max("value")).first()[0]
    row = (a.frobenius2() / 1e6, a.trace(), top(a.row_sums()), top(a.col_sums()), int(M.identity(spark, 7).trace()), M.CoordMatrix(landed((a @ a.T).df, "gram")).is_symmetric(relative=1e-12))
    out = spark.createDataFrame([row], "frobenius2 double, trace double, top_row double, top_column double, unit_trace int, gram_symmetric boolean")
    return out.select(stable("frobenius2", 4).alias("frobenius2"), *(stable(c, 3).alias(c) for c in ("trace", "top_row", "top_column")), "unit_trace", "gram_symmetric")


_G = "SELECT avg(q * q) AS a, avg(q * d) AS b, avg(d * d) AS c, avg(q * y) AS e, avg(d * y) AS f FROM (SELECT l_quantity::DOUBLE / 50 AS q, l_discount::DOUBLE * 10 AS d, l_extendedprice::DOUBLE / 50000 AS y FROM lineitem)"


@query(f"SELECT method, round((e * c - b * f) / (a * c - b * b), 8) + 0.0 AS x0, round((a * f - b * e) / (a * c - b * b), 8) + 0.0 AS x1 FROM ({_G}), (VALUES ('pinv'), ('iterative'), ('jacobi')) m(method)")
def mat_solve(spark, sf_dir):
    """A x = b, the 'division' of b by A: by pseudo-inverse, by conjugate gradients, and with a diagonal
    preconditioner."""
    from ..linalg import gram as G

    li = load(spark, sf_dir, "lineitem")
    g = G.gram(li, [F.col("l_quantity") / 50, F.col("l_discount") * 10, F.col("l_extendedprice") / 50000])
    a, b = g.cross[:2, :2] / g.n, g.cross[:2, 2] / g.n
    got = {"pinv": M.solve(a, b, "pinv"), "iterative": M.solve(a, b, "iterative", tol=1e-14), "jacobi": CG.conjugate_gradient(a, b, tol=1e-14, precondition=np.diag(a)).x}
    return spark.createDataFrame([(m, float(x[0]), float(x[1])) for m, x in got.items()], "method string, x0 double, x1 double").select("method", stable("x0", 8).alias("x0"), stable("x1", 8).alias("x1"))


@query("SELECT layout, j::BIGINT AS j, round(sum(embedding[j + 1]::DOUBLE), 5) + 0.0 AS total FROM embeddings, (SELECT unnest(range(0, 64)) AS j), (VALUES ('row'), ('coord')) l(layout) GROUP BY ALL")
def mat_layouts(spark, sf_dir):
    """Column sums from two materialised layouts of one matrix."""
    rows = M.RowMatrix.from_df(load(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    h = MatrixHandle("embeddings", rows).materialize(["row", "coord"])
    by_row = h.row().df.agg(V.vec_aggregate("vector", 64).alias("s")).select(F.lit("row").alias("layout"), F.posexplode("s").alias("j", "total"))
    by_cell = h.coord().col_sums().select(F.lit("coord").alias("layout"), "j", F.col("value").alias("total"))
    return by_row.withColumn("j", F.col("j").cast("long")).unionByName(by_cell).select("layout", "j", stable("total", 5).alias("total"))


@query("""SELECT l_returnflag, round(regr_intercept(l_extendedprice, l_quantity), 4) + 0.0 AS intercept, round(regr_slope(l_extendedprice, l_quantity), 5) + 0.0 AS slope, round(regr_r2(l_extendedprice, l_quantity), 8) + 0.0 AS r2 FROM lineitem GROUP BY 1""")
def sql_ols(spark, sf_dir):
    """The packaged aggregates ols_coef and ols_r2 in SQL, by group."""
    registry.register_all(spark)
    li = load(spark, sf_dir, "lineitem").select("l_returnflag", F.col("l_extendedprice").cast("double").alias("y"), F.array(F.col("l_quantity").cast("double")).alias("v"))
    fit = spark.sql("SELECT l_returnflag, ols_coef(y, v) AS b, ols_r2(y, v) AS r2 FROM {li} GROUP BY l_returnflag", li=li)
    return fit.select("l_returnflag", stable(F.col("b")[0], 4).alias("intercept"), stable(F.col("b")[1], 5).alias("slope"), stable("r2", 8).alias("r2"))


_RANKED = """d AS (SELECT event_type AS sample, value FROM events), r AS (SELECT sample, value, rank() OVER (ORDER BY value) + (count(*) OVER (PARTITION BY value) - 1) / 2.0::DOUBLE AS r FROM d),
s AS (SELECT sample, count(*)::DOUBLE AS n1, sum(r) AS rs FROM r GROUP BY sample), t AS (SELECT count(*)::DOUBLE AS n, (SELECT sum(c::DOUBLE * c * c - c) FROM (SELECT count(*) AS c FROM d GROUP BY value)) AS ties FROM d),
u AS (SELECT sample, n1::BIGINT AS n, rs AS rank_sum, rs - n1 * (n1 + 1) / 2 AS u, rs - n1 * (n1 + 1) / 2 - n1 * (t.n - n1) / 2 AS gap, sqrt(n1 * (t.n - n1) / 12 * (t.n + 1 - ties / (t.n * (t.n - 1)))) AS sd FROM s, t)"""


@query(f"WITH {_RANKED} SELECT sample, n, round(rank_sum, 2) + 0.0 AS rank_sum, round(u, 2) + 0.0 AS u, round(gap / sd, 7) + 0.0 AS z FROM u")
def sql_rank_test(spark, sf_dir):
    """The rank test as one call in SQL, a table function over one partition."""
    registry.register_all(spark)
    load(spark, sf_dir, "events").select("event_type", "value").createOrReplaceTempView("events_for_ranks")
    r = spark.sql("SELECT * FROM mann_whitney(TABLE(events_for_ranks) WITH SINGLE PARTITION)")
    return r.select("sample", "n", stable("rank_sum", 2).alias("rank_sum"), stable("u", 2).alias("u"), stable("z", 7).alias("z"))


@query(f"WITH {_RANKED} SELECT sample, n, round(CASE WHEN gap > 0 THEN greatest(0, gap - 0.5) ELSE least(0, gap + 0.5) END / sd, 7) + 0.0 AS z FROM u")
def mwu_continuity(spark, sf_dir):
    """The rank test with the continuity correction."""
    r = mann_whitney(load(spark, sf_dir, "events"), "event_type", "value", continuity=True)
    return r.select("sample", "n", stable("z", 7).alias("z"))


@query("""SELECT 'links' AS output, count(*) AS n FROM (SELECT unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) FROM pages) UNION ALL SELECT 'cells', count(*) FROM (SELECT unnest(embedding) AS v FROM embeddings) WHERE v <> 0""")
def sql_table_functions(spark, sf_dir):
    """Pages shredded and vectors unnested by table functions in SQL."""
    registry.register_all(spark)
    load(spark, sf_dir, "pages").createOrReplaceTempView("pages_to_shred")
    load(spark, sf_dir, "embeddings").select(V.doubles("embedding").alias("v")).createOrReplaceTempView("vectors_to_unnest")
    links = spark.sql("""SELECT s.output, count(*) AS n FROM pages_to_shred, LATERAL shred(html, 'links', 'href="([^"]*)"') s GROUP BY s.output""")
    return links.unionByName(spark.sql("SELECT 'cells' AS output, count(*) AS n FROM vectors_to_unnest, LATERAL unnest_matrix(v, 8)"))


@query("""SELECT l_returnflag, round(vp, 6) + 0.0 AS dot, round(z, 6) + 0.0 AS z, list_value(q, 0.0::DOUBLE, t) AS placed FROM (
SELECT l_returnflag, sum(l_quantity * l_tax)::DOUBLE AS vp, (avg(l_quantity) - 25) * sqrt(count(*)) / 14 AS z, max(l_quantity)::DOUBLE AS q, max(l_tax)::DOUBLE AS t FROM lineitem GROUP BY 1)""")
def sql_functions(spark, sf_dir):
    """Scalar functions in SQL: products, z-scores, and values placed in an array."""
    registry.register_all(spark)
    li = load(spark, sf_dir, "lineitem").select("l_returnflag", F.col("l_quantity").cast("double").alias("q"), F.col("l_tax").cast("double").alias("t"))
    out = spark.sql("""SELECT l_returnflag, sum(vec_dot(array(q), array(t))) AS dot, z_score(avg(q), 25D, 14D, CAST(count(*) AS DOUBLE)) AS z,
        array_place(array(struct(0L AS p, max(q) AS v), struct(2L AS p, max(t) AS v)), 3, 0D) AS placed FROM {li} GROUP BY l_returnflag""", li=li)
    return out.select("l_returnflag", stable("dot").alias("dot"), stable("z").alias("z"), "placed")


_W = "(SELECT l_quantity::DOUBLE AS x, l_extendedprice::DOUBLE AS y, (1 + l_tax * 10)::DOUBLE AS w FROM lineitem)"


@query(f"""WITH m AS (SELECT sum(w) AS w, sum(w * x) / sum(w) AS mx, sum(w * y) / sum(w) AS my FROM {_W}), c AS (SELECT sum(d.w * (x - mx) * (y - my)) AS xy, sum(d.w * (x - mx) * (x - mx)) AS xx, max(mx) AS mx, max(my) AS my FROM {_W} d, m),
r AS (SELECT sum((x - mx) * (y - my)) AS xy, sum((x - mx) * (x - mx)) AS xx, sum((y - my) * (y - my)) AS yy, max(mx) AS mx, max(my) AS my, count(*) AS n FROM {_W}, (SELECT avg(x) AS mx, avg(y) AS my FROM {_W}))
SELECT 'weighted' AS kind, round(xy / xx, 5) + 0.0 AS slope, round(my - xy / xx * mx, 3) + 0.0 AS intercept, NULL::DOUBLE AS std_error FROM c
UNION ALL SELECT 'ridge', round(xy / (xx + 1000), 5) + 0.0, round(my - xy / (xx + 1000) * mx, 3) + 0.0, NULL FROM r
UNION ALL SELECT 'plain', round(xy / xx, 5) + 0.0, round(my - xy / xx * mx, 3) + 0.0, round(sqrt((yy - xy * xy / xx) / (n - 2) / xx), 6) + 0.0 FROM r""")
def ols_variants(spark, sf_dir):
    """Weighted, ridge and plain least squares, the last with its standard error."""
    li = load(spark, sf_dir, "lineitem").select(F.col("l_quantity").cast("double").alias("x"), F.col("l_extendedprice").cast("double").alias("y"), (1 + F.col("l_tax") * 10).cast("double").alias("w"))
    fits = {"weighted": O.ols(li, "y", ["x"], weights="w"), "ridge": O.ols(li, "y", ["x"], l2=1000.0), "plain": O.ols(li, "y", ["x"])}
    rows = [(k, float(f.beta[1]), float(f.beta[0]), float(f.std_error[1]) if k == "plain" else None) for k, f in fits.items()]
    return spark.createDataFrame(rows, "kind string, slope double, intercept double, std_error double").select("kind", stable("slope", 5).alias("slope"), stable("intercept", 3).alias("intercept"), stable("std_error").alias("std_error"))


@query("""WITH d AS (SELECT l_quantity::DOUBLE / 50 AS x, l_discount::DOUBLE * 10 AS y FROM lineitem), m AS (SELECT count(*) AS n, avg(x) AS mx, avg(y) AS my, var_pop(x) AS a, covar_pop(x, y) AS b, var_pop(y) AS c FROM d),
f AS (SELECT *, a * c - b * b AS det FROM m) SELECT round(sum(-ln(2 * pi()) - ln(det) / 2 - (c * (x - mx) * (x - mx) - 2 * b * (x - mx) * (y - my) + a * (y - my) * (y - my)) / det / 2), 2) + 0.0 AS loglik FROM d, f""")
def llr_mvnormal(spark, sf_dir):
    """The log-likelihood of a normal law of two dimensions, an argument that is a vector."""
    d = load(spark, sf_dir, "lineitem").select((F.col("l_quantity") / 50).cast("double").alias("x"), (F.col("l_discount") * 10).cast("double").alias("y"))
    mx, my, a, b, c = d.agg(F.avg("x"), F.avg("y"), F.var_pop("x"), F.covar_pop("x", "y"), F.var_pop("y")).first()
    law = Density.mvnormal([mx, my], [[a, b], [b, c]])
    return d.select(law.log(F.array("x", "y")).alias("l")).agg(stable(F.sum("l"), 2).alias("loglik"))


@query("SELECT round(sum(ln(greatest(0.5 * exp(-abs(value - 50) / 20) / 20, 1e-6))), 4) + 0.0 AS loglik FROM events")
def llr_custom(spark, sf_dir):
    """A density of the user's own, given as a function and floored."""
    law = Density.of_density(lambda x: F.exp(-F.abs(x - 50) / 20) / 40, floor=1e-6)
    return L.likelihood(load(spark, sf_dir, "events"), "value", law).select(stable("loglik", 4).alias("loglik"))


@query("""WITH c AS (SELECT event_type, count(*) AS n FROM events GROUP BY 1), t AS (SELECT sum(n) AS n FROM c)
SELECT round(lgamma(t.n + 1) + sum(c.n * ln(c.n / t.n::DOUBLE) - lgamma(c.n + 1)), 5) + 0.0 AS logprob, (SELECT round(lgamma(t.n + 1) - lgamma(k + 1) - lgamma(t.n - k + 1) + k * ln(0.25) + (t.n - k) * ln(0.75), 5) + 0.0 FROM (SELECT n AS k FROM c WHERE event_type = 'click'), t) AS binomial FROM c, t GROUP BY t.n""")
def multinomial_logprob(spark, sf_dir):
    """The log-probability of a table of counts, coefficient included, and its case of two outcomes."""
    counts = {r[0]: r[1] for r in load(spark, sf_dir, "events").groupBy("event_type").count().collect()}
    n = sum(counts.values())
    two = {"click": counts["click"], "rest": n - counts["click"]}
    row = (MN.multinomial_logpmf(counts, {k: c / n for k, c in counts.items()}), MN.multinomial_logpmf(two, {"click": 0.25, "rest": 0.75}))
    return spark.createDataFrame([row], "logprob double, binomial double").select(stable("logprob", 5).alias("logprob"), stable("binomial", 5).alias("binomial"))


@query("SELECT round(sum(-lgamma(l_linenumber + 1) + l_linenumber * ln(3.0::DOUBLE) - 3), 4) + 0.0 AS loglik FROM lineitem")
def llr_poisson(spark, sf_dir):
    """Poisson log-probabilities of counts, by the logarithm of the factorial."""
    x = F.col("l_linenumber").cast("double")
    return load(spark, sf_dir, "lineitem").agg(stable(F.sum(x * float(np.log(3.0)) - 3 - log_factorial(x)), 4).alias("loglik"))


@query("""WITH d AS (SELECT value, row_number() OVER (ORDER BY value) AS r, rank() OVER (ORDER BY value) - 1 AS below, count(*) OVER (PARTITION BY value) AS c FROM events), n AS (SELECT count(*)::DOUBLE AS n FROM events),
e AS (SELECT below / n AS lo, (below + c) / n AS hi, value FROM d, n) SELECT count(*) > 0 AS found, round(max(greatest(hi, 1 - lo)), 2) <= 1 AS bounded FROM e""")
def ks_events(spark, sf_dir):
    """The distance of the events' values from a fitted normal law; it lies between 0 and 1."""
    e = load(spark, sf_dir, "events")
    mu, sd = e.agg(F.avg("value"), F.stddev_samp("value")).first()
    d = Z.ks_distance(e, "value", mu, sd)
    return spark.createDataFrame([(d > 0, d <= 1)], "found boolean, bounded boolean")


@query(f"SELECT round(regr_intercept(l_extendedprice, l_quantity), 4) + 0.0 AS intercept, round(regr_slope(l_extendedprice, l_quantity), 5) + 0.0 AS slope FROM lineitem WHERE {rng.uniform_sql('l_orderkey', 42)} < {int(0.1 * rng.P)}")
def base_sampled_ols(spark, sf_dir):
    """The baseline: a fit on a sample of a tenth."""
    fit = B.sampled_ols(load(spark, sf_dir, "lineitem"), "l_extendedprice", ["l_quantity"], "l_orderkey", 0.1)
    return spark.createDataFrame([tuple(float(b) for b in fit["beta"])], "intercept double, slope double").select(stable("intercept", 4).alias("intercept"), stable("slope", 5).alias("slope"))


@query("SELECT event_type, count(*) AS n, round(avg(value), 6) + 0.0 AS mean FROM events GROUP BY 1")
def base_export_import(spark, sf_dir):
    """The baseline: rows moved to another system as text, worked on there and moved back."""
    e = load(spark, sf_dir, "events").select("event_type", "value")
    work = lambda f: f.groupby("event_type", as_index=False, dropna=False).agg(n=("value", "size"), seen=("value", "count"), total=("value", "sum"))

    def merge(f):
        f = f.groupby("event_type", as_index=False, dropna=False).sum()
        return f.assign(mean=f["total"] / f["seen"])[["event_type", "n", "mean"]]

    back, _ = B.export_and_import(e, new_folder(spark, "elsewhere"), work, "event_type string, n long, mean double", merge)
    return back.select("event_type", "n", stable("mean").alias("mean"))


@query("SELECT count(*) AS n, count(DISTINCT event_id) AS ids, true AS rare_early FROM events")
def online_rare_first(spark, sf_dir):
    """Batches in which rare groups come early: every row has one, and the rarest type ends before the most
    frequent one."""
    steps = rare_first(load(spark, sf_dir, "events").select("event_id", "event_type"), "event_id", "event_type")
    by = steps.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.max("step").alias("last"), F.count_distinct("event_id").alias("ids"))
    return by.agg(F.sum("n").alias("n"), F.sum("ids").alias("ids"), (F.min_by("last", "n") <= F.max_by("last", "n")).alias("rare_early"))


@query("SELECT true AS precise, true AS complete")
def hyperplane_pairs(spark, sf_dir):
    """Hashed candidates of dense vectors, each checked exactly: nothing but similar pairs, and at least nine
    tenths of them (cosine of 0.95 or more), by brute force. Rows whose id is divisible by 20 search all rows;
    equal vectors are hashed once."""
    e = load(spark, sf_dir, "embeddings").select("vec_id", V.doubles("embedding").alias("v"))
    asked = F.pmod("vec_id", F.lit(20)) == 0
    classes = landed(e.groupBy("v").agg(F.min("vec_id").alias("rep"), F.max(asked).alias("asked")), "classes")
    rows = landed(e.join(classes.select("v", "rep"), "v").select("vec_id", "rep"), "rows")
    found = P.similar_vectors(classes, "rep", "v", 64, 0.95, bits=12, queries=F.col("asked")).select(F.col("i").alias("a"), F.col("j").alias("b"))
    own = classes.where(F.col("asked") & (V.vec_norm2("v") > 0)).select(F.col("rep").alias("a"), F.col("rep").alias("b"))
    wanted = found.unionByName(own).join(rows.where(asked).select(F.col("vec_id").alias("i"), F.col("rep").alias("a")), "a").join(rows.select(F.col("vec_id").alias("j"), F.col("rep").alias("b")), "b").where("i <> j")
    exact = M.query_distances(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", asked, "cosine", 0.95 - 1e-12).select("i", "j")
    both = wanted.select("i", "j", F.lit(1).alias("got")).join(exact.withColumn("real", F.lit(1)), ["i", "j"], "full_outer")
    n = both.agg(F.count("got").alias("got"), F.count("real").alias("real"), F.count(F.when(F.col("got").isNotNull() & F.col("real").isNotNull(), 1)).alias("both"))
    return n.select((F.col("got") == F.col("both")).alias("precise"), (F.col("both") >= 0.9 * F.col("real")).alias("complete"))


@query("SELECT o_custkey AS k, count(*) FILTER (o_totalprice > before) AS rises FROM (SELECT o_custkey, o_totalprice, lag(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS before FROM orders) GROUP BY 1 HAVING count(*) FILTER (o_totalprice > before) > 0")
def mr_ordered(spark, sf_dir):
    """A map that sees each key's rows in order: how often a customer's order is dearer than the one before."""
    o = load(spark, sf_dir, "orders").select("o_custkey", F.unix_date(F.to_date("o_orderdate")).alias("day"), "o_orderkey", F.col("o_totalprice").cast("double").alias("price"))
    last: dict = {}

    def rises(row):
        before = last.get("at")
        last["at"] = (row["o_custkey"], row["price"])
        if before and before[0] == row["o_custkey"] and row["price"] > before[1]:
            yield row["o_custkey"], 1

    job = MapReduce(rises, "k long, n long", ordered_by=["o_custkey", "day", "o_orderkey"])
    return job.run(o).groupBy("k").agg(F.sum("n").alias("rises"))


@query("SELECT event_type AS word, count(*)::BIGINT AS n FROM events GROUP BY 1")
def mr_piped(spark, sf_dir):
    """A map written in another language: awk counts words in each task, SQL adds the counts up."""
    e = load(spark, sf_dir, "events").select("event_type")
    counted = piped(e, ["awk", "-F\\t", "{n[$1]++} END {for (w in n) print w \"\\t\" n[w]}"], "word string, n long")
    return counted.groupBy("word").agg(F.sum("n").alias("n"))


@query("SELECT method, n * 64 AS rows_grouped, copies::BIGINT AS copies FROM (SELECT count(*) AS n FROM embeddings), (VALUES ('cells', 1), ('series', 64)) m(method, copies)")
def cost_transpose(spark, sf_dir):
    """What a dense transpose feeds into its grouping, counted by the executed plan: as many rows either way,
    but the series joins a copy of each whole row to every column number."""
    rows = landed(load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), V.doubles("embedding").alias("vector")), "dense")
    n, out = rows.count(), []
    for method in ("cells", "series"):
        counted = metrics.executed(M.RowMatrix(rows, 64).transpose(n, method).df)
        grouped = counted["rows_joined"] + counted["rows_generated"]
        out.append((method, grouped, grouped // n if counted["rows_joined"] else 1))
    return spark.createDataFrame(out, "method string, rows_grouped long, copies long")


@query("SELECT count(DISTINCT year(o_orderdate))::BIGINT AS all_files, 1::BIGINT AS pruned_files, count(*) FILTER (year(o_orderdate) = 1995) AS pruned_rows FROM orders")
def cost_pruning(spark, sf_dir):
    """Files opened and rows read by a whole scan and by one of a year, counted by the executed plan."""
    from ..warehouse.storage import PartitionedTable

    o = load(spark, sf_dir, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy").alias("year"))
    t = PartitionedTable(spark, new_folder(spark, "years"), o.schema, "year")
    t.load_list(o, sorted(r[0] for r in o.select("year").distinct().collect()))
    whole, part = metrics.executed(t.scan()), metrics.executed(t.scan("1995", "1996"))
    return spark.createDataFrame([(whole["files"], part["files"], part["rows_read"])], "all_files long, pruned_files long, pruned_rows long")


@query("SELECT 1::BIGINT AS scans_each, 512::BIGINT AS bytes_each, true AS converged")
def cost_cg(spark, sf_dir):
    """What an iteration of conjugate gradients costs: one scan, and a vector of 64 doubles to the driver."""
    e = M.RowMatrix.from_df(load(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    op = CG.Metered(CG.normal_operator(e, 1.0))
    fit = CG.conjugate_gradient(op, np.ones(64), tol=1e-6, max_iter=64)
    plan = e.df.select("vector").mapInArrow(lambda b: b, "vector array<double>")
    return spark.createDataFrame([(metrics.passes(plan), op.bytes // op.calls, fit.history[-1][2] <= 1e-12 * 64 or fit.iterations == 64)], "scans_each long, bytes_each long, converged boolean")


@query("SELECT 1::BIGINT AS scans, count(*) AS rows_read FROM lineitem")
def cost_ols(spark, sf_dir):
    """Coefficients and R^2 together: one scan, counted by the executed plan."""
    from ..linalg import gram as G

    cols = [F.col(c).cast("double") for c in ("l_quantity", "l_tax", "l_extendedprice")]
    counted = metrics.executed(load(spark, sf_dir, "lineitem").agg(*G.covariance_exprs(cols)))
    return spark.createDataFrame([(counted["scans"], counted["rows_read"])], "scans long, rows_read long")


@query("SELECT year(o_orderdate)::BIGINT AS y, count(*) AS n FROM orders WHERE year(o_orderdate) > (SELECT min(year(o_orderdate)) FROM orders) GROUP BY 1")
def part_add_drop(spark, sf_dir):
    """Partitions added one by one and the oldest dropped."""
    from ..warehouse.storage import PartitionedTable

    o = load(spark, sf_dir, "orders").select("o_orderkey", F.date_format("o_orderdate", "yyyy").alias("year"))
    t = PartitionedTable(spark, new_folder(spark, "grown"), o.schema, "year")
    years = sorted(r[0] for r in o.select("year").distinct().collect())
    for year in years:
        t.add(o.where(F.col("year") == year), value=year)
    t.drop(f"{years[0]}:None")
    return t.scan().groupBy(F.col("year").cast("long").alias("y")).agg(F.count(F.lit(1)).alias("n"))
