"""Small examples that can be checked by hand, and the decisions they fix."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from vecstat.functionals.density import Density, log_factorial
from vecstat.functionals.llr import compare_models, llr
from vecstat.functionals.mannwhitney import binned_u, kruskal_wallis, mann_whitney
from vecstat.functionals.multinomial import multinomial_llr, multinomial_logpmf
from vecstat.functionals.tails import beta_reg, chi2_sf, norm_sf, t_sf
from vecstat.functionals.ttest import t_test, t_test_paired
from vecstat.functionals.zscore import z_score
from vecstat.graph.links import clustering_coefficient, components, pagerank, triangles
from vecstat.linalg import vector as V
from vecstat.linalg.matrix import BlockMatrix, CoordMatrix, RowMatrix, identity
from vecstat.linalg.pinv import pinv_small
from vecstat.regress.cg import NotPositiveDefinite, conjugate_gradient, conjugate_gradient_table
from vecstat.regress.ols import ols, ols_vector
from vecstat.regress.svm import newton_cg, svm_fit, svm_predict
from vecstat.resample import bootstrap as B
from vecstat.resample import jackknife as J
from vecstat.resample import rng
from vecstat.text import pairs as P
from vecstat.text import tfidf as T


def rows(m):
    return [list(r["vector"]) for r in m.df.orderBy("row_id").collect()]


def matrix(spark, data):
    return RowMatrix(spark.createDataFrame([(i, [float(x) for x in r]) for i, r in enumerate(data)], "row_id long, vector array<double>"))


def test_vectors(spark):
    df = spark.createDataFrame([([1.0, 2.0], [3.0, 4.0])], "a array<double>, b array<double>")
    got = df.select(V.vec_add("a", "b"), V.vec_dot("a", "b"), V.vec_outer("a", "b"), V.cosine("a", "b"), V.squared_norm_ratio("a", "b"), V.vec_outer_upper("a"), V.angle("a", "a"), V.vec_norm("b", 1)).first()
    assert got[0] == [4, 6] and got[1] == 11 and got[2] == [3, 4, 6, 8] and got[5] == [1, 2, 4]
    assert got[3] == pytest.approx(0.98386991) and got[4] == pytest.approx(0.088) and got[6] == pytest.approx(0, abs=1e-7) and got[7] == 7
    a, b = V.Vec("a"), V.Vec("b")
    assert df.select((a + 2 * b).column, a @ b).first()[:] == ([7, 10], 11)


def test_vector_width_mismatch_raises(spark):
    df = spark.createDataFrame([([1.0], [3.0, 4.0])], "a array<double>, b array<double>")
    with pytest.raises(Exception, match="different width"):
        df.select(V.vec_add("a", "b")).collect()


def test_sql_functions(spark):
    V.register_sql(spark)
    assert spark.sql("SELECT vec_dot(array(1D, 2D), array(3D, 4D)), vec_cosine(array(1D, 0D), array(0D, 0D))").first()[:] == (11.0, None)


def test_matrix_layouts_agree(spark):
    a, b = matrix(spark, [[1, 2], [3, 4]]), matrix(spark, [[5, 6], [7, 8]])
    product = [[19, 22], [43, 50]]
    assert rows(a @ np.array([[5.0, 6], [7, 8]])) == product
    assert rows((a.to_coord() @ b.to_coord()).to_rows(2)) == product
    assert rows((BlockMatrix.from_coord(a.to_coord(), 2) @ BlockMatrix.from_coord(b.to_coord(), 2)).to_coord().to_rows(2)) == product
    assert rows(a + b) == [[6, 8], [10, 12]] and rows(a - a) == [[0, 0], [0, 0]]
    assert list(a.matvec([1.0, 1.0], out="array")) == [3, 7]
    one = identity(spark, 2)
    assert one.is_symmetric() and not a.to_coord().is_symmetric() and rows((a.to_coord() @ one).to_rows(2)) == rows(a) and one.trace() == 2 and a.to_coord().frobenius2() == 30
    assert sorted(tuple(r) for r in a.to_coord().row_sums().collect()) == [(0, 3), (1, 7)] and sorted(tuple(r) for r in a.to_coord().col_sums().collect()) == [(0, 4), (1, 6)]


@pytest.mark.parametrize("method", ["cells", "series"])
def test_transpose(spark, method):
    a = matrix(spark, [[1, 2, 3], [4, 5, 6]])
    assert rows(a.transpose(method=method)) == [[1, 4], [2, 5], [3, 6]]
    assert rows(a.T.T) == rows(a)


def test_unequal_row_sets_raise(spark):
    with pytest.raises(Exception, match="one matrix only"):
        rows(matrix(spark, [[1, 2], [3, 4]]) + matrix(spark, [[1, 2]]))


def test_pinv():
    a = np.array([[1.0, 2], [2, 4]])
    p, rank = pinv_small(a)
    assert rank == 1 and np.allclose(a @ p @ a, a)


def test_ols(spark):
    df = spark.createDataFrame([(1.0, 1.0), (2.0, 2.0), (3.0, 2.0), (None, 1.0), (float("nan"), 2.0)], "x double, y double")
    fit = ols(df, "y", ["x"])
    assert np.allclose(fit.beta, [2 / 3, 0.5]) and fit.ssr == pytest.approx(0.5) and fit.tss == pytest.approx(2 / 3) and fit.r2 == pytest.approx(0.75) and fit.dropped == 2
    assert ols(df, "y", ["x"], intercept=False).r2 is None


def test_ols_collinear_and_constant(spark):
    df = spark.createDataFrame([(float(i), 2.0 * i, 1.0 + i, 5.0) for i in range(6)], "a double, b double, y double, c double")
    fit = ols(df, "y", ["a", "b"])
    assert fit.rank == 2
    x = np.array([[1, i, 2 * i] for i in range(6)], float)
    assert np.allclose(fit.beta, np.linalg.lstsq(x, np.arange(6) + 1.0, rcond=None)[0])
    assert ols(df, "c", ["a"]).r2 is None


def test_ols_wide_equals_narrow(spark):
    g = np.random.default_rng(0)
    x = g.standard_normal((200, 15))
    y = x @ np.arange(15) + 3 + g.standard_normal(200)
    df = spark.createDataFrame([([float(v) for v in r], float(t)) for r, t in zip(x, y, strict=True)], "v array<double>, y double")
    expected = np.linalg.lstsq(np.c_[np.ones(200), x], y, rcond=None)[0]
    assert np.allclose(ols_vector(df, "y", "v", 15).beta, expected)
    assert np.allclose(ols(df, "y", [F.col("v")[i] for i in range(15)]).beta, expected)


def test_cg():
    a, b = np.array([[4.0, 1], [1, 3]]), np.array([1.0, 2])
    one = conjugate_gradient(a, b, max_iter=1)
    assert one.history[1][1] == pytest.approx(0.25) and np.allclose(one.x, [0.25, 0.5])
    full = conjugate_gradient(a, b)
    assert np.allclose(full.x, [1 / 11, 7 / 11]) and full.iterations == 2
    with pytest.raises(NotPositiveDefinite):
        conjugate_gradient(np.diag([1.0, -1.0]), np.array([0.0, 1.0]))


def test_cg_table_equals_driver(spark):
    a, b = np.array([[4.0, 1, 0], [1, 3, 1], [0, 1, 5]]), np.array([1.0, 2, 3])
    cells = CoordMatrix(spark.createDataFrame([(i, j, float(a[i, j])) for i in range(3) for j in range(3)], "i long, j long, v double"))
    x, _ = conjugate_gradient_table(cells, spark.createDataFrame([(i, float(v)) for i, v in enumerate(b)], "idx long, val double"))
    assert np.allclose([r[1] for r in sorted(x.collect())], np.linalg.solve(a, b))


@pytest.mark.parametrize("low", [0, -1])
@pytest.mark.parametrize("method", ["newton_cg", "ls"])
def test_svm_separates(spark, low, method):
    df = spark.createDataFrame([([-2.0], low), ([-1.0], low), ([1.0], 1), ([2.0], 1)], "v array<double>, y int")
    m = svm_fit(df, "y", "v", 1, c=100.0, method=method)
    assert abs(m.bias[0]) < 1e-6
    assert [r["pred"] for r in svm_predict(df, m, "v").orderBy(F.col("v")[0]).collect()] == [0, 0, 1, 1]


def test_svm_planted_direction(spark):
    g = np.random.default_rng(1)
    x = g.standard_normal((300, 8))
    s = x @ g.standard_normal(8)
    keep = np.abs(s) > 0.3
    df = spark.createDataFrame([([float(v) for v in r], int(t > 0)) for r, t in zip(x[keep], s[keep], strict=True)], "v array<double>, y int")
    m = svm_fit(df, "y", "v", 8, c=1e5)
    assert svm_predict(df, m, "v").where("pred <> y").count() == 0


def test_newton_on_a_quadratic():
    x, _ = newton_cg(lambda v: (float((v - 3) @ (v - 3)), 2 * (v - 3), 2 * np.eye(2)), np.zeros(2))
    assert np.allclose(x, 3)


def test_z(spark):
    df = spark.createDataFrame([(12.0,)], "x double")
    assert z_score(df, "x", 10, 2, 4).first()["z"] == 2.0


def test_tails(spark):
    z = [0.0, 1.0, -2.5]
    got = spark.createDataFrame([(x,) for x in z], "z double").select(norm_sf(F.col("z"))).collect()
    assert np.allclose([r[0] for r in got], [0.5 * math.erfc(x / math.sqrt(2)) for x in z], atol=2e-7)
    assert chi2_sf(10.46496288, 1) == pytest.approx(0.001217, abs=1e-6) and t_sf(2.0, 10) == pytest.approx(0.036694, abs=1e-6) and beta_reg(2, 3, 0.4) == pytest.approx(0.5248)


def test_mwu(spark):
    df = spark.createDataFrame([("A", 1.0), ("A", 3.0), ("A", 5.0), ("B", 2.0), ("B", 4.0), ("B", 6.0), ("A", None), (None, 1.0)], "s string, v double")
    a, b = mann_whitney(df, "s", "v").orderBy("sample").collect()
    assert (a["rank_sum"], b["rank_sum"], a["u"], b["u"]) == (9, 12, 3, 6) and a["u"] + b["u"] == 9
    assert a["z"] == pytest.approx(-0.65465367) and not a["approx_ok"] and a["p"] == pytest.approx(0.7)
    tied = spark.createDataFrame([("A", 1.0), ("A", 2.0), ("B", 2.0), ("B", 3.0)], "s string, v double")
    assert [r["u"] for r in mann_whitney(tied, "s", "v").orderBy("sample").collect()] == [0.5, 3.5]
    flipped = mann_whitney(df, "s", "v", order="desc").orderBy("sample").collect()
    assert flipped[0]["z"] == pytest.approx(-a["z"])
    for engine in ("collapsed", "window"):
        assert [r["u"] for r in mann_whitney(tied, "s", "v", engine=engine).orderBy("sample").collect()] == [0.5, 3.5]
    low, high = binned_u(df, "s", "v", "A", "B", [2.5, 4.5])
    assert low <= 3 <= high


def test_mwu_many_ranges_equal_one(spark):
    from vecstat.functionals import ranks as R

    df = spark.range(500).select((F.col("id") * 37 % 211).cast("double").alias("value"), F.lit(1).alias("one"))
    collapsed = R.collapse(df, "value", {"c": F.col("one")})
    many = {r["value"]: r["below"] for r in R.with_below(collapsed, per_range=20).collect()}
    assert many == {r["value"]: r["below"] for r in R.with_below(collapsed).collect()}


def test_kruskal_wallis_two_samples_is_z_squared(spark):
    df = spark.createDataFrame([("A", float(x)) for x in (1, 5, 7, 7)] + [("B", float(x)) for x in (2, 3, 7, 9, 11)], "s string, v double")
    h, dof, _ = kruskal_wallis(df, "s", "v")
    assert dof == 1 and h == pytest.approx(mann_whitney(df, "s", "v").first()["z"] ** 2)


def test_t(spark):
    df = spark.createDataFrame([("A", 1.0), ("A", 2.0), ("A", 3.0), ("B", 2.0), ("B", 4.0), ("B", 6.0)], "s string, v double")
    r = t_test(df, "s", "v", equal_var=True).first()
    assert r["t"] == pytest.approx(-2 / math.sqrt(2.5 * 2 / 3)) and r["df"] == 4
    pair = spark.createDataFrame([(1.0, 2.0), (2.0, 4.0), (3.0, 3.5)], "a double, b double")
    assert t_test_paired(pair, "a", "b").first()["m1"] == pytest.approx(-3.5 / 3)


def test_llr_and_g(spark):
    df = spark.createDataFrame([(1.0,), (2.0,), (3.0,)], "x double")
    assert llr(df, "x", Density.normal(0, 1), Density.normal(2, 1)).first()["llr"] == pytest.approx(12)
    assert llr(df, "x", Density.normal(2, 1), Density.normal(0, 1)).first()["llr"] == pytest.approx(-12)
    assert {r["model"] for r in compare_models(df, "x", [Density.fit(f, df, "x") for f in ("normal", "lognormal", "exponential", "poisson")]).collect()} == {"normal", "lognormal", "exponential", "poisson"}
    obs = spark.createDataFrame([("a", 30), ("b", 10)], "outcome string, n long")
    base = spark.createDataFrame([("a", 0.5), ("b", 0.5)], "outcome string, p double")
    r = multinomial_llr(obs, base).first()
    assert r["llr"] == pytest.approx(10.46496288) and r["df"] == 1
    assert multinomial_llr(obs, base, orientation="printed").first()["llr"] == pytest.approx(-10.46496288)


def test_missing_outcome(spark):
    obs = spark.createDataFrame([("a", 5), ("z", 1)], "outcome string, n long")
    base = spark.createDataFrame([("a", 1.0)], "outcome string, p double")
    assert multinomial_llr(obs, base).first()["llr"] == math.inf
    assert multinomial_llr(obs, base, missing="drop").first()["llr"] == 0
    assert 0 < multinomial_llr(obs, base, missing="smooth").first()["llr"] < math.inf
    with pytest.raises(ValueError, match="base lacks"):
        multinomial_llr(obs, base, missing="error")
    assert multinomial_logpmf({"a": 2, "b": 1}, {"a": 0.5, "b": 0.5}) == pytest.approx(math.log(3 / 8))


def test_densities(spark):
    df = spark.createDataFrame([(3.0, [1.0, 2.0])], "x double, v array<double>")
    got = df.select(Density.mvnormal([0, 0], [[2, 0.5], [0.5, 1]]).log("v"), log_factorial(F.lit(20.0)), Density.of_density(lambda x: x * 0, 1e-300).log("x"), (Density.normal(0, 1) - Density.normal(0, 2)).log("x")).first()
    s = np.array([[2, 0.5], [0.5, 1]])
    v = np.array([1.0, 2.0])
    assert got[0] == pytest.approx(-0.5 * (v @ np.linalg.solve(s, v) + math.log(np.linalg.det(s)) + 2 * math.log(2 * math.pi)))
    assert got[1] == pytest.approx(math.lgamma(21), rel=1e-9) and math.isfinite(got[2]) and got[3] == pytest.approx(math.log(2) - 4.5 + 1.125)


def test_generator(spark):
    first = spark.range(9).select(rng.below(F.col("id"), 42, 100)).collect()
    assert [r[0] for r in first] == [13, 37, 1, 47, 83, 68, 37, 56, 41]
    assert 0.5 < rng.uniformity_check(spark, 200_000, 7).first()["chi2_over_df"] < 1.6
    big = spark.range(50_000).select(rng.hashed_int(10, 1, "id").alias("k")).groupBy("k").count().collect()
    assert len(big) == 10 and all(4500 < r["count"] < 5500 for r in big)


def test_bootstrap(spark):
    df = spark.range(100).select("id", F.col("id").cast("double").alias("v"))
    plan = B.design(spark, 100, 10_000, 3)
    assert plan.count() == 30_000 and plan.agg(F.min("row_id"), F.max("row_id")).first()[:] == (0, 99)
    trials = B.bootstrap(df, "id", {"t": B.stat_mean("v")}, 2000, 3)
    s = B.summary(trials, "t", 3, 100, 49.5).first()
    assert abs(s["mean"] - 49.5) < 1.5 and s["sd_trials"] == pytest.approx(28.87 / math.sqrt(3), rel=0.05) and s["se_full"] == pytest.approx(s["sd_trials"] * math.sqrt(0.03))
    same = B.allocated(df, "id", {"t": B.stat_mean("v")}, 2000, 3)
    key = lambda d: sorted((r[0], round(r[1], 9)) for r in d.collect())
    assert key(trials) == key(same)
    distinct = B.design(spark, 100, 50, 20, replacement="trial")
    assert distinct.count() == 1000 and distinct.distinct().count() == 1000
    with pytest.raises(ValueError, match="dense"):
        B.bootstrap(df.where("id <> 5"), "id", {"t": B.stat_mean("v")}, 10, 3)
    assert B.with_dense_id(df.where("id % 7 = 0"), ["v"]).orderBy("v").select("row_id").collect()[-1][0] == 14


def test_poisson_bootstrap_spread(spark):
    df = spark.range(2000).select("id", (F.col("id") % 100).cast("double").alias("v"))
    sd = B.bootstrap(df, "id", {"t": B.stat_mean("v")}, 300, mode="poisson").agg(F.stddev("t")).first()[0]
    assert sd == pytest.approx(28.87 / math.sqrt(2000), rel=0.2)


def test_jackknife(spark):
    df = spark.createDataFrame([(0, 1.0), (1, 2.0), (2, 6.0)], "id long, v double")
    reps = J.jackknife(df, "v", row_id="id")
    assert sorted(r["theta"] for r in reps.collect()) == [1.5, 3.5, 4.0]
    s = J.jackknife_summary(reps).first()
    assert s["mean"] == 3 and s["se"] == pytest.approx(1.52752523) and s["sd_replicates"] == pytest.approx(1.32287566)


def test_tfidf(spark):
    df = spark.createDataFrame([(1, "a a b"), (2, "b c"), (3, None)], "id long, text string")
    w = {(r["doc"], r["term"]): r["w"] for r in T.tfidf(T.term_counts(df, "id", "text")).collect()}
    assert w == {(1, "a"): pytest.approx(2 / 3 * math.log(2)), (2, "c"): pytest.approx(0.34657359)}


def test_pruned_pairs_equal_all_pairs(spark):
    g = np.random.default_rng(3)
    data = [(d, f"t{t}", float(g.random())) for d in range(40) for t in g.choice(30, 8, replace=False)]
    w = spark.createDataFrame(data, "doc long, term string, w double")
    every = {(r[0], r[1]): r[2] for r in P.all_pairs_sparse(w).collect()}
    for limit in (0.3, 0.6):
        assert {(r[0], r[1]) for r in P.similar_pairs(w, limit).collect()} == {k for k, v in every.items() if v >= limit}


def test_hyperplanes_find_close_vectors(spark):
    g = np.random.default_rng(4)
    base = g.standard_normal((20, 16))
    data = [(2 * i + j, [float(x) for x in b + 0.05 * j * g.standard_normal(16)]) for i, b in enumerate(base) for j in (0, 1)]
    got = {(r[0], r[1]) for r in P.hyperplane_candidates(spark.createDataFrame(data, "id long, v array<double>"), "id", "v", 16).collect()}
    assert sum((2 * i + 1, 2 * i) in got for i in range(20)) >= 19


def test_graph(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (1, 3), (3, 4), (7, 8)], "src long, dst long")
    assert triangles(e).count() == 1
    assert {r["node"]: r["cc"] for r in clustering_coefficient(e).collect()} == {1: 1.0, 2: 1.0, 3: pytest.approx(1 / 3), 4: 0.0, 7: 0.0, 8: 0.0}
    assert {r["node"]: r["component"] for r in components(e).collect()} == {1: 1, 2: 1, 3: 1, 4: 1, 7: 7, 8: 7}
    assert sum(r["rank"] for r in pagerank(e, iters=10).collect()) == pytest.approx(1)


SF = "/root/testdata/sf0.01"


def test_svm_queries_equal_numpy(spark):
    """Scores of the least-squares machine from its closed form; the hinge machine's gradient vanishes; the
    trait chart counts what the two machines say."""
    from vecstat.functions.shapes import SHAPES
    from vecstat.regress import svm as S
    from vecstat.workloads import QUERIES
    from vecstat.workloads.regressions import quality_rows

    rows = quality_rows(spark, SF).collect()
    x = np.array([[*r["vector"], 1.0] for r in rows])
    y = np.where(np.array([r["quality"] for r in rows]) > 0, 1.0, -1.0)
    train = np.array([not r["held"] for r in rows])
    z, t, n, c = x[train], y[train], train.sum(), 100.0
    penal = np.eye(x.shape[1])
    penal[-1, -1] = 1e-8
    w = np.linalg.solve(penal + c / n * z.T @ z, c / n * z.T @ t)
    want = dict(zip([r["doc_id"] for r in rows], x @ w, strict=True))
    got = {r["doc_id"]: r["score"] for r in QUERIES["svm_scores"](spark, SF).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-6 for k in want)
    model = S.svm_fit(quality_rows(spark, SF).where("not held"), "quality", "vector", len(SHAPES), c=c)
    v = np.append(model.weights[0], model.bias[0])
    gap = 1 - t * (z @ v)
    gradient = penal @ v - c / n * z.T @ (t * np.maximum(0, gap))
    assert np.abs(gradient).max() < 1e-5
    scored = S.svm_predict(quality_rows(spark, SF), model, "vector")
    report = S.accuracy_and_margin(scored, "quality", "pred", "score").first()
    side = y * (x @ v)
    assert report["accuracy"] == pytest.approx((side > 0).mean()) and report["margin"] == pytest.approx(side.mean()) and report["least_margin"] == pytest.approx(side.min())
    held = {(int(a), int(b)): 0 for a in (0, 1) for b in (0, 1)}
    for good, said in zip(y[~train] > 0, (x @ v)[~train] > 0, strict=True):
        held[int(good), int(said)] += 1
    assert {(r["label"], r["pred"]): r["n"] for r in QUERIES["svm_quality"](spark, SF).collect()} == {k: m for k, m in held.items() if m}
    chart = {(r["is_quality"], r["is_toxic"]): r["n"] for r in QUERIES["trait_chart"](spark, SF).collect()}
    assert sum(chart.values()) == len(rows) and sum(m for (q, _), m in chart.items() if q) == int((x @ v > 0).sum())


def test_click_model_equals_numpy(spark):
    from vecstat.workloads import QUERIES

    events = spark.read.parquet(f"{SF}/events.parquet").select("user_id", "event_type", "value").toPandas()
    users = events.groupby("user_id")
    counts = {t: (events.event_type == t).groupby(events.user_id).sum() for t in ("click", "view", "error", "purchase")}
    x = np.column_stack([*(np.log1p(counts[t]) for t in ("click", "view", "error")), users.value.mean() / 50, np.ones(len(users))])
    y, w, n = (counts["purchase"] > 10).to_numpy(float), np.zeros(5), len(users)
    for _ in range(60):
        p = 1 / (1 + np.exp(-x @ w))
        w -= np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x / n + 1e-3 * np.eye(5), x.T @ (p - y) / n + 1e-3 * w)
    want = dict(zip(counts["click"].index, x @ w, strict=True))
    got = {r["user_id"]: r["score"] for r in QUERIES["click_model"](spark, SF).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-4 for k in want)


def test_one_against_rest_equals_numpy(spark):
    """Each class's weights make that class's gradient vanish."""
    from vecstat.regress import svm as S

    e = spark.read.parquet(f"{SF}/embeddings.parquet")
    model = S.svm_fit(e, "label", "embedding", 64, c=10.0, classes=[0, 1, 2], max_outer=25)
    rows = e.select("label", "embedding").collect()
    z, labels = np.array([[*r["embedding"], 1.0] for r in rows]), np.array([r["label"] for r in rows])
    penal = np.eye(65)
    penal[-1, -1] = 1e-8
    for k in range(3):
        v, t = np.append(model.weights[k], model.bias[k]), np.where(labels == k, 1.0, -1.0)
        assert np.abs(penal @ v - 10 / len(z) * z.T @ (t * np.maximum(0, 1 - t * (z @ v)))).max() < 1e-4


def test_bootstrap_intervals_cover(spark):
    """Of 300 tables of 40 normal values, the 95 % intervals of Poisson trials hold the mean about 95 times in 100."""
    g = np.random.default_rng(4)
    held = 0
    steps = np.array(B.poisson_steps())
    for k in range(300):
        x = g.normal(5, 2, 40)
        u = rng.uniform_array(np.arange(40)[:, None] * 400 + np.arange(400) + 1_000_000 * k, 42)
        weights = np.searchsorted(steps, u, side="right")
        means = (weights * x[:, None]).sum(0) / weights.sum(0)
        lo, hi = np.quantile(means, [0.025, 0.975])
        held += lo <= 5 <= hi
    assert 0.88 < held / 300 < 0.99
    assert abs(weights.mean() - 1) < 0.05 and abs(weights.var() - 1) < 0.1


def test_portable_numbers_in_numpy_and_in_the_engine(spark):
    got = [r[0] for r in spark.range(1000).select(rng.uniform_int(F.col("id"), 7)).collect()]
    assert got == rng.uniform_array(np.arange(1000), 7).tolist()


def test_rank_test_p_values_are_uniform(spark):
    """Under the null, p-values of the normal approximation are spread evenly."""
    from vecstat.functionals.mannwhitney import _test

    g, ps = np.random.default_rng(5), []
    for _ in range(400):
        ranks = g.permutation(120) + 1.0
        ps.append(_test("a", "b", 60, 60, 0.0, ranks[:60].sum(), 0.0, "two-sided", True, 0, True)[7])
    ps = np.sort(ps)
    assert np.abs(ps - (np.arange(400) + 0.5) / 400).max() < 1.63 / np.sqrt(400)


def test_unequal_trials_are_warned_of(spark):
    df = spark.range(50).select("id", F.col("id").cast("double").alias("v"))
    with pytest.warns(UserWarning, match="unequal"):
        t = B.bootstrap(df, "id", {"t": B.stat_mean("v")}, 3, [1, 5, 0]).collect()
    assert sorted(r["trial_id"] for r in t) == [0, 1]
    plan = B.design(spark, 30, 20, 28, replacement="trial")  # nearly the whole table
    each = plan.groupBy("trial_id").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("row_id").alias("d")).collect()
    assert len(each) == 20 and all(r["n"] == r["d"] == 28 for r in each)


def test_centred_states_merge(spark):
    """Wide and weighted least squares from merged states equal numpy, far from zero."""
    g = np.random.default_rng(6)
    x = g.normal(0, 1, (400, 15)) + 1e6
    y = x @ np.arange(15) + g.normal(0, 0.1, 400) - 1e7
    names = [f"x{i}" for i in range(15)]
    df = spark.createDataFrame([(*map(float, r), float(t), float(k % 3 + 1)) for k, (r, t) in enumerate(zip(x, y, strict=True))], [*names, "y", "w"]).repartition(5)
    fit = ols(df, "y", names)
    assert np.allclose(fit.beta[1:], np.linalg.lstsq(x - x.mean(0), y - y.mean(), rcond=None)[0], atol=1e-5) and fit.r2 > 0.999
    w = np.sqrt(np.arange(400) % 3 + 1.0)
    a = np.column_stack([np.ones(400), x[:, 0] - 1e6])
    weighted = ols(df, "y", ["x0"], weights="w")
    assert np.allclose(weighted.beta[1], np.linalg.lstsq(a * w[:, None], y * w, rcond=None)[0][1], rtol=1e-6)
