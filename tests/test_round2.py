"""Findings of the second round, each on a small case that failed before."""

import math

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from vecstat.baselines import baselines as B
from vecstat.linalg import matrix as M
from vecstat.text import pairs as P
from vecstat.text import slices as S
from vecstat.text import tfidf as T
from vecstat.workloads import QUERIES

DATA = "/root/testdata/sf0.001"


def test_extract_goes_in_parts(spark, monkeypatch):
    df = spark.range(1000).select(F.col("id").cast("double").alias("x"), (3 * F.col("id") - 7 + F.col("id") % 2).cast("double").alias("y")).coalesce(1)
    whole = B.extract_ols(df, "y", ["x"])
    monkeypatch.setattr(B.parts, "__defaults__", (99,))
    got = B.extract_ols(df, "y", ["x"])
    assert got["rows"] == 1000 and got["beta"] == pytest.approx(whole["beta"], rel=1e-9)
    assert got["beta"] == pytest.approx(np.polyfit(range(1000), [3 * i - 7 + i % 2 for i in range(1000)], 1)[::-1], rel=1e-6)



def test_export_goes_in_parts(spark, tmp_path):
    df = spark.range(100).select(F.when(F.col("id") % 3 > 0, (F.col("id") % 3).cast("string")).alias("k"), F.col("id").cast("double").alias("v")).coalesce(1)
    most = []

    def work(f):
        most.append(len(f))
        return f.groupby("k", as_index=False, dropna=False).agg(n=("v", "size"), total=("v", "sum"))

    back, _ = B.export_and_import(df, str(tmp_path / "x"), work, "k string, n long, total double", lambda f: f.groupby("k", as_index=False, dropna=False).sum(), rows=30)
    assert max(most) <= 30 and {(r["n"], r["total"]) for r in back.collect()} == {(34, 1683.0), (33, 1617.0), (33, 1650.0)}


def test_families_are_fitted_above_zero(spark, tmp_path):
    e = spark.createDataFrame([(0.0,), (1.0,), (3.0,)], "value double")
    e.write.parquet(str(tmp_path / "events.parquet"))
    got = {r["model"]: r["loglik"] for r in QUERIES["llr_families"](spark, str(tmp_path)).collect()}
    assert got["exponential"] == pytest.approx(3 * -math.log(2) - 4 / 2, abs=1e-3) and math.isnan(got["lognormal"])
    assert got["normal"] == pytest.approx(-1.5 * math.log(2 * math.pi) - (4 + 1 + 1) / 2, abs=1e-3)


def test_large_sums_are_symmetric(spark):
    cells = [(0, 1, 1e12), (1, 0, 1e12 + 0.01), (0, 0, 2e12)]
    m = M.CoordMatrix(spark.createDataFrame(cells, "i long, j long, v double"))
    assert m.is_symmetric(relative=1e-12) and not m.is_symmetric(1e-3)
    assert not M.CoordMatrix(spark.createDataFrame([(0, 1, 1.0), (1, 0, 1.1)], "i long, j long, v double")).is_symmetric(relative=1e-12)


def _texts(n: int) -> list[tuple[int, str | None]]:
    g = np.random.default_rng(5)
    made = [" ".join(f"w{chr(97 + int(x) % 26)}{chr(97 + int(x) // 26)}" for x in np.minimum(g.zipf(1.3, int(g.integers(3, 40))), 400)) for _ in range(n // 2)]
    near = [t + " tail" for t in made[: n // 4]]
    return list(enumerate([*made, *near, *made[: n // 8], *["same text here"] * (n // 8), "", None]))


def _weighted(df):
    return P.all_pairs_sparse(T.tfidf(T.term_counts(df, "doc_id", "text"))).toPandas()


@pytest.fixture(scope="module")
def texts(spark):
    df = spark.createDataFrame(_texts(240), "doc_id long, text string")
    return df, _weighted(df)


@pytest.fixture
def small_slices(monkeypatch):
    monkeypatch.setattr(S, "SLICE_DOCS", 40)
    monkeypatch.setattr(S, "AT_ONCE", 17)
    monkeypatch.setattr(S, "HEAD", 9)


def test_top_of_asked_documents_over_slices(texts, small_slices):
    df, every = texts
    asked = F.pmod("doc", F.lit(3)) == 0
    got = {(r["doc"], r["rank"]): (r["other"], round(r["theta"], 7)) for r in S.Corpus(df, "doc_id", "text", asked).top(3, asked).collect()}
    both = pd.concat([every.set_axis(["doc", "other", "theta"], axis=1), every.set_axis(["other", "doc", "theta"], axis=1)])
    both = both[both["doc"] % 3 == 0].assign(near=lambda d: d["theta"].round(9)).sort_values(["doc", "near", "other"], ascending=[True, False, True])
    both["rank"] = both.groupby("doc").cumcount() + 1
    assert got == {(r.doc, r.rank): (r.other, round(r.theta, 7)) for r in both[both["rank"] <= 3].itertuples()}


def test_pairs_of_representatives_lose_no_link(texts, small_slices):
    df, every = texts
    c = S.Corpus(df, "doc_id", "text")
    pairs = {(r["doc_i"], r["doc_j"]) for r in c.pairs(0.9).collect()}
    copies = {r["doc_i"]: r["doc_j"] for r in c.copies().collect()}
    links = {(r.doc_i, r.doc_j) for r in every[every["theta"] >= 0.9].itertuples()}
    rep = lambda d: copies.get(d, d)
    assert pairs == {(max(rep(i), rep(j)), min(rep(i), rep(j))) for i, j in links if rep(i) != rep(j)}
    assert len(pairs) + len(copies) < len(links) / 2 and all((d, r) in links for d, r in copies.items())


def test_owners_of_near_copies(spark, texts, tmp_path):
    df, _ = texts
    df.withColumn("source", F.when(F.col("doc_id") % 2 == 0, "a")).write.parquet(str(tmp_path / "documents.parquet"))
    got = QUERIES["near_copy_owners"](spark, str(tmp_path)).collect()
    assert max(r["documents"] for r in got) >= 30 and all(r["owners"] == 2 for r in got)


@pytest.mark.parametrize("metric", ["cosine", "squared_norm"])
def test_links_of_every_document(texts, small_slices, metric):
    df, every = texts
    values = P.all_pairs_sparse(T.tfidf(T.term_counts(df, "doc_id", "text")), metric).toPandas()
    near = every[every["theta"] >= 0.5][["doc_i", "doc_j"]].merge(values, on=["doc_i", "doc_j"])
    both = pd.concat([near[["doc_i", "theta"]].set_axis(["doc", "theta"], axis=1), near[["doc_j", "theta"]].set_axis(["doc", "theta"], axis=1)])
    n, best = both.groupby("doc").size(), both.groupby("doc")["theta"].max()
    rows = S.Corpus(df, "doc_id", "text").links(0.5, metric).collect()
    assert len(rows) == df.count()
    for r in rows:
        assert r["n_links"] == n.get(r["doc"], 0) and (r["theta"] == pytest.approx(best[r["doc"]]) if r["n_links"] else r["theta"] is None)



@pytest.mark.parametrize("metric", ["euclid", "cosine"])
def test_asked_rows_meet_all_rows(spark, metric):
    g = np.random.default_rng(6)
    v = {k: [float(x) for x in g.standard_normal(5)] for k in range(30)} | {30: None, 31: [0.0] * 5, 40: [1.0, None, 1.0, 1.0, 1.0]}
    df = spark.createDataFrame(list(v.items()), "id long, v array<double>")
    got = {(r["i"], r["j"]): r["d"] for r in M.query_distances(df, "id", "v", F.col("id") % 10 == 0, metric, slice_rows=2, at_once=7).collect()}
    assert set(got) == {(i, j) for i in v for j in v if i % 10 == 0 and i != j}
    for (i, j), d in got.items():
        a, b = (np.array(v[k], float) if v[k] and None not in v[k] else None for k in (i, j))
        if a is None or b is None or metric == "cosine" and not (a.any() and b.any()):
            assert d is None
        else:
            assert d == pytest.approx(np.linalg.norm(a - b) if metric == "euclid" else a @ b / np.linalg.norm(a) / np.linalg.norm(b))



def test_asked_vectors_find_close_ones(spark):
    g = np.random.default_rng(4)
    base = g.standard_normal((40, 16))
    df = spark.createDataFrame([(2 * i + j, [float(x) for x in b + 0.05 * j * g.standard_normal(16)]) for i, b in enumerate(base) for j in (0, 1)], "id long, v array<double>")
    got = {(r["i"], r["j"]) for r in P.similar_vectors(df, "id", "v", 16, 0.95, bits=12, queries=F.col("id") % 4 == 0).collect()}
    exact = {(r["i"], r["j"]) for r in M.query_distances(df, "id", "v", F.col("id") % 4 == 0, "cosine", 0.95).collect()}
    assert got <= exact and len(got) >= 0.9 * len(exact) and len(exact) >= 20



def test_counts_by_batch_equal_counts(spark):
    df = spark.createDataFrame([("a", "<p>One\ntwo</p\n>two"), ("a", "two<b"), ("b", None), ("b", "<i>x</i>y"), (None, "z")], "host string, html string")
    plain = T.term_counts(df.select("host", F.regexp_replace("html", "<[^>]*>", " ").alias("text")), "host", "text").collect()
    assert {tuple(r) for r in T.term_counts_by_batch(df, "host", "html", blank="<[^>]*>").collect()} == {tuple(r) for r in plain}


def test_feed_carries_every_event(spark):
    got, events = QUERIES["feed_source"](spark, DATA).collect(), spark.read.parquet(f"{DATA}/events.parquet").collect()
    assert sorted((r["reading"], r["level"]) for r in got) == sorted((r["event_id"], r["value"]) for r in events)
