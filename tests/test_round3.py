"""Findings of the third round, each on a small case that failed before."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from vecstat.text import pairs as P
from vecstat.text import slices as S


@pytest.fixture(scope="module")
def languages(spark):
    """Documents of six vocabularies, with copies that differ by a word, in mixed order."""
    g = np.random.default_rng(8)
    texts = []
    for k in range(300):
        own = chr(97 + k % 6)
        words = [f"{own}{chr(97 + int(x) % 26)}{chr(97 + int(x) // 26 % 26)}" for x in np.minimum(g.zipf(1.2, int(g.integers(5, 60))), 600)]
        texts += [" ".join(words)] + ([" ".join([*words, "tail"])] if k % 3 == 0 else [])
    order = g.permutation(len(texts))
    return spark.createDataFrame([(int(k), texts[x]) for k, x in enumerate(order)], "doc_id long, text string")


@pytest.fixture
def counted(monkeypatch):
    monkeypatch.setattr(S, "SLICE_DOCS", 100)
    return S


def _vectors(corpus):
    """(docs, dense unit vectors) of the representatives."""
    rows = corpus.reps.orderBy("doc").collect()
    x = np.zeros((len(rows), len(corpus.idf)))
    for k, r in enumerate(rows):
        x[k, r["r"]] = np.array(r["n"]) * corpus.idf[r["r"]] / r["unit"]
    return np.array([r["doc"] for r in rows]), x


def test_like_documents_stand_together(languages, counted):
    """slices and blocks are of like documents, so that most others share little with them."""
    rows, slices = S.Corpus(languages, "doc_id", "text").beside()
    assert len(slices) >= 3 and [b + 1 for _, b in slices[:-1]] == [a for a, _ in slices[1:]]
    own = languages.select(F.col("doc_id").alias("doc"), F.substring("text", 1, 1).alias("own"))
    groups = [r["n"] for r in rows.join(own, "doc").groupBy("near").agg(F.count_distinct("own").alias("n")).collect()]
    assert np.mean(groups) < 2


@pytest.mark.parametrize("least", [0.3, 0.5, 0.9])
def test_bounds_lose_no_pair(languages, least, monkeypatch):
    """F1 to F4: strips, steps and bounds give the pairs that all products give."""
    corpus = S.Corpus(languages, "doc_id", "text")
    docs, x = _vectors(corpus)
    table = corpus.reps.orderBy("doc").withColumn("part", F.lit(0)).toArrow().combine_chunks()
    for width, density, steps in ((4096, 0.03, (0, 128)), (70, 0.05, (0, 4, 16)), (50, 0.5, (0,)), (90, 2.0, (0, 128)), (40, 0.0, (0, 2))):
        for name, value in (("WIDTH", width), ("DENSE", density), ("STEPS", steps)):
            monkeypatch.setattr(S, name, value)
        held, got = S.Near(table), {}
        held.open(corpus.idf)
        for batch in table.to_batches(max_chunksize=64):
            block = S.Block(batch, corpus.idf, held, 0)
            for out in block.over(least - S.OFF):
                i, j, cos = S.settled(block, *out, least)
                got |= {(int(block.docs[a]), int(held.docs[b])): c for a, b, c in zip(i, j, cos, strict=True)}
        cos = x @ x.T
        i, j = np.nonzero((cos >= least) & (docs[:, None] > docs[None, :]))
        assert set(got) == {(int(docs[a]), int(docs[b])) for a, b in zip(i, j, strict=True)} and len(got) > 20
        assert all(abs(got[int(docs[a]), int(docs[b])] - cos[a, b]) < 1e-5 for a, b in zip(i, j, strict=True))


@pytest.mark.parametrize("metric", ["cosine", "squared_norm"])
def test_greatest_values_over_slices(languages, counted, metric, monkeypatch):
    """F2: the greatest ratio is that of all products, in double precision, though sums are made in single precision."""
    monkeypatch.setattr(S, "DENSE", 0.0)
    monkeypatch.setattr(S, "WIDTH", 60)
    corpus = S.Corpus(languages, "doc_id", "text")
    docs, x = _vectors(corpus)
    norm = np.array([r["norm"] for r in corpus.reps.orderBy("doc").collect()])
    cos = x @ x.T
    theta = cos if metric == "cosine" else cos / np.outer(norm, norm)
    on = (cos >= 0.5) & ~np.eye(len(docs), dtype=bool)
    best = dict(zip(docs.tolist(), np.where(on, theta, -1.0).max(axis=1), strict=True))
    alone = {r["rep"] for r in corpus.classes.groupBy("rep").count().where("count = 1").collect()}
    rows = [r for r in corpus.links(0.5, metric).collect() if r["doc"] in alone and r["doc"] in best]
    assert len(rows) > 100 and all((r["theta"] is None) == (best[r["doc"]] < 0) for r in rows)
    assert all(r["theta"] is None or abs(r["theta"] - best[r["doc"]]) < 1e-12 * best[r["doc"]] for r in rows)


def test_joining_pairs_keep_the_groups(spark):
    """a dense group goes on as a tree, not as the square of its documents."""
    edges = [(i, j) for i in range(40) for j in range(i)] + [(100 + i, 99 + i) for i in range(1, 20)]
    df = spark.createDataFrame(edges, "doc_i long, doc_j long").coalesce(1)
    assert P.joining(df).count() == 39 + 19
    groups = {r["node"]: r["component"] for r in P.near_copy_groups(df.repartition(5)).collect()}
    assert groups == {k: 0 for k in range(40)} | {100 + k: 100 for k in range(20)}


def test_owners_of_groups_are_those_of_all_pairs(spark, languages, counted, tmp_path):
    """owners and documents of each group, against components of every pair of 0.9."""
    from vecstat.text import tfidf as T
    from vecstat.workloads import QUERIES

    languages.withColumn("source", F.concat(F.lit("s"), F.col("doc_id") % 3)).write.parquet(str(tmp_path / "documents.parquet"))
    got = {tuple(r) for r in QUERIES["near_copy_owners"](spark, str(tmp_path)).select("component", "owners", "documents").collect()}
    every = P.all_pairs_sparse(T.tfidf(T.term_counts(languages, "doc_id", "text"))).where("theta >= 0.9").collect()
    group = {}
    for r in every:
        both = group.get(r["doc_i"], {r["doc_i"]}) | group.get(r["doc_j"], {r["doc_j"]})
        group |= dict.fromkeys(both, both)
    groups = {frozenset(g) for g in group.values()}
    assert got == {(min(g), len({d % 3 for d in g}), len(g)) for g in groups if len({d % 3 for d in g}) > 1} and len(got) > 10
