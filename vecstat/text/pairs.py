"""Pairs of similar documents over sparse weights: exact by an inverted index, pruned or hashed."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..linalg import vector as V
from ..storage import landed


def with_norms(w: DataFrame) -> DataFrame:
    """(doc, term, w, norm): each document's norm once."""
    return w.select("doc", "term", "w", F.sqrt(F.sum(F.col("w") * F.col("w")).over(Window.partitionBy("doc"))).alias("norm")).where("norm > 0")


def _theta(metric: str):
    dot = F.sum(F.col("w_i") * F.col("w_j"))
    norms = F.first("norm_i") * F.first("norm_j")
    return {"cosine": dot / norms, "squared_norm": dot / (norms * norms), "dot": dot}[metric]


def _sides(w: DataFrame):
    return (w.select("term", *(F.col(c).alias(f"{a}_{s}") for c, a in (("doc", "doc"), ("w", "w"), ("norm", "norm")))) for s in "ij")


def all_pairs_sparse(w: DataFrame, metric: str = "cosine") -> DataFrame:
    """(doc_i, doc_j, theta) of every pair i > j that shares a weighted term: a self-join on the term, then
    sums. Exact; its cost is the sum of squared document frequencies."""
    one, two = _sides(with_norms(w))
    return one.join(two, "term").where("doc_i > doc_j").groupBy("doc_i", "doc_j").agg(_theta(metric).alias("theta"))


def similar_pairs(w: DataFrame, min_cos: float, metric: str = "cosine") -> DataFrame:
    """The pairs with cosine of at least min_cos, exactly, by prefix filtering: with a document's terms in
    order of rising document frequency, weight that could not reach min_cos on its own need not be indexed.
    Candidates share an indexed term and could reach min_cos if it were their first one; each is verified
    from the two documents' packed terms, which travel once a pair."""
    unit = landed(with_norms(w).select(F.col("doc"), F.xxhash64("term").alias("t"), (F.col("w") / F.col("norm")).alias("u"), "norm"), "unit")
    df = unit.groupBy("t").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    # from the rarest term on: the squared weight of a term and all commoner ones; below min_cos^2 a term
    # and its commoner successors can't make a pair alone
    rest = F.sum(F.col("u") * F.col("u")).over(Window.partitionBy("doc").orderBy("c", "t").rowsBetween(0, Window.unboundedFollowing))
    least = min_cos * (1 - 1e-9)
    prefix = unit.join(df, "t").withColumn("rest", rest).where(F.col("rest") >= least * least)
    one, two = (prefix.select("t", *(F.col(c).alias(f"{c}_{s}") for c in ("doc", "u", "rest"))) for s in "ij")
    after = lambda s: F.greatest(F.lit(0.0), F.col(f"rest_{s}") - F.col(f"u_{s}") * F.col(f"u_{s}"))
    could = F.col("u_i") * F.col("u_j") + F.sqrt(after("i") * after("j")) >= least
    candidates = landed(one.join(two, "t").where((F.col("doc_i") > F.col("doc_j")) & could).select("doc_i", "doc_j").distinct(), "candidates")
    live = candidates.select(F.explode(F.array("doc_i", "doc_j")).alias("doc")).distinct()
    packed = unit.join(live, "doc", "left_semi").groupBy("doc").agg(F.sort_array(F.collect_list(F.struct("t", "u"))).alias("p"), F.first("norm").alias("norm"))
    packed = landed(packed.select("doc", F.col("p.t").alias("t"), F.col("p.u").alias("u"), "norm"), "packed")
    side = lambda s: packed.select(*(F.col(c).alias(f"{c}_{s}") for c in ("doc", "t", "u", "norm")))
    both = candidates.join(side("i"), "doc_i").join(side("j"), "doc_j").select("doc_i", "doc_j", "t_i", "u_i", "t_j", "u_j", "norm_i", "norm_j")
    kind = candidates.schema["doc_i"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            cos = []
            for ti, ui, tj, uj in zip(*(batch.column(k) for k in (2, 3, 4, 5)), strict=True):
                _, a, b = np.intersect1d(ti.values.to_numpy(), tj.values.to_numpy(), assume_unique=True, return_indices=True)
                cos.append(float(ui.values.to_numpy()[a] @ uj.values.to_numpy()[b]))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cos, pa.float64()), batch.column(6), batch.column(7)], ["doc_i", "doc_j", "cos", "norm_i", "norm_j"])

    scored = both.mapInArrow(run, f"doc_i {kind}, doc_j {kind}, cos double, norm_i double, norm_j double").where(F.col("cos") >= min_cos)
    theta = {"cosine": F.col("cos"), "squared_norm": F.col("cos") / (F.col("norm_i") * F.col("norm_j")), "dot": F.col("cos") * F.col("norm_i") * F.col("norm_j")}[metric]
    return scored.select("doc_i", "doc_j", theta.alias("theta"))


def owner_groups(groups: DataFrame, owners: DataFrame) -> DataFrame:
    """(component, owners, documents) of groups of near copies that several owners hold: `owners` is
    (node, owner), an advertiser of a page or the like."""
    both = groups.join(owners, "node")
    return both.groupBy("component").agg(F.count_distinct("owner").alias("owners"), F.count_distinct("node").alias("documents")).where("owners > 1")


def top_k_pairs(pairs: DataFrame, k: int) -> DataFrame:
    """(doc, other, theta, rank): the k most similar partners of each document, ties by id."""
    both = pairs.select(F.col("doc_i").alias("doc"), F.col("doc_j").alias("other"), "theta").unionByName(pairs.select(F.col("doc_j").alias("doc"), F.col("doc_i").alias("other"), "theta"))
    w = Window.partitionBy("doc").orderBy(F.round("theta", 9).desc(), "other")
    return both.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def hyperplane_candidates(df: DataFrame, row_id: str, vector: str, k: int, bands: int = 12, bits: int = 8, seed: int = 1, queries=None) -> DataFrame:
    """(i, j) candidates of dense vectors by signs of random projections: an equi-join on bands of bits. With
    `queries` (a condition on df) i is a row that it marks and j any other; otherwise i > j.
    Approximate; recall is measured in the tests."""
    planes = np.random.Generator(np.random.Philox(seed)).standard_normal((bands, bits, k)).reshape(-1, k)
    data = df.select(F.col(row_id).alias("id"), V.doubles(vector).alias("v"), (F.lit(True) if queries is None else queries).alias("asked")).where(F.size("v") == k)
    kind = data.schema["id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            v = batch.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, k)
            key = (((v @ planes.T) > 0).reshape(-1, bands, bits) * (1 << np.arange(bits))).sum(axis=2) + (np.arange(bands) << bits)
            at = pa.array(np.repeat(np.arange(len(v)), bands))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(at), pa.array(key.ravel().astype(np.int64)), batch.column(2).take(at)], ["id", "key", "asked"])

    banded = data.mapInArrow(run, f"id {kind}, key long, asked boolean")
    one, two = banded.where("asked").select("key", F.col("id").alias("i")), banded.select("key", F.col("id").alias("j"))
    return one.join(two, "key").where("i > j" if queries is None else "i <> j").select("i", "j").distinct()


def similar_vectors(df: DataFrame, row_id: str, vector: str, k: int, min_cos: float, bands: int = 24, bits: int = 8, seed: int = 1, queries=None) -> DataFrame:
    """(i, j, cos) of dense vectors with cosine of at least min_cos: hyperplane candidates, each checked. Pairs
    that no band brings together are missed: at a cosine c a band does with (1 - acos(c) / pi)^bits."""
    found = hyperplane_candidates(df, row_id, vector, k, bands, bits, seed, queries)
    side = lambda s: df.select(F.col(row_id).alias(s), F.col(vector).alias(f"v_{s}"))
    both = found.join(side("i"), "i").join(side("j"), "j")
    return both.select("i", "j", V.cosine("v_i", "v_j").alias("cos")).where(F.col("cos") >= min_cos)


def joining(pairs: DataFrame) -> DataFrame:
    """The pairs that join two groups of those before them in their partition: they connect the same documents,
    and are fewer than the documents of a partition."""
    kind = pairs.schema["doc_i"].dataType.simpleString()

    def run(batches):
        up: dict = {}
        for batch in batches:
            kept = []
            for k, (i, j) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                ends = []
                for x in (i, j):
                    while (y := up.setdefault(x, x)) != x:
                        up[x] = x = up[y]
                    ends.append(x)
                if ends[0] != ends[1]:
                    up[ends[0]] = ends[1]
                    kept.append(k)
            yield batch.take(pa.array(kept, pa.int64()))

    return pairs.select("doc_i", "doc_j").mapInArrow(run, f"doc_i {kind}, doc_j {kind}")


def near_copy_groups(pairs: DataFrame) -> DataFrame:
    """(node, component): groups of documents connected by pairs."""
    from ..graph.links import components

    return components(joining(pairs).select(F.col("doc_i").alias("src"), F.col("doc_j").alias("dst")))
