"""Link tables as self-joins: edges, PageRank, triangles, clustering coefficients, components."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import landed


def undirected(edges: DataFrame) -> DataFrame:
    """(a, b) with a < b, once each, without loops."""
    return edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    e = undirected(edges)
    return e.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("degree"))


def co_occurrence(df: DataFrame, group: str, item: str, min_support: int = 1) -> DataFrame:
    """(src, dst, w): items that share at least min_support groups, src < dst. Groups are orders or the
    like, of bounded size."""
    own = df.select(group, item).distinct()
    a, b = own.select(group, F.col(item).alias("src")), own.select(group, F.col(item).alias("dst"))
    return a.join(b, group).where("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w")).where(F.col("w") >= min_support)


def pagerank(edges: DataFrame, d: float = 0.85, iters: int = 20, tol: float | None = None, keep_every: int = 3) -> DataFrame:
    """(node, rank), ranks adding up to 1. Rank of nodes without out-links is spread over all nodes (one
    scalar an iteration). Every `keep_every` iterations the ranks are written, which cuts the lineage."""
    e = landed(edges.select("src", "dst").distinct(), "edges")
    nodes = landed(e.select(F.explode(F.array("src", "dst")).alias("node")).distinct(), "nodes")
    n = nodes.count()
    out = e.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    links = landed(e.join(out, "src").select("src", "dst", (1.0 / F.col("deg")).alias("share")), "links")
    sinks = nodes.join(out, nodes["node"] == out["src"], "left_anti")
    rank = nodes.withColumn("rank", F.lit(1.0 / n))
    for k in range(1, iters + 1):
        lost = rank.join(sinks, "node", "left_semi").agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("lost"))
        came = links.join(rank, links["src"] == rank["node"]).groupBy(F.col("dst").alias("_n")).agg(F.sum(F.col("rank") * F.col("share")).alias("got"))
        new = nodes.join(came, nodes["node"] == came["_n"], "left").crossJoin(F.broadcast(lost)).select("node", ((1 - d) / n + d * (F.coalesce("got", F.lit(0.0)) + F.col("lost") / n)).alias("rank"))
        if k % keep_every == 0 or k == iters or tol is not None:
            new = landed(new, f"rank-{k}")
        if tol is not None:
            delta = new.join(rank.withColumnRenamed("rank", "old"), "node").agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0]
            if delta < tol:
                return new
        rank = new
    return rank


def _oriented(edges: DataFrame) -> DataFrame:
    """(x, y): each edge from its node of lower degree to the other, which bounds the fan-out."""
    e, deg = undirected(edges), degrees(edges)
    da, db = deg.select(F.col("node").alias("a"), F.col("degree").alias("da")), deg.select(F.col("node").alias("b"), F.col("degree").alias("db"))
    first = (F.col("da") < F.col("db")) | ((F.col("da") == F.col("db")) & (F.col("a") < F.col("b")))
    return e.join(da, "a").join(db, "b").select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("x"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("y"))


def triangles(edges: DataFrame) -> DataFrame:
    """(x, y, z) once for each triangle: two oriented edges from one node, closed by a semi-join."""
    o = landed(_oriented(edges), "oriented")
    wedge = o.select("x", F.col("y").alias("p")).join(o.select("x", F.col("y").alias("q")), "x").where("p < q")
    closed = o.select(F.least("x", "y").alias("p"), F.greatest("x", "y").alias("q"))
    return wedge.join(closed, ["p", "q"], "left_semi").select("x", F.col("p").alias("y"), F.col("q").alias("z"))


def clustering_coefficient(edges: DataFrame) -> DataFrame:
    """(node, degree, tri, cc): cc is 0 for nodes of degree under 2."""
    tri = triangles(edges).select(F.explode(F.array("x", "y", "z")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("tri"))
    d = degrees(edges).join(tri, "node", "left").fillna(0, ["tri"])
    return d.select("node", "degree", "tri", F.when(F.col("degree") < 2, 0.0).otherwise(2.0 * F.col("tri") / (F.col("degree") * (F.col("degree") - 1))).alias("cc"))


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node that each node reaches. Labels spread to neighbours and jump to
    their label's label, so long chains take few rounds; each round is written. Labels only fall, so there is
    an end."""
    e = undirected(edges)
    both = landed(e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"))), "both")
    label = both.select(F.col("a").alias("node")).distinct().withColumn("component", F.col("node"))
    mark = None
    for k in count():
        near = both.join(label, both["b"] == label["node"]).groupBy(F.col("a").alias("_a")).agg(F.min("component").alias("m"))
        low = label.join(near, label["node"] == near["_a"]).select("node", F.least("component", "m").alias("component"))
        low = landed(low, f"low-{k}")
        far = low.select(F.col("node").alias("_c"), F.col("component").alias("_cc"))
        label = landed(low.join(far, low["component"] == far["_c"], "left").select("node", F.least("component", F.coalesce("_cc", "component")).alias("component")), f"label-{k}")
        now = tuple(label.agg(F.count(F.lit(1)), F.sum(F.col("component").cast("decimal(38,0)"))).first())
        if now == mark:
            return label
        mark = now
