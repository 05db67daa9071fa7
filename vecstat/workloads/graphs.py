"""Graph jobs over co-purchase links."""

from __future__ import annotations

from ..graph import links as G
from ..rounding import stable
from ..tables import load
from .base import query

SUPPORT = 2
EDGES = f"SELECT a.l_partkey AS src, b.l_partkey AS dst, count(*) AS w FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY ALL HAVING count(*) >= {SUPPORT}"
BOTH = f"WITH RECURSIVE e AS MATERIALIZED ({EDGES}), u AS MATERIALIZED (SELECT src AS a, dst AS b FROM e UNION ALL SELECT dst, src FROM e)"


def edges(spark, sf_dir):
    return G.co_occurrence(load(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", SUPPORT)


@query(EDGES)
def graph_edges(spark, sf_dir):
    return edges(spark, sf_dir)


@query(f"{BOTH} SELECT a AS node, count(*) AS degree FROM u GROUP BY a")
def graph_degree(spark, sf_dir):
    return G.degrees(edges(spark, sf_dir))


def _pagerank_sql(iters: int) -> str:
    steps = ["r0 AS (SELECT node, 1.0::DOUBLE / (SELECT count(*) FROM n) AS rank FROM n)"]
    for k in range(1, iters + 1):
        steps.append(
            f"r{k} AS MATERIALIZED (SELECT n.node, 0.15::DOUBLE / (SELECT count(*) FROM n) + 0.85 * (coalesce(g.got, 0) + (SELECT coalesce(sum(rank), 0) FROM r{k - 1} WHERE node NOT IN (SELECT src FROM o)) / (SELECT count(*) FROM n)) AS rank "
            f"FROM n LEFT JOIN (SELECT e.dst, sum(r.rank / o.deg) AS got FROM e JOIN o USING (src) JOIN r{k - 1} r ON r.node = e.src GROUP BY e.dst) g ON g.dst = n.node)"
        )
    return f"WITH e AS MATERIALIZED (SELECT src, dst FROM ({EDGES})), n AS MATERIALIZED (SELECT src AS node FROM e UNION SELECT dst FROM e), o AS MATERIALIZED (SELECT src, count(*)::DOUBLE AS deg FROM e GROUP BY src), " + ", ".join(steps) + f" SELECT node, round(rank, 9) + 0.0 AS rank FROM r{iters}"


@query(_pagerank_sql(6))
def pagerank(spark, sf_dir):
    """Six iterations over the directed links (from the smaller part key to the greater)."""
    return G.pagerank(edges(spark, sf_dir), iters=6).select("node", stable("rank", 9).alias("rank"))


TRI = f"{BOTH}, t AS (SELECT x.src AS a, x.dst AS b, y.dst AS c FROM e x JOIN e y ON x.dst = y.src JOIN e z ON z.src = x.src AND z.dst = y.dst)"


@query(f"{TRI} SELECT count(*)::BIGINT AS triangles FROM t")
def triangles(spark, sf_dir):
    from pyspark.sql import functions as F

    return G.triangles(edges(spark, sf_dir)).agg(F.count(F.lit(1)).alias("triangles"))


@query(f"""{TRI}, d AS (SELECT a AS node, count(*) AS degree FROM u GROUP BY a), c AS (SELECT node, count(*) AS tri FROM (SELECT a AS node FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY node)
SELECT node, degree, coalesce(tri, 0)::BIGINT AS tri, round(CASE WHEN degree < 2 THEN 0.0 ELSE 2.0::DOUBLE * coalesce(tri, 0) / (degree * (degree - 1)) END, 9) + 0.0 AS cc FROM d LEFT JOIN c USING (node)""")
def clustering_coef(spark, sf_dir):
    return G.clustering_coefficient(edges(spark, sf_dir)).select("node", "degree", "tri", stable("cc", 9).alias("cc"))


@query(f"{BOTH}, r(a, b) AS (SELECT DISTINCT a, a FROM u UNION SELECT r.a, u.b FROM r JOIN u ON r.b = u.a) SELECT a AS node, min(b) AS component FROM r GROUP BY a")
def graph_components(spark, sf_dir):
    return G.components(edges(spark, sf_dir))
