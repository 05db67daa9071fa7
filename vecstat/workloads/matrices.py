"""Matrix algebra on the embeddings and on customer-part counts; distances and covariances."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..linalg import matrix as M
from ..linalg import vector as V
from ..rounding import stable
from ..tables import load
from .base import query


def embeddings(spark: SparkSession, sf_dir: str) -> M.RowMatrix:
    return M.RowMatrix.from_df(load(spark, sf_dir, "embeddings"), "vec_id", "embedding")


def cells(m: DataFrame, digits: int = 9) -> DataFrame:
    return m.select("row_id", F.posexplode("vector").alias("idx", "v")).select("row_id", F.col("idx").cast("long").alias("idx"), stable("v", digits).alias("value"))


CELLS = "SELECT vec_id AS row_id, unnest(embedding)::DOUBLE AS v, unnest(range(0, len(embedding))) AS idx FROM embeddings"


@query(f"""WITH a AS ({CELLS}), b AS (SELECT (row_id + 1) % (SELECT count(*) FROM embeddings) AS row_id, idx, v FROM a)
SELECT row_id, idx, round(a.v + b.v, 9) + 0.0 AS value FROM a JOIN b USING (row_id, idx)""")
def mat_add(spark, sf_dir):
    a = embeddings(spark, sf_dir)
    n = a.df.count()
    b = M.RowMatrix(a.df.select(F.pmod(F.col("row_id") + 1, F.lit(n)).alias("row_id"), "vector"))
    return cells((a + b).df)


@query(f"""WITH a AS ({CELLS}), b AS (SELECT (row_id + 1) % (SELECT count(*) FROM embeddings) AS row_id, idx, v FROM a)
SELECT row_id, idx, round(a.v * b.v - (a.v - b.v), 9) + 0.0 AS value FROM a JOIN b USING (row_id, idx)""")
def mat_hadamard_sub(spark, sf_dir):
    a = embeddings(spark, sf_dir)
    n = a.df.count()
    b = M.RowMatrix(a.df.select(F.pmod(F.col("row_id") + 1, F.lit(n)).alias("row_id"), "vector"))
    return cells((a.hadamard(b) - (a - b)).df)


@query(f"SELECT row_id, idx, round(2.5 * v, 9) + 0.0 AS value FROM ({CELLS})")
def mat_scale(spark, sf_dir):
    return cells((2.5 * embeddings(spark, sf_dir)).df)


@query(f"""WITH a AS ({CELLS}), c AS (SELECT idx, avg(v) AS m FROM a JOIN embeddings e ON e.vec_id = a.row_id WHERE e.label = 0 GROUP BY idx)
SELECT row_id, round(sum(v * m), 8) + 0.0 AS value FROM a JOIN c USING (idx) GROUP BY row_id""")
def mat_vec(spark, sf_dir):
    a = embeddings(spark, sf_dir)
    zero = load(spark, sf_dir, "embeddings").where("label = 0").select(V.doubles("embedding").alias("v"))
    centroid = zero.agg(V.vec_aggregate("v", a.k, F.avg).alias("c")).first()[0]
    return a.matvec(centroid).select("row_id", stable("value", 8).alias("value"))


@query(f"""WITH a AS ({CELLS}) SELECT idx, round(sum(v * label), 8) + 0.0 AS value FROM a JOIN embeddings e ON e.vec_id = a.row_id GROUP BY idx""")
def vec_mat(spark, sf_dir):
    u = load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("row_id"), F.col("label").cast("double").alias("val"))
    return embeddings(spark, sf_dir).rmatvec(u).select(F.col("idx").cast("long").alias("idx"), stable("value", 8).alias("value"))


@query(f"SELECT idx AS row_id, row_id AS idx, round(v, 9) + 0.0 AS value FROM ({CELLS})")
def mat_transpose(spark, sf_dir):
    return cells(embeddings(spark, sf_dir).transpose().df)


@query(f"SELECT idx AS row_id, row_id AS idx, round(v, 9) + 0.0 AS value FROM ({CELLS})")
def mat_transpose_series(spark, sf_dir):
    return cells(embeddings(spark, sf_dir).transpose(method="series").df)


@query(f"SELECT idx AS i, row_id AS j, round(v, 9) + 0.0 AS v FROM ({CELLS})")
def mat_transpose_coord(spark, sf_dir):
    return embeddings(spark, sf_dir).to_coord(drop_zero=False).T.df.select("i", "j", stable("v", 9).alias("v"))


@query(f"WITH a AS ({CELLS}) SELECT x.idx AS i, y.idx AS j, round(sum(x.v * y.v), 7) + 0.0 AS v FROM a x JOIN a y USING (row_id) WHERE x.idx <= y.idx GROUP BY ALL")
def mat_gram(spark, sf_dir):
    g = embeddings(spark, sf_dir).gram()
    return spark.createDataFrame([(i, j, float(round(g[i, j], 7)) + 0.0) for i in range(len(g)) for j in range(i, len(g))], "i long, j long, v double")


@query(f"WITH a AS ({CELLS}), b AS (SELECT * FROM a) SELECT x.idx AS i, y.idx AS j, round(sum(x.v * y.v), 7) + 0.0 AS v FROM a x JOIN b y USING (row_id) GROUP BY ALL")
def mat_mul_blocks(spark, sf_dir):
    c = embeddings(spark, sf_dir).to_coord()
    product = (M.BlockMatrix.from_coord(c.T, 32) @ M.BlockMatrix.from_coord(c, 32)).to_coord().df
    return product.select("i", "j", stable("v", 7).alias("v"))


@query(f"WITH a AS ({CELLS}), b AS (SELECT * FROM a WHERE row_id < 64 AND idx < 64) SELECT a.row_id, b.idx, round(sum(a.v * b.v), 7) + 0.0 AS value FROM a JOIN b ON a.idx = b.row_id GROUP BY ALL")
def mat_mul_small(spark, sf_dir):
    """The embeddings times the square of their own first rows (a driver-sized factor by construction)."""
    a = embeddings(spark, sf_dir)
    top = np.array([r[1] for r in sorted(a.df.where(F.col("row_id") < a.k).collect())])
    return cells((a @ top).df, 7)


COUNTS = "SELECT o_custkey AS i, l_partkey AS j, count(*)::DOUBLE AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"


def purchases(spark: SparkSession, sf_dir: str) -> M.CoordMatrix:
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    counts = li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.col("o_custkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.count(F.lit(1)).cast("double").alias("v"))
    return M.CoordMatrix(counts)


@query(f"WITH c AS ({COUNTS}) SELECT x.i AS i, y.i AS j, sum(x.v * y.v) AS v FROM c x JOIN c y USING (j) GROUP BY ALL")
def mat_mul_sparse(spark, sf_dir):
    """Customers by shared parts: C C' in coordinates."""
    c = purchases(spark, sf_dir)
    return (c @ c.T).df


@query(f"WITH c AS ({COUNTS}) SELECT i, j, v + v AS v FROM c")
def mat_add_coord(spark, sf_dir):
    c = purchases(spark, sf_dir)
    return (c + c).df


@query(f"WITH c AS ({COUNTS}), p AS (SELECT p_partkey AS j, p_retailprice AS price FROM part) SELECT i AS row_id, round(sum(v * price), 4) + 0.0 AS value FROM c JOIN p USING (j) GROUP BY i")
def mat_vec_distributed(spark, sf_dir):
    price = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("idx"), F.col("p_retailprice").alias("val"))
    return purchases(spark, sf_dir).matvec(price).select("row_id", stable("value", 4).alias("value"))


@query("""SELECT a.vec_id AS i, b.vec_id AS j, round(list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 7) + 0.0 AS d
FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0""")
def dist_matrix(spark, sf_dir):
    """Distances of every row whose id is divisible by 20 to all other rows."""
    return M.query_distances(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", F.pmod("vec_id", F.lit(20)) == 0).select("i", "j", stable("d", 7).alias("d"))


@query("""SELECT a.vec_id AS i, b.vec_id AS j, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 7) + 0.0 AS d
FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0""")
def cosine_matrix(spark, sf_dir):
    """Cosines of every row whose id is divisible by 20 with all other rows."""
    return M.query_distances(load(spark, sf_dir, "embeddings"), "vec_id", "embedding", F.pmod("vec_id", F.lit(20)) == 0, "cosine").select("i", "j", stable("d", 7).alias("d"))


NUMBERS = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]


def _pairs_sql(f: str, digits: int) -> str:
    return " UNION ALL ".join(f"SELECT '{a}' AS i, '{b}' AS j, round({f}({a}, {b}), {digits}) + 0.0 AS value FROM lineitem" for k, a in enumerate(NUMBERS) for b in NUMBERS[k:])


@query(_pairs_sql("covar_samp", 3))
def cov_matrix(spark, sf_dir):
    return M.covariance(load(spark, sf_dir, "lineitem"), NUMBERS).select("i", "j", stable("value", 3).alias("value"))


@query(_pairs_sql("corr", 9))
def corr_matrix(spark, sf_dir):
    return M.covariance(load(spark, sf_dir, "lineitem"), NUMBERS, correlation=True).select("i", "j", stable("value", 9).alias("value"))
