"""Ad hoc reach over the star schema, cohort comparisons, cubes and cross-tabs."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functionals.mannwhitney import mann_whitney
from ..functionals.multinomial import multinomial_llr, outcome_shares
from ..olap import cube as C
from ..rounding import stable
from ..tables import load
from .base import query
from .inference import _mwu_sql

BUYERS = "(SELECT DISTINCT o_custkey FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey WHERE p_brand = '{b}')"


def sales(spark, sf_dir, *cols):
    li, o, p = (load(spark, sf_dir, t) for t in ("lineitem", "orders", "part"))
    return li.join(p, li["l_partkey"] == p["p_partkey"]).join(o, li["l_orderkey"] == o["o_orderkey"]).select(*cols)


def buyers(spark, sf_dir, brand):
    return sales(spark, sf_dir, "o_custkey", "p_brand").where(F.col("p_brand") == brand).select("o_custkey").distinct()


@query("""SELECT r_name, p_type, count(DISTINCT c_custkey) AS customers, count(*) AS lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey WHERE c_mktsegment = 'BUILDING' AND p_brand = 'Brand#2' AND l_shipdate > (SELECT max(l_shipdate) FROM lineitem) - INTERVAL 900 DAY GROUP BY ALL""")
def adhoc_reach(spark, sf_dir):
    """Customers of a segment who bought a brand in the last 900 days, by region and type."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate")
    last = li.agg(F.max("l_shipdate").alias("last"))
    recent = li.crossJoin(F.broadcast(last)).where(F.col("l_shipdate") > F.col("last") - F.expr("INTERVAL 900 DAY"))
    place = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    c = load(spark, sf_dir, "customer").where("c_mktsegment = 'BUILDING'").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "r_name")
    p = load(spark, sf_dir, "part").where("p_brand = 'Brand#2'").select("p_partkey", "p_type")
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey"))
    joined = recent.join(p, F.col("l_partkey") == F.col("p_partkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("r_name", "p_type").agg(F.count_distinct("c_custkey").alias("customers"), F.count(F.lit(1)).alias("lines"))


@query(f"""WITH a AS {BUYERS.format(b='Brand#2')}, b AS {BUYERS.format(b='Brand#17')} SELECT (SELECT count(*) FROM a) AS n_a, (SELECT count(*) FROM b) AS n_b, count(*) AS n_both,
round(count(*)::DOUBLE / (SELECT count(*) FROM (SELECT * FROM a UNION SELECT * FROM b)), 9) + 0.0 AS jaccard FROM a JOIN b USING (o_custkey)""")
def cohort_overlap(spark, sf_dir):
    return C.overlap(buyers(spark, sf_dir, "Brand#2"), buyers(spark, sf_dir, "Brand#17"), "o_custkey").select("n_a", "n_b", "n_both", stable("jaccard", 9).alias("jaccard"))


@query("""WITH m AS (SELECT p_type, count(*) FILTER (p_brand = 'Brand#2')::DOUBLE AS x, count(*) FILTER (p_brand = 'Brand#17')::DOUBLE AS y FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1)
SELECT round(sum(x * y) / sqrt(sum(x * x) * sum(y * y)), 9) + 0.0 AS cosine FROM m""")
def cohort_cosine(spark, sf_dir):
    s = sales(spark, sf_dir, "p_brand", "p_type")
    return C.mix_cosine(s.where("p_brand = 'Brand#2'"), s.where("p_brand = 'Brand#17'"), "p_type").select(stable("cosine", 9).alias("cosine"))


@query(f"""WITH a AS (SELECT c_mktsegment AS o, count(*)::DOUBLE AS n, sum(count(*)) OVER ()::DOUBLE AS t FROM customer JOIN {BUYERS.format(b='Brand#2')} ON o_custkey = c_custkey GROUP BY 1),
b AS (SELECT c_mktsegment AS o, count(*)::DOUBLE / sum(count(*)) OVER () AS q FROM customer JOIN {BUYERS.format(b='Brand#17')} ON o_custkey = c_custkey GROUP BY 1)
SELECT round(2 * sum(n * (ln(n / t) - ln(q))), 7) + 0.0 AS llr FROM a JOIN b USING (o)""")
def cohort_gtest(spark, sf_dir):
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    a, b = (outcome_shares(c.join(buyers(spark, sf_dir, x), F.col("c_custkey") == F.col("o_custkey")), "c_mktsegment") for x in ("Brand#2", "Brand#17"))
    return multinomial_llr(a.select("outcome", "n"), b.select("outcome", "p")).select(stable("llr", 7).alias("llr"))


@query(f"""SELECT sample, n, u, z FROM ({_mwu_sql(f"(SELECT 'a' AS s, c_acctbal FROM customer JOIN {BUYERS.format(b='Brand#2')} ON o_custkey = c_custkey UNION ALL SELECT 'b', c_acctbal FROM customer JOIN {BUYERS.format(b='Brand#17')} ON o_custkey = c_custkey)", 's', 'c_acctbal')})""")
def cohort_mwu(spark, sf_dir):
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_acctbal")
    a, b = (c.join(buyers(spark, sf_dir, x), F.col("c_custkey") == F.col("o_custkey")).select(F.lit(s).alias("s"), "c_acctbal") for s, x in (("a", "Brand#2"), ("b", "Brand#17")))
    return mann_whitney(a.unionByName(b), "s", "c_acctbal").select("sample", "n", "u", stable("z", 8).alias("z"))


STAR = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def star(spark, sf_dir):
    place = load(spark, sf_dir, "nation").join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    c = load(spark, sf_dir, "customer").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "n_name", "r_name")
    return load(spark, sf_dir, "orders").select("o_custkey", "o_orderpriority", "o_totalprice").join(c, F.col("o_custkey") == F.col("c_custkey"))




def measures():
    return {"n": F.count(F.lit(1)), "total": stable(F.sum("o_totalprice"), 2)}


SUMS = "count(*) AS n, round(sum(o_totalprice), 2) + 0.0 AS total"


@query(f"SELECT c_mktsegment, r_name, o_orderpriority, grouping_id(c_mktsegment, r_name, o_orderpriority)::BIGINT AS level, {SUMS} FROM {STAR} GROUP BY CUBE (c_mktsegment, r_name, o_orderpriority)")
def olap_cube(spark, sf_dir):
    return C.cube(star(spark, sf_dir), ["c_mktsegment", "r_name", "o_orderpriority"], measures())


@query(f"SELECT r_name, n_name, grouping_id(r_name, n_name)::BIGINT AS level, {SUMS} FROM {STAR} GROUP BY ROLLUP (r_name, n_name)")
def olap_rollup(spark, sf_dir):
    return C.rollup(star(spark, sf_dir), ["r_name", "n_name"], measures())


@query(f"SELECT c_mktsegment, r_name, grouping_id(c_mktsegment, r_name)::BIGINT AS level, {SUMS} FROM {STAR} GROUP BY GROUPING SETS ((c_mktsegment), (r_name), ())")
def olap_gsets(spark, sf_dir):
    return C.grouping_sets(star(spark, sf_dir), [["c_mktsegment"], ["r_name"], []], ["c_mktsegment", "r_name"], measures())


TYPES = ["click", "error", "purchase", "signup", "view"]


@query("SELECT (dayofweek(ts) + 1)::INTEGER AS weekday, " + ", ".join(f"nullif(count(*) FILTER (event_type = '{t}'), 0) AS {t}" for t in TYPES) + " FROM events GROUP BY 1")
def olap_crosstab(spark, sf_dir):
    e = load(spark, sf_dir, "events").withColumn("weekday", F.dayofweek("ts"))
    return C.crosstab(e, "weekday", "event_type", TYPES, F.count(F.lit(1)))
