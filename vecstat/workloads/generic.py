"""Operators that a user needs around the methods, one query each at least."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import joins as J
from ..operators import sampling as S
from ..resample import rng
from ..rounding import stable
from ..sources import external as X
from ..storage import new_folder
from ..tables import load
from .base import query


@query("SELECT c_custkey, EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AS has_orders FROM customer")
def op_semi_anti(spark, sf_dir):
    c, o = load(spark, sf_dir, "customer").select("c_custkey"), load(spark, sf_dir, "orders").select("o_custkey")
    on = F.col("c_custkey") == F.col("o_custkey")
    return c.join(o, on, "left_semi").withColumn("has_orders", F.lit(True)).unionByName(c.join(o, on, "left_anti").withColumn("has_orders", F.lit(False)))


@query("""SELECT coalesce(a.k, b.k) AS nationkey, a.n AS customers, b.n AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k""")
def op_full_outer(spark, sf_dir):
    a = load(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("nationkey")).agg(F.count(F.lit(1)).alias("customers"))
    b = load(spark, sf_dir, "supplier").groupBy(F.col("s_nationkey").alias("nationkey")).agg(F.count(F.lit(1)).alias("suppliers"))
    return a.join(b, "nationkey", "full_outer")


@query("SELECT p_partkey, k AS factor, round(p_retailprice * k, 6) + 0.0 AS price FROM part, (SELECT unnest([0.9, 1.0, 1.1])::DOUBLE AS k)")
def op_cross_params(spark, sf_dir):
    params = spark.createDataFrame([(0.9,), (1.0,), (1.1,)], "factor double")
    return load(spark, sf_dir, "part").select("p_partkey", "p_retailprice").crossJoin(F.broadcast(params)).select("p_partkey", "factor", stable(F.col("p_retailprice") * F.col("factor")).alias("price"))


@query("SELECT o_orderkey, b AS band FROM orders JOIN (SELECT i AS b, i * 50000.0::DOUBLE AS lo, (i + 1) * 50000.0::DOUBLE AS hi FROM (SELECT unnest(range(0, 12)) AS i)) ON o_totalprice >= lo AND o_totalprice < hi")
def op_interval_join(spark, sf_dir):
    bands = spark.range(12).select(F.col("id").alias("band"), (F.col("id") * 50000.0).alias("lo"), ((F.col("id") + 1) * 50000.0).alias("hi"))
    return J.interval_join(load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), bands, "o_totalprice", "lo", "hi", 50000.0).select("o_orderkey", "band")


@query("""SELECT p.event_id, c.event_id AS last_click FROM (SELECT * FROM events WHERE event_type = 'purchase') p
ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts""")
def op_asof_join(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    clicks = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"), F.col("event_id").alias("last_click"))
    return J.asof_join(e.where("event_type = 'purchase'"), clicks, "user_id", "ts", "click_ts", ["last_click"]).select("event_id", "last_click")


@query("""WITH a AS (SELECT DISTINCT user_id FROM events WHERE value > 200), b AS (SELECT DISTINCT user_id FROM events WHERE event_type = 'error')
SELECT 'union' AS op, count(*) AS n FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect', count(*) FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT * FROM b EXCEPT SELECT * FROM a)""")
def op_setops(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    a, b = e.where("value > 200").select("user_id").distinct(), e.where("event_type = 'error'").select("user_id").distinct()
    count = lambda name, d: d.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n"))
    return count("union", a.union(b).distinct()).unionByName(count("intersect", a.intersect(b))).unionByName(count("except", b.exceptAll(a)))


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT ts::DATE) AS days FROM events GROUP BY 1")
def op_distinct_aggs(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.col("ts").cast("date")).alias("days"))


@query("SELECT l_returnflag, count(*) FILTER (l_discount > 0.05) AS discounted, round(sum(CASE WHEN l_tax = 0 THEN l_extendedprice ELSE 0 END), 2) + 0.0 AS untaxed FROM lineitem GROUP BY 1")
def op_conditional_aggs(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("discounted"), stable(F.sum(F.when(F.col("l_tax") == 0, F.col("l_extendedprice")).otherwise(0.0)), 2).alias("untaxed"))


@query("""SELECT o_orderkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, row_number() OVER w2 AS rn, ntile(4) OVER w2 AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate), w2 AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""")
def op_window_rank(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate")
    w2 = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(spark, sf_dir, "orders").select("o_orderkey", *(f.over(x).cast("long").alias(n) for n, f, x in (("rk", F.rank(), w), ("dr", F.dense_rank(), w), ("rn", F.row_number(), w2), ("q", F.ntile(4), w2))))


@query("""SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id), 4) + 0.0 AS running, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) + 0.0 AS mean3,
lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS before, lead(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS after FROM events""")
def op_window_frames(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return load(spark, sf_dir, "events").select("event_id", stable(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"), stable(F.avg("value").over(w.rowsBetween(-2, 0))).alias("mean3"), F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def op_topk(spark, sf_dir):
    return load(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").limit(25)


@query("SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS bare, upper(left(url, 4)) AS scheme FROM pages")
def op_strings(spark, sf_dir):
    return load(spark, sf_dir, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.char_length(F.regexp_replace("html", "<[^>]*>", "")).cast("long").alias("bare"), F.upper(F.substring("url", 1, 4)).alias("scheme"))


@query("SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, (dayofweek(min(o_orderdate)) + 1)::BIGINT AS first_weekday, datediff('day', min(o_orderdate)::DATE, max(o_orderdate)::DATE) AS span, count(*) AS n FROM orders GROUP BY 1, 2")
def op_dates(spark, sf_dir):
    d = F.col("o_orderdate")
    return load(spark, sf_dir, "orders").groupBy(F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m")).agg(F.dayofweek(F.min(d)).cast("long").alias("first_weekday"), F.datediff(F.max(d).cast("date"), F.min(d).cast("date")).cast("long").alias("span"), F.count(F.lit(1)).alias("n"))


@query("SELECT vec_id, round(list_max(embedding)::DOUBLE, 7) + 0.0 AS top, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: abs(x::DOUBLE))), 6) + 0.0 AS l1 FROM embeddings")
def op_arrays(spark, sf_dir):
    from ..linalg import vector as V

    e = load(spark, sf_dir, "embeddings")
    v = V.doubles("embedding")
    return e.select("vec_id", stable(F.array_max(v), 7).alias("top"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), stable(V.vec_norm(v, 1)).alias("l1"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def op_map_weights(spark, sf_dir):
    """Each user's counts as a map, read back by key."""
    per = load(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    get = lambda k: F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0).cast("long"))
    return m.select("user_id", get("click").alias("click"), get("view").alias("view"), F.size("m").cast("long").alias("kinds"))


@query("SELECT (props->>'k')::BIGINT AS k, count(*) AS n, round(avg(value), 6) + 0.0 AS mean FROM events GROUP BY 1")
def op_json_props(spark, sf_dir):
    e = load(spark, sf_dir, "events").select(F.from_json("props", "k long")["k"].alias("k"), "value")
    return e.groupBy("k").agg(F.count(F.lit(1)).alias("n"), stable(F.avg("value")).alias("mean"))


@query("SELECT event_type, round(quantile_cont(value, 0.1), 6) + 0.0 AS q10, round(quantile_cont(value, 0.9), 6) + 0.0 AS q90 FROM events GROUP BY 1")
def op_quantiles_exact(spark, sf_dir):
    return load(spark, sf_dir, "events").groupBy("event_type").agg(stable(F.percentile("value", F.lit(0.1))).alias("q10"), stable(F.percentile("value", F.lit(0.9))).alias("q90"))


@query("SELECT round(quantile_cont(value, 0.5), 6) + 0.0 AS exact, true AS within FROM events")
def op_sketch_quantile(spark, sf_dir):
    """Opt-in approximation: mergeable sketches by day, merged to a median, beside the exact one; whether
    its rank is within the sketch's error of 1.65 % (k = 200)."""
    e = load(spark, sf_dir, "events")
    per = e.groupBy(F.col("ts").cast("date").alias("day")).agg(F.kll_sketch_agg_double("value").alias("k"))
    merged = per.agg(F.collect_list("k").alias("ks"))
    fold = F.aggregate(F.slice("ks", 2, F.size("ks")), F.element_at("ks", 1), lambda a, b: F.kll_sketch_merge_double(a, b))
    median = merged.select(F.kll_sketch_get_quantile_double(fold, F.lit(0.5)).alias("median"))
    both = e.crossJoin(F.broadcast(median)).agg(F.percentile("value", F.lit(0.5)).alias("exact"), F.avg((F.col("value") <= F.col("median")).cast("double")).alias("share"))
    return both.select(stable("exact").alias("exact"), (F.abs(F.col("share") - 0.5) < 0.0165).alias("within"))


@query("SELECT (SELECT count(DISTINCT text) FROM documents) AS texts, (SELECT count(DISTINCT source) FROM documents) AS sources, true AS texts_within, true AS sources_within")
def op_approx_distinct(spark, sf_dir):
    """Sketched distinct counts beside the exact ones: within three standard errors."""
    d = load(spark, sf_dir, "documents").agg(
        F.count_distinct("text").alias("texts"), F.count_distinct("source").alias("sources"),
        F.approx_count_distinct("text", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("source")).alias("b"),
    )
    near = lambda a, n, e: F.abs(F.col(a) - F.col(n)) <= 3 * e * F.col(n)
    return d.select("texts", "sources", near("a", "texts", 0.02).alias("texts_within"), near("b", "sources", 0.02).alias("sources_within"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY 1 ORDER BY n DESC, event_type LIMIT 3")
def op_approx_topk(spark, sf_dir):
    """The three most frequent values by a bounded sketch: exact while it holds every distinct value."""
    found = load(spark, sf_dir, "events").agg(F.expr("approx_top_k(event_type, 3)").alias("top"))
    return found.select(F.explode("top").alias("t")).select(F.col("t.item").alias("event_type"), F.col("t.count").alias("n"))


@query(f"SELECT event_id, event_type FROM events ORDER BY {rng.uniform_sql('event_id', 42)}, event_id LIMIT 100")
def op_reservoir(spark, sf_dir):
    """A sample of 100 rows of one scan: each task keeps its smallest keyed numbers."""
    return S.reservoir(load(spark, sf_dir, "events").select("event_id", "event_type"), "event_id", 100)


@query(f"SELECT event_id, value FROM events WHERE {rng.uniform_sql('event_id', 42)} < {int(0.1 * rng.P)}")
def op_hash_sample(spark, sf_dir):
    return S.hash_sample(load(spark, sf_dir, "events").select("event_id", "value"), "event_id", 0.1)


@query(f"SELECT event_id, event_type FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY {rng.uniform_sql('event_id', 42)}, event_id) AS k FROM events) WHERE k <= 50")
def op_stratified_sample(spark, sf_dir):
    return S.stratified_sample(load(spark, sf_dir, "events").select("event_id", "event_type"), "event_type", "event_id", 50)


@query(f"""WITH s AS (SELECT DISTINCT user_id FROM events WHERE {rng.uniform_sql('event_id', 42)} < {int(0.01 * rng.P)})
SELECT (SELECT count(DISTINCT user_id) FROM events) AS groups, (SELECT count(*) FROM s) AS groups_in_sample, (SELECT count(DISTINCT user_id) FROM events) - (SELECT count(*) FROM s) AS groups_lost""")
def sample_tail_loss(spark, sf_dir):
    """Users that a one per cent sample loses."""
    return S.tail_loss(load(spark, sf_dir, "events"), "user_id", "event_id", 0.01)


def _roundtrip(spark, sf_dir, fmt, **options):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value")
    path = new_folder(spark, f"trip-{fmt}")
    X.unload(e, fmt, path, **options)
    back = X.clean(X.attach(spark, f"trip_{fmt}", fmt, path, e.schema, **{k: v for k, v in options.items() if k == "header"}))
    return back.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), stable(F.sum("value"), 4).alias("total"), F.sum("user_id").alias("users"))


TRIP = "SELECT event_type, count(*) AS n, round(sum(value), 4) + 0.0 AS total, sum(user_id)::BIGINT AS users FROM events GROUP BY 1"


@query(TRIP)
def op_roundtrip_csv(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "csv", header="true", compression="gzip")


@query(TRIP)
def op_roundtrip_json(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "json")


@query(TRIP)
def op_roundtrip_orc(spark, sf_dir):
    return _roundtrip(spark, sf_dir, "orc", compression="zstd")


@query("""SELECT 'key(l_orderkey, l_linenumber)' AS "column", (SELECT count(*) FROM lineitem) AS n, (SELECT count(*) FROM lineitem) - (SELECT count(*) FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem)) AS surplus""")
def op_quality_report(spark, sf_dir):
    r = X.quality_report(load(spark, sf_dir, "lineitem"), ["l_orderkey", "l_linenumber"])
    return r.where(F.col("column").startswith("key(")).select("column", "n", F.col("nulls").alias("surplus"))


@query("SELECT event_id AS reading, (user_id % 10)::INTEGER AS sensor, value AS level FROM events")
def feed_source(spark, sf_dir):
    """The events as a simulated service's readings, landed in the shared folder and fed through the Python
    data source interface."""
    from ..session import ship
    from ..storage import landed

    held = landed(load(spark, sf_dir, "events").select(F.col("event_id").alias("reading"), F.pmod("user_id", F.lit(10)).cast("int").alias("sensor"), F.col("value").alias("level")), "feed")
    ship(spark).dataSource.register(X.FeedSource)
    return spark.read.format("vecstat_feed").option("files", "\n".join(held.inputFiles())).load()
