"""Layers, raw files, partitions, MapReduce, shredding, running estimates, streams and baselines."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..baselines import baselines as B
from ..mapreduce import functions as MF
from ..mapreduce.job import MapReduce, run_config, shred
from ..online import running as R
from ..resample import rng
from ..rounding import stable
from ..sources import external as X
from ..storage import new_folder
from ..streaming import events as S
from ..tables import load
from ..warehouse.layers import Layers
from ..warehouse.storage import PartitionedTable, StorageSpec
from .base import query

DAILY = "SELECT ts::DATE AS day, user_id, count(*) AS n, round(sum(value), 4) + 0.0 AS total FROM events GROUP BY ALL"


def _layers(spark) -> Layers:
    return Layers(spark, prefix=f"v{uuid.uuid4().hex[:10]}_").ensure()


def _daily_user(spark, sf_dir, layers):
    raw = layers.write(load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value"), "staging", "events")
    daily = raw.groupBy(F.col("ts").cast("date").alias("day"), "user_id").agg(F.count(F.lit(1)).alias("n"), stable(F.sum("value"), 4).alias("total"))
    return layers.promote(daily, "production", "daily_user", ["day", "user_id"])


@query(DAILY)
def layer_daily(spark, sf_dir):
    """Raw events in staging, a daily aggregate promoted to production."""
    return _daily_user(spark, sf_dir, _layers(spark))


@query("SELECT month(ts)::BIGINT AS month, count(*)::BIGINT AS n, round(sum(value), 3) + 0.0 AS total FROM events GROUP BY 1")
def layer_monthly(spark, sf_dir):
    layers = _layers(spark)
    daily = _daily_user(spark, sf_dir, layers)
    return layers.publish_report(daily.groupBy(F.month("day").cast("long").alias("month")).agg(F.sum("n").alias("n"), stable(F.sum("total"), 3).alias("total")), "monthly", ["month"])


@query("SELECT user_id, sum(n)::BIGINT AS n, 'heavy' AS tag FROM (SELECT user_id, count(*) AS n FROM events GROUP BY 1) GROUP BY user_id HAVING sum(n) >= 60")
def layer_crossjoin(spark, sf_dir):
    """A sandbox table joined with production."""
    layers = _layers(spark)
    daily = _daily_user(spark, sf_dir, layers)
    heavy = daily.groupBy("user_id").agg(F.sum("n").alias("n")).where("n >= 60").select("user_id", F.lit("heavy").alias("tag"))
    mine = layers.write(heavy, "sandbox", "heavy")
    return daily.join(mine, "user_id").groupBy("user_id", "tag").agg(F.sum("n").alias("n")).select("user_id", "n", "tag")


@query("SELECT event_type, count(*) AS n, round(avg(value), 6) + 0.0 AS mean FROM events GROUP BY 1")
def elt_events(spark, sf_dir):
    """Events as raw JSON lines with broken ones among them, attached in place, cleaned and landed."""
    path = new_folder(spark, "raw")
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "value")
    lines = e.select(F.to_json(F.struct("*")).alias("value")).unionByName(e.where("event_type = 'error'").select(F.lit('{"event_id": broken').alias("value")))
    lines.write.text(path)
    raw = X.attach(spark, "raw_events", "json", path, e.schema)
    landed = X.load_files(X.clean(raw), new_folder(spark, "landed"))
    return landed.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), stable(F.avg("value")).alias("mean"))


@query("SELECT 10::BIGINT AS n, 10::BIGINT AS found")
def elt_limit_probe(spark, sf_dir):
    """A look at ten transformed rows of a raw file, whichever come first; all are rows of the source."""
    path = new_folder(spark, "probe")
    e = load(spark, sf_dir, "events").select("event_id", "value")
    e.write.csv(path)
    raw = X.attach(spark, "probe_events", "csv", path, "event_id long, value double")
    probe = X.clean(raw).select("event_id", F.round("value").alias("rounded")).limit(10)
    both = probe.join(e.select(F.col("event_id").alias("id"), F.round("value").alias("own")), F.col("event_id") == F.col("id"), "left")
    return both.agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("rounded") == F.col("own")).alias("found"))


MONTHS = [(f"{y}-{m:02d}", f"{y + (m == 12)}-{m % 12 + 1:02d}") for y in range(1992, 2003) for m in (1, 4, 7, 10)]
YEARS = [(str(y), str(y + 1)) for y in range(1990, 2006)]


def _lineitem(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice", "l_returnflag", F.date_format("l_shipdate", "yyyy-MM-dd").alias("shipped"))


def _table(spark, sf_dir, spec=None):
    li = _lineitem(spark, sf_dir)
    t = PartitionedTable(spark, new_folder(spark, "parts"), li.schema, "shipped", "l_returnflag")
    t.load(li, YEARS, ["A", "N", "R"], spec)
    return t


@query("SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice), 2) + 0.0 AS total FROM lineitem WHERE l_shipdate >= '1995-03-01' AND l_shipdate < '1996-06-01' GROUP BY 1")
def part_exclusion(spark, sf_dir):
    """A range of the partitioned table: excluded partitions are never opened; two hold other formats."""
    t = _table(spark, sf_dir)
    t.migrate("1995:1996:A", StorageSpec("append_row", "medium"))
    t.migrate("1996:1997:N", StorageSpec("append_column", "most"))
    return t.scan("1995-03-01", "1996-06-01").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), stable(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT l_returnflag, year(l_shipdate)::BIGINT AS y, count(*) AS n, round(sum(CASE WHEN year(l_shipdate) = 1997 AND l_returnflag = 'R' THEN 2 * l_extendedprice ELSE l_extendedprice END), 2) + 0.0 AS total FROM lineitem GROUP BY ALL")
def part_exchange(spark, sf_dir):
    """One partition swapped for a corrected copy."""
    t = _table(spark, sf_dir)
    fixed = t.scan("1997", "1998", "R").withColumn("l_extendedprice", 2 * F.col("l_extendedprice"))
    t.exchange("1997:1998:R", fixed)
    return t.scan().groupBy("l_returnflag", F.substring("shipped", 1, 4).cast("long").alias("y")).agg(F.count(F.lit(1)).alias("n"), stable(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT year(l_shipdate)::BIGINT AS y, count(*) AS n, year(l_shipdate) < 1996 AS archived FROM lineitem GROUP BY ALL")
def part_rolloff(spark, sf_dir):
    """Years before 1996 rolled off into an archive."""
    t = _table(spark, sf_dir)
    t.roll_off("1996")
    each = lambda x, old: x.scan().groupBy(F.substring("shipped", 1, 4).cast("long").alias("y")).agg(F.count(F.lit(1)).alias("n")).withColumn("archived", F.lit(old))
    return each(t, False).unionByName(each(t.archive(), True))


BY_FLAG_AND_YEAR = "SELECT f AS l_returnflag, y, count(*) AS n, round(sum(p), 2) + 0.0 AS total FROM ({rows}) GROUP BY ALL"
ORDER_ROWS = "SELECT o_orderstatus AS f, year(CASE WHEN {late} THEN o_orderdate + INTERVAL 1 YEAR ELSE o_orderdate END)::BIGINT AS y, {price} AS p FROM orders"


def _orders(spark, sf_dir, spec=None):
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_totalprice", F.date_format("o_orderdate", "yyyy-MM-dd").alias("ordered"))
    t = PartitionedTable(spark, new_folder(spark, "orders"), o.schema, "ordered")
    t.load(o, YEARS, spec=spec)
    return t, o


def _by_flag_and_year(t):
    each = t.scan().groupBy(F.col("o_orderstatus").alias("l_returnflag"), F.substring("ordered", 1, 4).cast("long").alias("y"))
    return each.agg(F.count(F.lit(1)).alias("n"), stable(F.sum("o_totalprice"), 2).alias("total"))


@query(BY_FLAG_AND_YEAR.format(rows=ORDER_ROWS.format(late="o_orderpriority = '1-URGENT'", price="CASE WHEN o_orderpriority = '1-URGENT' THEN o_totalprice + 1 ELSE o_totalprice END")))
def part_upsert(spark, sf_dir):
    """Urgent orders a year later and a unit dearer: their rows leave the partitions that held them."""
    t, o = _orders(spark, sf_dir)
    urgent = load(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey")
    later = F.date_format(F.add_months(F.to_date("ordered"), 12), "yyyy-MM-dd")
    t.upsert(o.join(urgent, "o_orderkey", "left_semi").withColumn("ordered", later).withColumn("o_totalprice", F.col("o_totalprice") + 1), ["o_orderkey"])
    return _by_flag_and_year(t)


@query(BY_FLAG_AND_YEAR.format(rows=ORDER_ROWS.format(late="false", price="CASE WHEN o_totalprice > 100000 THEN o_totalprice * 2 ELSE o_totalprice END")))
def part_update(spark, sf_dir):
    """Rows of an updatable table changed in place by a condition."""
    t, _ = _orders(spark, sf_dir, StorageSpec("heap"))
    t.update(F.col("o_totalprice") > 100000, {"o_totalprice": F.col("o_totalprice") * 2})
    return _by_flag_and_year(t)


@query("SELECT kind, codec, count(*) AS n, round(sum(l_extendedprice), 2) + 0.0 AS total FROM lineitem, (VALUES ('heap', 'off'), ('append_row', 'medium'), ('append_column', 'most'), ('external', 'medium')) s(kind, codec) WHERE year(l_shipdate) = 1995 GROUP BY ALL")
def part_migrate(spark, sf_dir):
    """A year of lineitem moved through every kind of storage, its checksum watched on the way."""
    li = _lineitem(spark, sf_dir).where("substring(shipped, 1, 4) = '1995'")
    t = PartitionedTable(spark, new_folder(spark, "kinds"), li.schema, "shipped")
    t.add(li, "1995", "1996")
    out = None
    for kind, codec in (("heap", "off"), ("append_row", "medium"), ("append_column", "most"), ("external", "medium")):
        t.migrate("1995:1996:None", StorageSpec(kind, codec))
        each = t.snapshot().scan().agg(F.lit(kind).alias("kind"), F.lit(codec).alias("codec"), F.count(F.lit(1)).alias("n"), stable(F.sum("l_extendedprice"), 2).alias("total"))
        out = each if out is None else out.unionByName(each)
    return out


@query("SELECT o_orderpriority, count(*) AS n, round(sum(l_extendedprice), 2) + 0.0 AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def part_bucketed_join(spark, sf_dir):
    """Two tables hashed into the same buckets on their join key: no exchange before the join."""
    from ..warehouse.storage import distribute_by

    name = f"b{uuid.uuid4().hex[:10]}"
    li = distribute_by(load(spark, sf_dir, "lineitem").select("l_orderkey", "l_extendedprice"), f"{name}_l", ["l_orderkey"], 8)
    o = distribute_by(load(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority"), f"{name}_o", ["o_orderkey"], 8)
    joined = li.hint("merge").join(o, li["l_orderkey"] == o["o_orderkey"])
    return joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), stable(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1")
def part_list(spark, sf_dir):
    """List partitions; one of them scanned."""
    li = _lineitem(spark, sf_dir)
    t = PartitionedTable(spark, new_folder(spark, "list"), li.schema, "l_returnflag")
    t.load_list(li, ["A", "N", "R"])
    return t.scan("R", "S").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT term AS word, count(*)::BIGINT AS n FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents) GROUP BY 1")
def mr_wordcount(spark, sf_dir):
    """Word count from a configuration."""
    return run_config(spark, {
        "input": {"file": f"{sf_dir}/documents.parquet"},
        "stages": [{"sql": "SELECT text FROM {input}"}, {"map": "vecstat.mapreduce.functions.words_map", "map_schema": "word string, n long", "combine": "vecstat.mapreduce.functions.sum_combine", "associative": True}],
    })


_X = ["1.0", "l_quantity", "l_discount", "l_tax", "l_extendedprice"]


@query(" UNION ALL ".join(f"SELECT {5 * i + j}::BIGINT AS cell, round(sum({_X[i]}::DOUBLE * {_X[j]}), 2) + 0.0 AS total FROM lineitem" for i in range(5) for j in range(i, 5) if (i, j) != (4, 4)))
def mr_gram(spark, sf_dir):
    """The summation form of least squares through map, combine and reduce."""
    job = MapReduce(MF.gram_map, "cell long, total double", combine=MF.sum_combine, associative=True)
    return job.run(load(spark, sf_dir, "lineitem").select("l_quantity", "l_discount", "l_tax", "l_extendedprice")).where("cell <> 24").select("cell", stable("total", 2).alias("total"))


@query("""SELECT 'links' AS output, count(*) AS n FROM (SELECT unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) FROM pages) UNION ALL SELECT 'titles', count(DISTINCT regexp_extract(html, '<title>([^<]*)</title>', 1)) FROM pages
UNION ALL SELECT 'text', sum(length(regexp_replace(html, '<[^>]*>', '', 'g')))::BIGINT FROM pages""")
def shred_pages(spark, sf_dir):
    """Pages to links, titles and texts from one landed input."""
    out = shred(load(spark, sf_dir, "pages"), {
        "links": ["page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")],
        "titles": ["page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")],
        "text": ["page_id", F.regexp_replace("html", "<[^>]*>", "").alias("text")],
    })
    n = lambda tag, expr: out[tag].agg(F.lit(tag).alias("output"), expr.alias("n"))
    return n("links", F.count(F.lit(1))).unionByName(n("titles", F.count_distinct("title"))).unionByName(n("text", F.sum(F.char_length("text"))))


@query("SELECT 'props' AS output, (props->>'k')::BIGINT AS k, count(*) AS n FROM events GROUP BY ALL UNION ALL SELECT 'users', user_id, count(*) FROM events GROUP BY ALL")
def shred_events(spark, sf_dir):
    out = shred(load(spark, sf_dir, "events"), {"props": [F.from_json("props", "k long")["k"].alias("k")], "users": [F.col("user_id").alias("k")]})
    n = lambda tag: out[tag].groupBy("k").agg(F.count(F.lit(1)).alias("n")).select(F.lit(tag).alias("output"), "k", "n")
    return n("props").unionByName(n("users"))


def _online_sql(by: str = "") -> str:
    b, p = (f"{by}, ", f"PARTITION BY {by} ") if by else ("", "")
    return f"""WITH d AS (SELECT {b}({rng.below_sql('event_id', 42, 10)} + 1)::INTEGER AS step, value FROM events), s AS (SELECT {b}step, count(*) AS n, sum(value) AS s FROM d GROUP BY ALL)
SELECT {b}step, sum(n) OVER w::BIGINT AS n, round(sum(s) OVER w / sum(n) OVER w, 7) + 0.0 AS mean FROM s WINDOW w AS ({p}ORDER BY step)"""


@query(_online_sql())
def online_mean(spark, sf_dir):
    return R.running_mean(load(spark, sf_dir, "events"), "event_id", "value").select("step", "n", stable("mean", 7).alias("mean"))


@query(_online_sql("event_type"))
def online_by_type(spark, sf_dir):
    return R.running_mean(load(spark, sf_dir, "events"), "event_id", "value", by=["event_type"]).select("event_type", "step", "n", stable("mean", 7).alias("mean"))


@query(f"""WITH d AS (SELECT ({rng.below_sql('event_id', 42, 10)} + 1)::INTEGER AS step, user_id::DOUBLE AS x, value AS y FROM events), s AS (SELECT unnest(range(1, 11))::INTEGER AS step)
SELECT s.step, count(*)::BIGINT AS n, round(regr_intercept(y, x), 6) + 0.0 AS intercept, round(regr_slope(y, x), 8) + 0.0 AS slope FROM s JOIN d ON d.step <= s.step GROUP BY s.step""")
def online_ols(spark, sf_dir):
    r = R.running_ols(load(spark, sf_dir, "events"), "event_id", "user_id", "value")
    return r.select("step", "n", stable("intercept").alias("intercept"), stable("slope", 8).alias("slope"))


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) + 0.0 AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    d = S.drained(S.tumbling(S.event_stream(spark, sf_dir)))
    return d.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", stable("total", 4).alias("total"))


@query("SELECT (date_trunc('day', ts) + INTERVAL (6 * (hour(ts) // 6 - k)) HOUR)::TIMESTAMP AS start, count(*) AS n, round(sum(value), 3) + 0.0 AS total FROM events, (SELECT unnest(range(0, 4)) AS k) GROUP BY 1")
def stream_sliding(spark, sf_dir):
    d = S.drained(S.sliding(S.event_stream(spark, sf_dir)))
    return d.select(F.col("start").cast("timestamp_ntz").alias("start"), "n", stable("total", 3).alias("total"))


@query("""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_session(spark, sf_dir):
    d = S.drained(S.sessions(S.event_stream(spark, sf_dir)))
    return d.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events")
def stream_distinct(spark, sf_dir):
    d = S.drained(S.deduplicated(S.event_stream(spark, sf_dir)).select("event_id", "value"), "append")
    return d.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("event_id").alias("ids"))


@query("SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_static_join(spark, sf_dir):
    both = S.with_static(S.event_stream(spark, sf_dir), load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), "user_id", "c_custkey")
    return S.drained(both.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")))


@query("SELECT user_id, count(*) AS n, round(sum(value), 4) + 0.0 AS total FROM events GROUP BY 1")
def stream_user_state(spark, sf_dir):
    """Running sums for each user in keyed state; the last row of a user is the greatest count."""
    seen = S.drained(S.user_state(S.event_stream(spark, sf_dir)), "update")
    return seen.groupBy("user_id").agg(F.max("n").alias("n"), stable(F.max_by("total", "n"), 4).alias("total"))


@query("""WITH m AS (SELECT ts, max(ts) OVER (ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM events) SELECT count(*) FILTER (ts < seen - INTERVAL 1 HOUR) AS n_late FROM m""")
def stream_late_rows(spark, sf_dir):
    """Rows that a watermark of one hour would drop, by a side check over the arrivals."""
    return S.late_rows(load(spark, sf_dir, "events"), "event_id", "ts", "1 HOUR")


@query("SELECT round(regr_intercept(value, user_id), 6) + 0.0 AS intercept, round(regr_slope(value, user_id), 8) + 0.0 AS slope FROM events")
def stream_ols(spark, sf_dir):
    fit = S.stream_fit(S.event_stream(spark, sf_dir), ["user_id", "value"])
    return spark.createDataFrame([tuple(float(b) for b in fit.beta)], "intercept double, slope double").select(stable("intercept").alias("intercept"), stable("slope", 8).alias("slope"))


@query("SELECT round(regr_intercept(l_extendedprice, l_quantity), 4) + 0.0 AS intercept, round(regr_slope(l_extendedprice, l_quantity), 5) + 0.0 AS slope FROM lineitem")
def base_extract_ols(spark, sf_dir):
    """The baseline: export to one machine and fit there."""
    fit = B.extract_ols(load(spark, sf_dir, "lineitem"), "l_extendedprice", ["l_quantity"])
    return spark.createDataFrame([tuple(float(b) for b in fit["beta"])], "intercept double, slope double").select(stable("intercept", 4).alias("intercept"), stable("slope", 5).alias("slope"))


@query("SELECT round(regr_intercept(l_extendedprice, l_quantity), 4) + 0.0 AS intercept, round(regr_slope(l_extendedprice, l_quantity), 5) + 0.0 AS slope FROM lineitem")
def base_library_ols(spark, sf_dir):
    """The baseline: the black-box routine of the engine's machine-learning package."""
    b = B.library_ols(load(spark, sf_dir, "lineitem"), "l_extendedprice", ["l_quantity"])
    return spark.createDataFrame([tuple(float(x) for x in b)], "intercept double, slope double").select(stable("intercept", 4).alias("intercept"), stable("slope", 5).alias("slope"))


@query()
def base_kmeans(spark, sf_dir):
    return B.library_kmeans(load(spark, sf_dir, "embeddings"), "embedding", 10)


@query("""WITH b AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem), n AS (SELECT count(DISTINCT o)::DOUBLE AS n FROM b), s AS (SELECT p, count(*) AS c FROM b GROUP BY p),
two AS (SELECT x.p AS a, y.p AS b, count(*) AS c FROM b x JOIN b y ON x.o = y.o AND x.p <> y.p GROUP BY ALL)
SELECT a AS antecedent, b AS consequent, round(two.c / sa.c::DOUBLE, 9) + 0.0 AS confidence, round(two.c / sa.c::DOUBLE / (sb.c / n), 6) + 0.0 AS lift, round(two.c / n, 9) + 0.0 AS support
FROM two JOIN s sa ON sa.p = a JOIN s sb ON sb.p = b, n WHERE two.c >= ceil(0.0002 * n) AND two.c / sa.c::DOUBLE >= 0.05""")
def base_rules(spark, sf_dir):
    """The baseline: association rules of the engine's package; those from one item to another."""
    rules = B.library_rules(load(spark, sf_dir, "lineitem"), "l_orderkey", "l_partkey", 0.0002, 0.05)
    return rules.where(F.size("antecedent") == 1).select(F.col("antecedent")[0].alias("antecedent"), F.col("consequent")[0].alias("consequent"), stable("confidence", 9).alias("confidence"), stable("lift").alias("lift"), stable("support", 9).alias("support"))
