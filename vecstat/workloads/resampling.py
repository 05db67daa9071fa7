"""Bootstrap and jackknife on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..resample import bootstrap as B
from ..resample import jackknife as J
from ..resample import rng
from ..rounding import stable
from ..tables import load
from .base import query

TRIALS, SIZE = 10_000, 3


def _design_sql(trials: int, size: int, seed: int, n: str) -> str:
    return f"SELECT i // {size} AS trial_id, i % {size} AS slot, {rng.below_sql('i', seed, n)} AS row_id FROM (SELECT unnest(range(0, {trials * size})) AS i)"


DESIGN = _design_sql(TRIALS, SIZE, 42, "(SELECT count(*) FROM events)")
TRIAL_MEANS = f"SELECT trial_id, avg(value) AS theta FROM ({DESIGN}) d JOIN events e ON e.event_id = d.row_id GROUP BY trial_id"


@query(f"SELECT trial_id::BIGINT AS trial_id, slot::BIGINT AS slot, row_id::BIGINT AS row_id FROM ({DESIGN})")
def boot_design(spark, sf_dir):
    n = load(spark, sf_dir, "events").count()
    return B.design(spark, n, TRIALS, SIZE, 42)


@query(f"SELECT trial_id::BIGINT AS trial_id, round(theta, 7) + 0.0 AS theta FROM ({TRIAL_MEANS})")
def boot_trials(spark, sf_dir):
    t = B.bootstrap(load(spark, sf_dir, "events"), "event_id", {"theta": B.stat_mean("value")}, TRIALS, SIZE)
    return t.select("trial_id", stable("theta", 7).alias("theta"))


@query(f"SELECT trial_id::BIGINT AS trial_id, round(theta, 7) + 0.0 AS theta FROM ({TRIAL_MEANS})")
def boot_allocated(spark, sf_dir):
    t = B.allocated(load(spark, sf_dir, "events").select("event_id", "value"), "event_id", {"theta": B.stat_mean("value")}, TRIALS, SIZE)
    return t.select("trial_id", stable("theta", 7).alias("theta"))


@query(f"""SELECT count(*)::BIGINT AS m, round(avg(theta), 6) + 0.0 AS mean, round(stddev_samp(theta), 6) + 0.0 AS sd_trials, round(stddev_samp(theta) * sqrt({SIZE} / (SELECT count(*) FROM events)::DOUBLE), 6) + 0.0 AS se_full,
round(quantile_cont(theta, 0.5), 6) + 0.0 AS median, round(quantile_cont(theta, 0.025), 6) + 0.0 AS lo, round(quantile_cont(theta, 0.975), 6) + 0.0 AS hi FROM ({TRIAL_MEANS})""")
def boot_summary(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    s = B.summary(B.bootstrap(e, "event_id", {"theta": B.stat_mean("value")}, TRIALS, SIZE), "theta", SIZE, e.count())
    return s.select("m", *(stable(c).alias(c) for c in ("mean", "sd_trials", "se_full", "median", "lo", "hi")))


FULL = 200


@query(f"""WITH n AS (SELECT count(*) AS n FROM events), d AS (SELECT i // (n // 10) AS trial_id, {rng.below_sql('i', 7, 'n')} AS row_id FROM (SELECT unnest(range(0, {FULL} * (n // 10))) AS i, n FROM n)),
t AS (SELECT trial_id, avg(value) AS theta FROM d JOIN events ON event_id = row_id GROUP BY trial_id)
SELECT count(*)::BIGINT AS m, round(avg(theta), 6) + 0.0 AS mean, round(stddev_samp(theta), 6) + 0.0 AS sd_trials FROM t""")
def boot_full(spark, sf_dir):
    e = load(spark, sf_dir, "events")
    n = e.count()
    s = B.summary(B.bootstrap(e, "event_id", {"theta": B.stat_mean("value")}, FULL, n // 10, seed=7), "theta", n // 10, n)
    return s.select("m", stable("mean").alias("mean"), stable("sd_trials").alias("sd_trials"))


ORDER_SUMS = "(SELECT o_orderkey, coalesce(sum(l_extendedprice * l_discount), 0) AS a, coalesce(sum(l_extendedprice), 0) AS b FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1)"


def order_sums(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sum(F.col("l_extendedprice") * F.col("l_discount")).alias("a"), F.sum("l_extendedprice").alias("b"))
    return load(spark, sf_dir, "orders").select("o_orderkey").join(li, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("a", F.lit(0.0)).alias("a"), F.coalesce("b", F.lit(0.0)).alias("b"))


@query(f"""WITH n AS (SELECT count(*) AS n FROM orders), d AS (SELECT i // 500 AS trial_id, {rng.below_sql('i', 5, 'n')} AS row_id FROM (SELECT unnest(range(0, 100000)) AS i, n FROM n))
SELECT trial_id::BIGINT AS trial_id, round(sum(a) / sum(b), 9) + 0.0 AS theta FROM d JOIN {ORDER_SUMS} o ON o.o_orderkey = d.row_id GROUP BY trial_id""")
def boot_ratio(spark, sf_dir):
    t = B.bootstrap(order_sums(spark, sf_dir), "o_orderkey", {"theta": B.stat_ratio("a", "b")}, 200, 500, seed=5)
    return t.select("trial_id", stable("theta", 9).alias("theta"))


SUMMARY = """SELECT count(*)::BIGINT AS m, round(avg(theta), 6) + 0.0 AS mean, round(stddev_samp(theta), 6) + 0.0 AS sd_trials, round(quantile_cont(theta, 0.5), 6) + 0.0 AS median,
round(quantile_cont(theta, 0.025), 6) + 0.0 AS lo, round(quantile_cont(theta, 0.975), 6) + 0.0 AS hi FROM t"""


def _summary(trials, n):
    return B.summary(trials, "theta", 1, n).select("m", *(stable(c).alias(c) for c in ("mean", "sd_trials", "median", "lo", "hi")))


_STEPS = " + ".join(f"(u >= {x})::INTEGER" for x in B.poisson_steps())


@query(f"""WITH w AS (SELECT t, value, {rng.uniform_sql(f'(event_id * 200 + t) % {rng.P}', 42)} AS u FROM events, (SELECT unnest(range(0, 200)) AS t)),
t AS (SELECT t, sum(({_STEPS}) * value) / sum({_STEPS}) AS theta FROM w GROUP BY t) {SUMMARY}""")
def boot_poisson(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "value")
    return _summary(B.bootstrap(e, "event_id", {"theta": B.stat_mean("value")}, 200, mode="poisson"), 1)


def _normal_sql(counter: str, seed: int) -> str:
    u1, u2 = (rng.uniform_sql(counter, seed + k) for k in (1, 2))
    return f"sqrt(-2 * ln(({u1} + 1) / {rng.P + 1}.0::DOUBLE)) * cos(2 * pi() * ({u2} / {rng.P}.0::DOUBLE))"


@query(f"""WITH w AS (SELECT {rng.below_sql('event_id', 42, 20)} AS bag, t, value, greatest(0, round_even(20 + sqrt(20.0::DOUBLE) * {_normal_sql(f'(event_id * 30 + t) % {rng.P}', 42)}, 0)) AS w FROM events, (SELECT unnest(range(0, 30)) AS t))
SELECT (bag * 30 + t)::BIGINT AS trial_id, round(sum(w * value) / sum(w), 6) + 0.0 AS theta FROM w GROUP BY ALL""")
def boot_little_bags(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "value")
    return B.bootstrap(e, "event_id", {"theta": B.stat_mean("value")}, 30, mode="blb").select("trial_id", stable("theta").alias("theta"))


@query(f"""WITH n AS (SELECT count(*) AS n FROM events), m AS (SELECT n, CAST(floor(50 / (1 - 50.0::DOUBLE / n) + 10 * sqrt(50.0::DOUBLE) + 20) AS BIGINT) AS m FROM n),
d AS (SELECT i // m AS trial_id, i % m AS slot, {rng.below_sql('i', 42, 'n')} AS row_id FROM (SELECT unnest(range(0, 100 * m)) AS i, m, n FROM m)),
f AS (SELECT trial_id, row_id, min(slot) AS slot FROM d GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY trial_id ORDER BY slot, row_id) AS k FROM f)
SELECT trial_id::BIGINT AS trial_id, round(avg(value), 7) + 0.0 AS theta FROM r JOIN events ON event_id = row_id WHERE k <= 50 GROUP BY 1""")
def boot_distinct(spark, sf_dir):
    """Trials of 50 distinct rows each."""
    t = B.bootstrap(load(spark, sf_dir, "events"), "event_id", {"theta": B.stat_mean("value")}, 100, 50, replacement="trial")
    return t.select("trial_id", stable("theta", 7).alias("theta"))


@query(f"""WITH s AS (SELECT event_id, value FROM events WHERE event_id < 100), d AS ({_design_sql(TRIALS, SIZE, 42, '100')}), t AS (SELECT trial_id, avg(value) AS theta FROM d JOIN s ON event_id = row_id GROUP BY trial_id),
a AS (SELECT avg(value) AS theta_hat, count(*) AS n, stddev_samp(value) AS sd FROM s)
SELECT count(*)::BIGINT AS m, max(n)::BIGINT AS n, round(max(theta_hat), 6) + 0.0 AS theta_hat, round(avg(theta), 6) + 0.0 AS mean, round(stddev_samp(theta), 6) + 0.0 AS sd_trials, round(max(sd) / sqrt(3.0::DOUBLE), 6) + 0.0 AS sd_expected FROM t, a""")
def boot_printed(spark, sf_dir):
    """The published shape: 10,000 trials of 3 of 100 subjects (the events numbered under 100, which is the
    method's table here), with what theory expects of the trials' spread."""
    s = load(spark, sf_dir, "events").where("event_id < 100").select("event_id", "value")
    trials = B.bootstrap(s, "event_id", {"theta": B.stat_mean("value")}, TRIALS, SIZE)
    a = s.agg(F.count(F.lit(1)).alias("n"), stable(F.avg("value")).alias("theta_hat"), stable(F.stddev_samp("value") / F.sqrt(F.lit(3.0))).alias("sd_expected"))
    return B.summary(trials, "theta", SIZE, 100).select("m", stable("mean").alias("mean"), stable("sd_trials").alias("sd_trials")).crossJoin(a)


@query(f"""WITH s AS (SELECT t AS trial_id, 2 + t % 4 AS n, sum(2 + t % 4) OVER (ORDER BY t) - (2 + t % 4) AS first FROM (SELECT unnest(range(0, 500)) AS t)),
d AS (SELECT trial_id, n, first + unnest(range(0, n)) AS i FROM s), r AS (SELECT trial_id, n, {rng.below_sql('i', 3, '(SELECT count(*) FROM events)')} AS row_id FROM d)
SELECT trial_id::BIGINT AS trial_id, max(n)::BIGINT AS size, round(avg(value), 7) + 0.0 AS theta FROM r JOIN events ON event_id = row_id GROUP BY trial_id""")
def boot_unequal(spark, sf_dir):
    """Trials of unequal size, 2 to 5 rows; the library warns of it."""
    t = B.bootstrap(load(spark, sf_dir, "events"), "event_id", {"theta": B.stat_mean("value")}, 500, [2 + t % 4 for t in range(500)], seed=3)
    return t.select("trial_id", (2 + F.pmod("trial_id", F.lit(4))).cast("long").alias("size"), stable("theta", 7).alias("theta"))


@query("""SELECT event_id AS g, round((s - value) / (n - 1), 9) + 0.0 AS theta FROM events, (SELECT sum(value) AS s, count(*) AS n FROM events)""")
def jack_one(spark, sf_dir):
    return J.jackknife(load(spark, sf_dir, "events"), "value", row_id="event_id").select("g", stable("theta", 9).alias("theta"))


def _jack_sql(theta_each: str, source: str) -> str:
    return f"""WITH r AS ({theta_each}), h AS (SELECT {source} AS theta_hat)
SELECT count(*)::BIGINT AS g, round(max(theta_hat), 8) + 0.0 AS theta_hat, round(avg(theta), 8) + 0.0 AS mean, round((count(*) - 1) * (avg(theta) - max(theta_hat)), 5) + 0.0 AS bias, round(sqrt((count(*) - 1) * var_pop(theta)), 7) + 0.0 AS se, round(stddev_samp(theta), 8) + 0.0 AS sd_replicates FROM r, h"""


def _jack(df):
    s = J.jackknife_summary(df)
    return s.select("g", *(stable(c, d).alias(c) for c, d in (("theta_hat", 8), ("mean", 8), ("bias", 5), ("se", 7), ("sd_replicates", 8))))


LEFT_OUT = "SELECT g.g, {f} AS theta FROM events e JOIN (SELECT unnest(range(0, 20)) AS g) g ON e.event_id % 20 <> g.g GROUP BY g.g"


@query(_jack_sql(LEFT_OUT.format(f="avg(value)"), "(SELECT avg(value) FROM events)"))
def jack_groups(spark, sf_dir):
    return _jack(J.jackknife(load(spark, sf_dir, "events"), "value", groups=20, row_id="event_id"))


@query(_jack_sql(LEFT_OUT.format(f="var_samp(value)"), "(SELECT var_samp(value) FROM events)").replace("theta_hat), 8)", "theta_hat), 4)").replace("avg(theta), 8)", "avg(theta), 4)").replace(", 5) + 0.0 AS bias", ", 3) + 0.0 AS bias").replace("), 7) + 0.0 AS se", "), 4) + 0.0 AS se").replace("stddev_samp(theta), 8)", "stddev_samp(theta), 5)"))
def jack_variance(spark, sf_dir):
    s = J.jackknife_summary(J.jackknife(load(spark, sf_dir, "events"), "value", "variance", groups=20, row_id="event_id"))
    return s.select("g", *(stable(c, d).alias(c) for c, d in (("theta_hat", 4), ("mean", 4), ("bias", 3), ("se", 4), ("sd_replicates", 5))))


@query(f"""WITH o AS {ORDER_SUMS}, r AS (SELECT g.g, sum(a) / sum(b) AS theta FROM o JOIN (SELECT unnest(range(0, 20)) AS g) g ON o.o_orderkey % 20 <> g.g GROUP BY g.g)
SELECT g::BIGINT AS g, round(theta, 10) + 0.0 AS theta FROM r""")
def jack_ratio(spark, sf_dir):
    r = J.jackknife_ratio(order_sums(spark, sf_dir), "a", "b", F.pmod("o_orderkey", F.lit(20)))
    return r.select("g", stable("theta", 10).alias("theta"))


@query("""SELECT u.user_id AS g, round(avg(e.value), 8) + 0.0 AS theta FROM events e JOIN (SELECT DISTINCT user_id FROM events) u ON e.user_id <> u.user_id GROUP BY 1""")
def influence_users(spark, sf_dir):
    return J.jackknife(load(spark, sf_dir, "events"), "value", by="user_id").select("g", stable("theta", 8).alias("theta"))


@query("SELECT g::BIGINT AS g, count(*) AS n, true AS within FROM events e JOIN (SELECT unnest(range(0, 20)) AS g) g ON e.event_id % 20 <> g.g GROUP BY g.g")
def jack_median(spark, sf_dir):
    """Leave-group-out medians from merged sketches: the rows left, and whether the median's rank among them
    is within the sketch's error of 1.65 % (k = 200)."""
    e = load(spark, sf_dir, "events").select("event_id", "value")
    medians = J.jackknife_quantile(e, "value", "event_id")
    left = e.join(F.broadcast(medians), F.pmod("event_id", F.lit(20)) != F.col("g"))
    ranks = left.groupBy("g").agg(F.count(F.lit(1)).alias("n"), F.avg((F.col("value") <= F.col("theta")).cast("double")).alias("share"))
    return ranks.select("g", "n", (F.abs(F.col("share") - 0.5) < 0.0165).alias("within"))


@query("""SELECT count(value) AS n, round(avg(value), 7) + 0.0 AS mean, round(stddev_samp(value), 7) + 0.0 AS sd, round(stddev_samp(value) / sqrt(count(value)), 8) + 0.0 AS se FROM events""")
def naive_summary(spark, sf_dir):
    return J.naive_summary(load(spark, sf_dir, "events"), "value").select("n", stable("mean", 7).alias("mean"), stable("sd", 7).alias("sd"), stable("se", 8).alias("se"))


@query("""WITH q AS (SELECT quantile_cont(value, 0.05) AS lo, quantile_cont(value, 0.5) AS med, quantile_cont(value, 0.95) AS hi FROM events)
SELECT round(max(med), 7) + 0.0 AS median, round(quantile_cont(abs(value - med), 0.5), 7) + 0.0 AS mad, round(avg(value) FILTER (value BETWEEN lo AND hi), 7) + 0.0 AS trimmed, round(avg(greatest(lo, least(hi, value))), 7) + 0.0 AS winsorised FROM events, q""")
def robust_summary(spark, sf_dir):
    r = J.robust_summary(load(spark, sf_dir, "events"), "value")
    return r.select(*(stable(c, 7).alias(c) for c in ("median", "mad", "trimmed", "winsorised")))
