"""tf-idf, cosine similarity and near copies over documents, pages and conversations."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..rounding import stable
from ..storage import landed
from ..tables import load
from ..text import pairs as P
from ..text import tfidf as T
from ..text.slices import Corpus
from .base import query

TC = "(SELECT doc, term, count(*) AS n FROM (SELECT doc_id AS doc, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM documents) GROUP BY ALL)"
W = f"""(SELECT doc, term, n, tf, df, tf * ln((SELECT count(DISTINCT doc) FROM {TC})::DOUBLE / df) AS w FROM
(SELECT doc, term, n, n::DOUBLE / sum(n) OVER (PARTITION BY doc) AS tf, count(*) OVER (PARTITION BY term) AS df FROM {TC}))"""
PAIRS = f"""SELECT i.doc AS doc_i, j.doc AS doc_j, sum(i.w * j.w) AS dot, max(i.norm) AS ni, max(j.norm) AS nj FROM wn i JOIN wn j ON i.term = j.term AND i.doc > j.doc GROUP BY ALL"""
WN = f"w AS MATERIALIZED (SELECT * FROM {W} WHERE w <> 0), wn AS MATERIALIZED (SELECT doc, term, w, sqrt(sum(w * w) OVER (PARTITION BY doc)) AS norm FROM w), p AS ({PAIRS})"


def counts(spark, sf_dir):
    return T.term_counts(load(spark, sf_dir, "documents"), "doc_id", "text")


def weights(spark, sf_dir):
    return T.tfidf(counts(spark, sf_dir))


@query(f"SELECT * FROM {TC}")
def tf_counts(spark, sf_dir):
    return counts(spark, sf_dir)


@query(f"SELECT doc, sum(n)::BIGINT AS total, count(*) AS n_terms FROM {TC} GROUP BY doc")
def doc_marginals(spark, sf_dir):
    return T.doc_totals(counts(spark, sf_dir))


@query(f"SELECT term, count(*) AS df, sum(n)::BIGINT AS n FROM {TC} GROUP BY term")
def term_marginals(spark, sf_dir):
    return T.doc_freq(counts(spark, sf_dir))


@query(f"SELECT doc, term, n, round(tf, 9) + 0.0 AS tf, df, round(w, 8) + 0.0 AS w FROM {W} WHERE w <> 0")
def tfidf_weights(spark, sf_dir):
    return weights(spark, sf_dir).select("doc", "term", "n", stable("tf", 9).alias("tf"), "df", stable("w", 8).alias("w"))


@query(f"""SELECT doc, term, round(ln(1 + n) * (ln((1 + (SELECT count(DISTINCT doc) FROM {TC})::DOUBLE) / (1 + df)) + 1), 8) + 0.0 AS w FROM (SELECT doc, term, n, count(*) OVER (PARTITION BY term) AS df FROM {TC})""")
def tfidf_log_smooth(spark, sf_dir):
    """The logarithmic term weight with smoothed document frequencies."""
    return T.tfidf(counts(spark, sf_dir), "log1p", "smooth").select("doc", "term", stable("w", 8).alias("w"))


def corpus(spark, sf_dir, asked=None):
    return Corpus(load(spark, sf_dir, "documents"), "doc_id", "text", asked)


def _links_sql(theta: str, digits: int) -> str:
    return f"""WITH {WN}, k AS (SELECT doc, string_agg(term || ':' || n, ',' ORDER BY term) AS counts FROM {TC} GROUP BY doc), c AS (SELECT doc, min(doc) OVER (PARTITION BY counts) AS class_id FROM k),
t AS (SELECT doc_i, doc_j, {theta} AS theta FROM p WHERE dot / (ni * nj) >= 0.5), l AS (SELECT doc_i AS doc, theta FROM t UNION ALL SELECT doc_j, theta FROM t), s AS (SELECT doc, count(*) AS n_links, max(theta) AS theta FROM l GROUP BY doc)
SELECT doc_id AS doc, coalesce(class_id, doc_id) AS class_id, coalesce(n_links, 0) AS n_links, round(theta, {digits}) + 0.0 AS theta FROM documents LEFT JOIN c ON c.doc = doc_id LEFT JOIN s ON s.doc = doc_id"""


@query(_links_sql("dot / (ni * nj)", 6))
def cosine_pairs(spark, sf_dir):
    """For each document the documents with a cosine of at least 0.5, counted exactly, its class of equal term
    counts, and the greatest cosine among those."""
    return corpus(spark, sf_dir).links(0.5).withColumn("theta", stable("theta"))


@query(_links_sql("dot / (ni * nj) / (ni * nj)", 2))
def cosine_pairs_printed(spark, sf_dir):
    """The same links with the greatest ratio over squared norms."""
    return corpus(spark, sf_dir).links(0.5, "squared_norm").withColumn("theta", stable("theta", 2))


@query(f"""WITH {WN}, b AS (SELECT i.doc AS doc, j.doc AS other, sum(i.w * j.w) / (max(i.norm) * max(j.norm)) AS theta FROM wn i JOIN wn j ON i.term = j.term AND i.doc <> j.doc WHERE i.doc % 20 = 0 GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY doc ORDER BY round(theta, 9) DESC, other) AS rank FROM b) SELECT doc, other, round(theta, 6) + 0.0 AS theta, rank::INTEGER AS rank FROM r WHERE rank <= 3""")
def cosine_topk(spark, sf_dir):
    """The three most similar partners of each document whose id is divisible by 20, among all documents that
    share a weighted term with it."""
    asked = F.pmod("doc", F.lit(20)) == 0
    return corpus(spark, sf_dir, asked).top(3, asked).select("doc", "other", stable("theta").alias("theta"), "rank")


def _near_copies(spark, sf_dir):
    c = corpus(spark, sf_dir)
    return P.near_copy_groups(c.pairs(0.9).select("doc_i", "doc_j").unionByName(c.copies()))


@query(f"""WITH RECURSIVE {WN}, e AS (SELECT doc_i AS a, doc_j AS b FROM p WHERE dot / (ni * nj) >= 0.9 UNION ALL SELECT doc_j, doc_i FROM p WHERE dot / (ni * nj) >= 0.9),
r(a, b) AS (SELECT a, a FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a) SELECT a AS node, min(b) AS component FROM r GROUP BY a""")
def near_copies(spark, sf_dir):
    return _near_copies(spark, sf_dir)


@query(f"""WITH RECURSIVE {WN}, e AS (SELECT doc_i AS a, doc_j AS b FROM p WHERE dot / (ni * nj) >= 0.9 UNION ALL SELECT doc_j, doc_i FROM p WHERE dot / (ni * nj) >= 0.9),
r(a, b) AS (SELECT a, a FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a), g AS (SELECT a AS node, min(b) AS component FROM r GROUP BY a)
SELECT component, count(DISTINCT coalesce(source, '')) AS owners, count(DISTINCT node) AS documents FROM g JOIN documents ON doc_id = node GROUP BY component HAVING count(DISTINCT coalesce(source, '')) > 1""")
def near_copy_owners(spark, sf_dir):
    """The fraud pattern: groups of near copies that several owners (here sources) hold."""
    groups = _near_copies(spark, sf_dir)
    owners = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("node"), F.coalesce("source", F.lit("")).alias("owner"))
    return P.owner_groups(groups, owners)


HOST_TC = "(SELECT doc, term, count(*) AS n FROM (SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS doc, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[a-z]+')) AS term FROM pages) GROUP BY ALL)"


@query(f"""WITH w AS MATERIALIZED (SELECT * FROM {W.replace(TC, HOST_TC)} WHERE w <> 0), wn AS MATERIALIZED (SELECT doc, term, w, sqrt(sum(w * w) OVER (PARTITION BY doc)) AS norm FROM w), p AS ({PAIRS})
SELECT doc_i, doc_j, round(dot / (ni * nj), 6) + 0.0 AS theta FROM p WHERE dot / (ni * nj) >= 0.3""")
def host_similarity(spark, sf_dir):
    """Hosts whose pages read alike. Hosts are few and long: their products are summed where they are made,
    as packed hosts would travel once a pair."""
    pages = load(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), "html")
    w = landed(T.tfidf(landed(T.term_counts_by_batch(pages, "host", "html", blank="<[^>]*>"), "counts")), "weights")
    return P.all_pairs_sparse(w).where("theta >= 0.3").select("doc_i", "doc_j", stable("theta").alias("theta"))


@query("SELECT conv_id AS doc, term, count(*) AS n FROM (SELECT conv_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS term FROM conversations) GROUP BY ALL")
def conversation_terms(spark, sf_dir):
    return T.term_counts(load(spark, sf_dir, "conversations"), "conv_id", "text")
