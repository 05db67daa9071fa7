"""Term counts, marginals and tf-idf weights as plain aggregates and joins."""

from __future__ import annotations

import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def tokens(text: Column, pattern: str = "[a-z]+") -> Column:
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(pattern), F.lit(0))


def term_counts(df: DataFrame, doc: str, text: str, pattern: str = "[a-z]+") -> DataFrame:
    """(doc, term, n). Documents without terms have no rows."""
    return df.select(F.col(doc).alias("doc"), F.explode(tokens(F.col(text), pattern)).alias("term")).groupBy("doc", "term").agg(F.count(F.lit(1)).alias("n"))


def term_counts_by_batch(df: DataFrame, doc: str, text: str, pattern: str = "[a-z]+", blank: str | None = None) -> DataFrame:
    """The same rows, counted inside Arrow batches first: for few docs of many texts. What matches `blank`
    counts as a space."""
    rows = df.select(F.col(doc).alias("doc"), F.col(text).alias("text"))
    kind = rows.schema["doc"].dataType.simpleString()

    def run(batches):
        find, gap = re.compile(pattern).findall, re.compile(blank) if blank else None
        for batch in batches:
            n: dict = {}
            for key, words in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                n.setdefault(key, Counter()).update(find((gap.sub(" ", words or "") if gap else words or "").lower()))
            cells = [(d, t, c) for d, by in n.items() for t, c in by.items()]
            columns = ([r[k] for r in cells] for k in range(3))
            yield pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(columns, (batch.schema.field(0), pa.field("t", pa.string()), pa.field("n", pa.int64())), strict=True)], ["doc", "term", "n"])

    return rows.mapInArrow(run, f"doc {kind}, term string, n long").groupBy("doc", "term").agg(F.sum("n").alias("n"))


def doc_totals(tc: DataFrame) -> DataFrame:
    return tc.groupBy("doc").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("n_terms"))


def doc_freq(tc: DataFrame) -> DataFrame:
    return tc.groupBy("term").agg(F.count(F.lit(1)).alias("df"), F.sum("n").alias("n"))


TF = {
    "raw": lambda n, total, top: n,
    "share": lambda n, total, top: n / total,
    "log1p": lambda n, total, top: F.log1p(n),
    "augmented": lambda n, total, top: 0.5 + 0.5 * n / top,
}
IDF = {
    "none": lambda big_n, df: F.lit(1.0),
    "plain": lambda big_n, df: F.ln(big_n / df),
    "smooth": lambda big_n, df: F.ln((1 + big_n) / (1 + df)) + 1,
}


def tfidf(tc: DataFrame, tf: str = "share", idf: str = "plain", min_df: int = 1, max_df: float | int | None = None, drop_zero: bool = True) -> DataFrame:
    """(doc, term, n, tf, df, w). min_df and max_df (a count, or a share of documents) drop terms; they
    are options, off by default. The document count is the number of documents with a term."""
    n_docs = tc.select("doc").distinct().count()
    by_doc = Window.partitionBy("doc")
    n = F.col("n").cast("double")
    weighted = tc.withColumn("tf", TF[tf](n, F.sum("n").over(by_doc), F.max("n").over(by_doc)))
    df = tc.groupBy("term").agg(F.count(F.lit(1)).alias("df")).where(F.col("df") >= min_df)
    if max_df is not None:
        df = df.where(F.col("df") <= (max_df * n_docs if isinstance(max_df, float) else max_df))
    out = weighted.join(df, "term").withColumn("w", F.col("tf") * IDF[idf](F.lit(float(n_docs)), F.col("df").cast("double")))
    return (out.where("w <> 0") if drop_zero else out).select("doc", "term", "n", "tf", "df", "w")


def term_map(w: DataFrame) -> DataFrame:
    """(doc, weights): a map from term to weight for each document."""
    return w.groupBy("doc").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("term", "w")))).alias("weights"))
