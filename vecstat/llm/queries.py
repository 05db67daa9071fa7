"""The queries that apply the operators to the given tables, in the contracts' columns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate as dc
from . import exactdedup, htmltext, mixing, neardup, quality, suffixdedup, surrogates, tokencount, toxicity
from .common import is_held_out, table


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = dc.contamination(docs, table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", dc.hit_words().alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"),
    )


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffixdedup.suffix_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), "kept_sha256")


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = quality.fit(docs, table(spark, sf_dir, "labels"))
    scored = quality.quality_scores(docs, model)
    return scored.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= quality.THRESHOLD).cast("int").alias("predicted"))


def op4_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.mixing_plan(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return plan.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies", "shards")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = toxicity.toxicity_scores(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", is_held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= toxicity.THRESHOLD).cast("int").alias("predicted"))


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = neardup.near_components(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.col("n").alias("n_shingles"), F.col("component").alias("component_id"), (F.col("doc_id") == F.col("component")).alias("kept"))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = tokencount.token_counts(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > tokencount.LIMIT).alias("over_limit"))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = exactdedup.exact_groups(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return groups.select("doc_id", "keep_id", F.col("members").alias("group_size"), (F.col("doc_id") == F.col("keep_id")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def index_update(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op8's index of all documents after benchmark items came in and documents labelled as bad went."""
    docs = exactdedup.digested(table(spark, sf_dir, "documents"))
    items = table(spark, sf_dir, "benchmark").select((-1 - F.col("item_id")).alias("doc_id"), "text")
    bad = table(spark, sf_dir, "labels").where("quality = 0").select("doc_id").distinct()
    index, _ = exactdedup.update_index(exactdedup.digest_groups(docs), exactdedup.live_rows(docs), exactdedup.digested(items), docs.join(bad, "doc_id", "left_semi"))
    return index.select(F.lower(F.hex("digest")).alias("text_sha256"), "keep_id", F.col("members").alias("group_size"))


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = htmltext.extracted(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return pages.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = surrogates.with_surrogates(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return done.select(
        "doc_id", "text", F.size("mentions").cast("long").alias("n_entities"),
        F.size(F.array_distinct(F.transform("mentions", lambda m: m["entity_key"]))).cast("long").alias("n_distinct"),
        F.transform("mentions", lambda m: m["kind"]).alias("kinds"), (F.size("mentions") > 0).alias("changed"),
    )


QUERIES = {
    f.__name__: f
    for f in (op1_decontaminate, op2_suffix_dedup, op3_quality, op4_mix_sources, op5_toxicity, op6_minhash, op7_token_counts, op8_exact_dedup, op9_html_text, op10_pii, index_update)
}
