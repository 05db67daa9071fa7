"""Nulls, empty and very long texts, ties, repeated rows, empty tables and clashing columns."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from vecstat.llm import decontaminate, exactdedup, htmltext, mixing, neardup, quality, suffixdedup, surrogates, tokencount, toxicity
from vecstat.llm.common import is_held_out

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "word " * 60_000
ROWS = [
    (1, None, None, None, None), (2, "", "en", "a", 0), (3, "same text here for all of us", "en", "a", 28), (4, "same text here for all of us", "en", None, 28),
    (4, "same text here for all of us", "en", None, 28), (5, LONG, "en", "b", 300_000), (None, "a row without any id at all", None, "b", None), (None, None, None, None, None),
    (6, " \t\n ", "en", "b", 4), (7, "same  text\there for all of us", "en", "a", 28), (8, "x", "en", "a", 1),
]
CLASHING = ["score", "n_words", "hits", "items", "_html", "_mark", "text_hash", "variant", "label", "part", "chunk", "task", "size", "copies", "shards", "digest", "keep_id", "members", "component", "id", "_id", "n", "groups", "key", "spans", "mentions", "n_tokens", "restored", "_gone"]


def clash(df):
    return df.withColumns({c: F.lit(f"mine {c}") for c in CLASHING})


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, "text here"), (2, None), (None, "us"), (3, ""), (1, "text here")], "item_id long, text string")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(2, 0, 0), (3, 1, 0), (5, 1, 1), (5, 1, 1), (8, 0, 1), (99, 1, 1), (None, 1, 0), (4, None, None)], "doc_id long, quality int, toxic int")


def test_decontaminate(odd, none, bench):
    out = decontaminate.contamination(clash(odd), bench)
    assert out.count() == len(ROWS) and "score" in out.columns
    assert {r["doc_id"] for r in out.where(F.size("spans") > 0).collect()} == {3, 4, 7}
    assert decontaminate.decontaminate(odd, bench).count() == len(ROWS) - 4
    assert decontaminate.contamination(none, bench).count() == 0
    assert decontaminate.contamination(odd, bench.limit(0)).where(F.size("spans") > 0).count() == 0


def test_suffix(odd, none):
    out = suffixdedup.suffix_dedup(clash(odd)).collect()
    assert len(out) == len(ROWS)
    long = next(r for r in out if r["doc_id"] == 5)
    assert long["n_bytes"] == 300_000 and long["n_removed"] == 300_000 - 5 and [tuple(s) for s in long["spans"]] == [(5, 300_000)]
    assert all(r["n_removed"] == 0 for r in out if r["doc_id"] != 5)
    assert suffixdedup.suffix_dedup(none).count() == 0


def test_quality(odd, none, labels):
    model = quality.fit(odd, labels)
    out = quality.quality_scores(clash(odd), model).collect()
    assert len(out) == len(ROWS) and all(0 <= r["score"] <= 1 for r in out)
    assert quality.quality_scores(none, quality.fit(none, labels.limit(0))).count() == 0
    assert {r["score"] for r in quality.quality_scores(odd, quality.fit(odd, labels.limit(0))).collect()} == {0.5}
    assert quality.keep_good(odd, model, 0.0).count() == len(ROWS)


def test_mixing(odd, none, spark):
    rows = mixing.mixing_plan(clash(odd), shards=3).collect()
    assert len(rows) == len(ROWS)
    targets = {r["source"]: (r["source_size"], r["target"]) for r in rows}
    assert sum(t for _, t in targets.values()) == pytest.approx(sum(s for s, _ in targets.values()))
    assert all(t <= 3 * s for s, t in targets.values()) and all(r["copies"] <= 3 for r in rows)
    assert mixing.mixing_plan(none).count() == 0
    out = mixing.mixed(odd, mixing.mixing_plan(odd))
    assert set(odd.columns) < set(out.columns)


def test_toxicity(odd, none, labels):
    model = toxicity.fit(odd, labels)
    out = toxicity.toxicity_scores(clash(odd), model).collect()
    assert len(out) == len(ROWS) and all(0 <= r["score"] <= 1 for r in out)
    assert toxicity.toxicity_scores(none, toxicity.fit(none, labels.limit(0))).count() == 0


def test_near(odd, none):
    out = neardup.near_components(clash(odd)).collect()
    assert len(out) == len(ROWS)
    got = {r["doc_id"]: (r["n"], r["component"]) for r in out if r["doc_id"] is not None}
    assert got == {1: (0, 1), 2: (0, 2), 3: (3, 3), 4: (3, 3), 5: (1, 5), 6: (0, 6), 7: (3, 3), 8: (1, 8)}
    assert {r["component"] for r in out if r["doc_id"] is None} == {None}
    assert neardup.near_components(none).count() == 0
    assert neardup.near_dedup(odd).count() == len(ROWS) - 3


def test_tokens(odd, none):
    out = {r["doc_id"]: (r["n_bytes"], r["n_tokens"]) for r in tokencount.token_counts(clash(odd)).collect()}
    assert out[1] == (0, 0) and out[2] == (0, 0) and out[5][0] == 300_000 and out[8] == (1, 1)
    assert tokencount.token_counts(none).count() == 0


def test_exact(odd, none):
    out = [(r["doc_id"], r["keep_id"], r["members"]) for r in exactdedup.exact_groups(odd).collect()]
    assert len(out) == len(ROWS)
    assert (7, 3, 4) in out and out.count((4, 3, 4)) == 2 and (1, 1, 3) in out and (2, 1, 3) in out and (None, 1, 3) in out
    assert exactdedup.exact_groups(none).count() == 0
    kept = exactdedup.exact_dedup(clash(odd))
    assert sorted(r["doc_id"] for r in kept.where("doc_id is not null").collect()) == [1, 3, 5, 6, 8]
    twice = exactdedup.exact_dedup(odd.where("doc_id = 4"))
    assert twice.count() == 1 and twice.columns == odd.columns


def test_html(spark):
    pages = spark.createDataFrame([(1, "u", None), (2, "u", ""), (3, None, "<article><p>Hello there, this is some text.</p></article>"), (3, None, "<p>" + "word " * 50_000)], "page_id long, url string, html string")
    out = htmltext.extracted(pages.withColumn("text", F.lit("mine")).withColumn("_x", F.lit(1)))
    got = [(r["page_id"], r["text"]) for r in out.orderBy("page_id", F.length("text")).collect()]
    assert got[:3] == [(1, ""), (2, ""), (3, "Hello there, this is some text.")] and len(got[3][1]) == 249_999
    assert htmltext.extracted(pages.limit(0)).count() == 0


def test_surrogates(odd, none):
    out = surrogates.with_surrogates(clash(odd))
    assert out.count() == len(ROWS) and out.where("doc_id = 1 and text is null").count() == 1
    assert surrogates.with_surrogates(none).count() == 0 and surrogates.collisions(out).count() == 0


def test_texts_of_many_megabytes(spark, labels):
    """One text of 6 MB of distinct words beside a near copy and a short one, through every operator on texts."""
    words = [f"w{i}" for i in range(800_000)]
    big, near = " ".join(words), " ".join([*words[:700_000], *("x" for _ in range(1000)), *words[700_000:]])
    docs = spark.createDataFrame([(1, big), (2, near), (3, "short one")], "doc_id long, text string").repartition(3)
    cut = {r["doc_id"]: r["n_removed"] for r in suffixdedup.suffix_dedup(docs).collect()}
    assert cut[1] == cut[3] == 0 and len(big) - 300 < cut[2] < len(near)
    assert {r["doc_id"]: r["component"] for r in neardup.near_components(docs).collect()} == {1: 1, 2: 1, 3: 3}
    assert all(len(r["restored"]) > 8 for r in toxicity.toxicity_scores(docs, toxicity.fit(docs, labels)).collect())
    assert surrogates.with_surrogates(docs).join(docs.withColumnRenamed("text", "t"), "doc_id").where("text <> t").count() == 0
    counted = {r["doc_id"]: r["n_tokens"] for r in tokencount.token_counts(docs).collect()}
    assert counted[2] > counted[1] > 800_000 and counted[3] == 2
    assert {r["doc_id"]: r["members"] for r in exactdedup.exact_groups(docs).collect()} == {1: 1, 2: 1, 3: 1}
    bench = spark.createDataFrame([(1, " ".join(words[500_000:500_020]))], "item_id long, text string")
    assert {r["doc_id"]: r["spans"] for r in decontaminate.contamination(docs, bench).select("doc_id", F.transform("spans", lambda s: s["first"]).alias("spans")).collect()} == {1: [500_000], 2: [500_000], 3: []}


def test_held_out_share(spark):
    assert 150 < spark.range(1000).where(is_held_out(F.col("id"))).count() < 250


@pytest.mark.parametrize("which", ["odd", "none"])
def test_pipeline_stages(spark, tmp_path, which, odd, none, bench, labels, request):
    bench.write.parquet(f"{tmp_path}/benchmark.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    request.getfixturevalue(which).write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns = docs.columns
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, str(tmp_path))
        out.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        assert k == len(corpus_pipeline.STAGES) - 1 or docs.columns == columns
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == docs.count()


def test_pipeline_equals_brute_force(spark):
    """Stage by stage on the small table: what each keeps of what it gets."""
    data = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{data}/documents.parquet")
    model = quality.fit(docs, spark.read.parquet(f"{data}/labels.parquet"))
    rows = sorted((r["doc_id"], r["text"]) for r in docs.collect())
    score = dict(zip([d for d, _ in rows], model.score([t.encode() for _, t in rows]), strict=True))
    kept = [(d, t) for d, t in rows if score[d] >= quality.THRESHOLD]
    seen: dict[str, int] = {}
    kept = [(d, t) for d, t in kept if seen.setdefault(" ".join(x for x in [" ".join(t.split())]) if t.strip() == t else t, d) == d]
    from tests.llm.test_operators import brute_components, brute_hits

    comp = brute_components(kept)
    kept = [(d, t) for d, t in kept if comp[d][1] == d]
    items = {r["item_id"]: r["text"] for r in spark.read.parquet(f"{data}/benchmark.parquet").collect()}
    index = {tuple(w[i : i + 10]) for x in items.values() for w in [decontaminate.words(x.encode())] for i in range(max(1, len(w) - 9))}

    def clean(t):
        w = decontaminate.words(t.encode())
        return not any(tuple(w[i : i + n]) in index for n in {len(x) for x in index} for i in range(len(w) - n + 1))

    kept = [(d, t) for d, t in kept if clean(t)]
    assert brute_hits(kept[0][1], items)[1] == 0
    out = corpus_pipeline.run(spark, data)
    got = {r["doc_id"] for r in out.collect()}
    taken = {r["doc_id"]: r["copies"] for r in mixing.mixing_plan(docs.where(F.col("doc_id").isin([d for d, _ in kept]))).collect()}
    assert got == {d for d, c in taken.items() if c}
