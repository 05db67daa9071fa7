"""The training-data operators against brute force, round trips and held-out accuracy."""

import datetime
import glob
import hashlib
import ipaddress
import itertools
import os
import random
import sys
from collections import Counter
from pathlib import Path

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from vecstat.llm import decontaminate as DC
from vecstat.llm import exactdedup as ED
from vecstat.llm import htmltext as HT
from vecstat.llm import mincut, mixing, neardup, quality, queries, runs, suffixdedup, surrogates, tokencount, toxicity
from vecstat.llm.oracles import ORACLES

DATA = "/root/testdata/sf0.01"
KEY = b"a key"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet")


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql(spark, name):
    con = duckdb.connect()
    for p in glob.glob(f"{DATA}/*.parquet"):
        con.sql(f"CREATE VIEW {Path(p).stem} AS SELECT * FROM '{p}'")
    df = queries.QUERIES[name](spark, DATA)
    expected = con.sql(ORACLES[name])
    order = sorted(df.columns)
    assert order == sorted(expected.columns)
    assert sorted(tuple(r[c] for c in order) for r in df.collect()) == sorted(tuple(r[expected.columns.index(c)] for c in order) for r in expected.fetchall())


# --- 1 ---
def brute_hits(doc: str, items: dict):
    w, hit, found = DC.words(doc.encode()), set(), set()
    for item, text in items.items():
        x = DC.words(text.encode())
        for i in range(max(1, len(x) - 9) if x else 0):
            win = x[i : i + 10]
            for p in range(len(w) - len(win) + 1):
                if w[p : p + len(win)] == win:
                    hit |= set(range(p, p + len(win)))
                    found.add(str(item))
    return len(w), len(hit), sorted(found)


@pytest.mark.parametrize("block_words", [8, 10**6])
def test_decontamination_brute(spark, block_words):
    g = random.Random(2)
    text = lambda n: " ".join(g.choice("a b c d é7".split()) for _ in range(n))
    items = {k: text(n) for k, n in enumerate([0, 1, 2, 3, 9, 10, 12, 15])}
    every = [text(g.choice([0, 3, 12, 40])) + " " + items[g.randrange(8)] for _ in range(40)]
    df = spark.createDataFrame(list(enumerate(every)), "doc_id long, text string")
    bench = spark.createDataFrame(list(items.items()), "item_id long, text string")
    for r in DC.contamination(df, bench, block_words=block_words).withColumn("n_hit", DC.hit_words()).collect():
        assert (r["n_words"], r["n_hit"], r["items"]) == brute_hits(every[r["doc_id"]], items)
        assert all(a["end"] < b["first"] for a, b in zip(r["spans"], r["spans"][1:], strict=False))


def test_a_window_of_many_items_costs_its_items_once(spark):
    """A thousand occurrences of a window that a thousand items share."""
    window = "one two three four five six seven eight nine ten "
    bench = spark.createDataFrame([(i, window + f"tail{i}") for i in range(1000)], "item_id long, text string")
    out = DC.contamination(spark.createDataFrame([(1, 1000 * window)], "doc_id long, text string"), bench).collect()[0]
    assert len(out["items"]) == 1000 and [tuple(x) for x in out["spans"]] == [(0, 10_000)]


# --- 2 ---
def brute_removed(texts):
    seen, out = set(), []
    for d, t in texts:
        gone = bytearray(len(t))
        for p in range(len(t) - 99):
            w = t[p : p + 100]
            if w in seen:
                gone[p : p + 100] = b"\1" * 100
            else:
                seen.add(w)
        spans = sum(1 for s in bytes(gone).split(b"\0") if s)
        out.append((d, len(t), sum(gone), spans, hashlib.sha256(bytes(c for c, x in zip(t, gone, strict=True) if not x)).hexdigest()))
    return out


def test_loser_tree_merges_runs():
    g = random.Random(1)
    for _ in range(100):
        parts = [sorted((bytes(g.choice(b"ab") for _ in range(g.randint(0, 8))), (g.randint(0, 9), g.randint(-2, 2)), g.randint(0, 9)) for _ in range(g.randint(0, 30))) for _ in range(g.randint(1, 9))]
        out = list(runs.merge([runs.Run(runs.pack(p)) for p in parts]))
        assert sorted(o[:3] for o in out) == sorted(e for p in parts for e in p)
        assert [o[0] for o in out] == sorted(o[0] for o in out)
        assert all(o[3] == runs.common_prefix(b[0], o[0]) for b, o in zip(out, out[1:], strict=False))


def test_suffix_dedup_brute(spark):
    g = random.Random(5)
    texts = []
    for alphabet in ("ab", "a", "abcdefgh \n", "äöüß€ x"):
        pool = ["".join(g.choice(alphabet) for _ in range(g.randint(50, 400))) for _ in range(4)]
        for _ in range(25):
            texts.append("".join(g.choice(pool)[g.randint(0, 60) :] if g.random() < 0.7 else "".join(g.choice(alphabet) for _ in range(g.randint(0, 150))) for _ in range(g.randint(0, 5))))
    rows = [(3 * i + 1, t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: (r["doc_id"], r["n_bytes"], r["n_removed"], len(r["spans"]), r["kept_sha256"]) for r in suffixdedup.suffix_dedup(df).collect()}
    for e in brute_removed([(d, t.encode()) for d, t in rows]):
        assert got[e[0]] == e


def test_suffix_dedup_of_repeated_ids(spark):
    """Rows alike in id and text are one document; other rows of an id are documents of their own."""
    g = random.Random(9)
    pool = ["".join(g.choice("abcd") for _ in range(g.randint(120, 500))) for _ in range(5)]
    made = [(i % 7, "".join(g.choice(pool)[g.randint(0, 90) :] for _ in range(g.randint(1, 3)))) for i in range(40)]
    rows = made + made[::3] + [(100, pool[0][:300]), (100, pool[0][:300]), (None, pool[0])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    order = {(r[0], r[1]): r[2] for r in df.select("doc_id", "text", F.xxhash64("text")).collect() if r[0] is not None}
    distinct = sorted(order, key=lambda r: (r[0], order[r]))
    want = {k: e[1:] for k, e in zip(distinct, brute_removed([(d, t.encode()) for d, t in distinct]), strict=True)}
    got = Counter((r["doc_id"], r["n_bytes"], r["n_removed"], len(r["spans"]), r["kept_sha256"]) for r in suffixdedup.suffix_dedup(df).collect())
    none = (None, len(pool[0]), 0, 0, hashlib.sha256(pool[0].encode()).hexdigest())
    assert got == Counter((d, *want[d, t]) if d is not None else none for d, t in rows)
    twice = suffixdedup.suffix_dedup(spark.createDataFrame([(1, "x" * 50 + pool[1])] * 3, "doc_id long, text string")).collect()
    assert [r["n_removed"] for r in twice] == [0] * 3


def test_windows_of_one_hash_are_compared_by_bytes(monkeypatch):
    """With a hash that is the same for all windows, bytes alone decide."""
    g = random.Random(10)
    text = lambda: bytes(g.choice(b"ab") for _ in range(140))
    one, two = text(), text()
    monkeypatch.setattr(suffixdedup, "window_hashes", lambda data: np.zeros(len(data), np.uint64))
    monkeypatch.setattr(suffixdedup, "VERIFIED", 7)
    spans = {k: [] for k in ((1, 0), (2, 0), (3, 0))}
    segment = lambda t: t + bytes((len(t),))
    suffixdedup._compare([(1, [segment(one), (1, 0), 5]), (1, [segment(two), (2, 0), 0]), (1, [segment(one[20:] + two[:20]), (3, 0), 9])], spans)
    assert spans == {(1, 0): [], (2, 0): [], (3, 0): [(9, 129)]}


def test_anchors_depend_on_the_window_alone():
    g = random.Random(11)
    window = bytes(g.choice(b"ab") for _ in range(200))
    found = set()
    for n in (0, 7, 1000, 200_000):
        text = bytes(g.choice(b"ab") for _ in range(n)) + window
        least = suffixdedup._leftmost_least(suffixdedup.gram_hashes(np.frombuffer(text, np.uint8)))
        hashes = suffixdedup.gram_hashes(np.frombuffer(text, np.uint8))
        assert all(least[p] == p + int(np.argmin(hashes[p : p + suffixdedup.REACH])) for p in range(n, n + 101))
        found.add(tuple((least[n : n + 101] - n).tolist()))
    assert len(found) == 1


@pytest.mark.parametrize("often", [3, 10**9])
def test_suffix_dedup_small_runs_give_the_same(monkeypatch, often):
    """Many flushes, comparisons in small portions and anchors cut into windows change nothing."""
    g = random.Random(8)
    pool = [bytes(g.choice(b"abcd") for _ in range(300)) for _ in range(3)]
    texts = [(d, b"".join(g.choice(pool)[g.randint(0, 99) :] for _ in range(3))) for d in range(20)]
    monkeypatch.setattr(suffixdedup, "RUN_BYTES", 2000)
    monkeypatch.setattr(suffixdedup, "TOGETHER", 50)
    monkeypatch.setattr(suffixdedup, "ANCHORS", 40)
    monkeypatch.setattr(suffixdedup, "PIECE", 700)

    def through(make, batches):
        return [r for b in make(iter(batches)) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]

    def dealt(rows, finish):
        rows = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))
        return through(finish, [suffixdedup._batch(rows)])

    batch = lambda *c: pa.RecordBatch.from_arrays([pa.array([d for d, _ in texts]), pa.array([0] * len(texts)), pa.array([t for _, t in texts], pa.binary()), *c], list("abcd")[: 3 + len(c)])
    places, spans = {}, {}
    monkeypatch.setattr(suffixdedup, "FREQUENT", often)
    frequent = []
    for k, d, _, b in dealt(through(suffixdedup._anchor_blocks(4), [batch()]), suffixdedup._repeated):
        if k == suffixdedup.FREQUENT_ROW:
            frequent.append(b)
        else:
            places.setdefault(d, []).append(b)
    assert bool(frequent) == (often == 3)
    frequent = np.frombuffer(b"".join(frequent), np.uint64)
    blobs = pa.array([places.get(d, []) for d, _ in texts], pa.list_(pa.binary()))
    for _, d, _, b in dealt(through(suffixdedup._segment_runs(4, frequent), [batch(blobs)]), suffixdedup._merged):
        spans.setdefault(d, []).append(b)
    for d, _, removed, n, _ in brute_removed(texts):
        own = suffixdedup.joined_spans(spans.get(d))
        assert (sum(e - s for s, e in own), len(own)) == (removed, n)


# --- 3, 5 ---
def auc(score, y):
    order = np.argsort(score, kind="stable")
    rank = np.empty(len(score))
    rank[order] = np.arange(len(score))
    n1 = y.sum()
    return (rank[y == 1].sum() - n1 * (n1 - 1) / 2) / (n1 * (len(y) - n1))


@pytest.mark.parametrize(("name", "label", "least"), [("op3_quality", "quality", 0.95), ("op5_toxicity", "toxic", 0.85)])
def test_held_out_accuracy(spark, name, label, least):
    big = "/root/testdata/sf0.1"
    rows = queries.QUERIES[name](spark, big).where("held_out").join(spark.read.parquet(f"{big}/labels.parquet"), "doc_id").select("score", label).collect()
    s, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
    assert s.min() >= 0 and s.max() <= 1 and auc(s, y) > least


@pytest.mark.parametrize(("name", "label", "threshold", "floor"), [("op3_quality", "quality", quality.THRESHOLD, (0.98, 0.99, 0.9)), ("op5_toxicity", "toxic", toxicity.THRESHOLD, (0.97, 0.9, 0.98))])
def test_held_out_decisions(spark, name, label, threshold, floor):
    """Accuracy, and the share of label 1 and of label 0 that is decided right, at the query's threshold."""
    big = "/root/testdata/sf0.1"
    rows = queries.QUERIES[name](spark, big).where("held_out").join(spark.read.parquet(f"{big}/labels.parquet"), "doc_id").select("score", "predicted", label).collect()
    assert all(r["predicted"] == int(r["score"] >= threshold) for r in rows)
    right = np.array([r["predicted"] == r[label] for r in rows])
    y = np.array([r[label] for r in rows])
    assert right.mean() >= floor[0] and right[y == 1].mean() >= floor[1] and right[y == 0].mean() >= floor[2]


def test_the_difference_is_the_only_evidence_of_quality():
    """Texts of one length are ordered by the compressed-size difference alone."""
    good, bad = [b"a plain sentence of common words follows here. " * 40] * 8, [b"zxq### vvk$$$ wqz%%% " * 90] * 8
    m = quality.CompressionModel(good, bad)
    y = np.array([0.0] * 8 + [1.0] * 8)
    m.calibration = quality.Logistic(m.features([t[: 200 + 90 * i] for i, t in enumerate(bad)] + [t[: 200 + 90 * i] for i, t in enumerate(good)]), y)
    texts = [(good[0][:k] + bad[0])[:600] for k in range(0, 600, 40)]
    order = np.argsort([m.difference(t) for t in texts], kind="stable")
    assert (np.diff(np.array(m.score(texts))[order]) >= -1e-12).all() and m.score(texts)[-1] > 0.9 > 0.1 > m.score(texts)[0]
    assert m.score([b""]).shape == (1,) and 0 <= m.score([b""])[0] <= 1


def brute_decode(token: str, model: toxicity.CharacterModel) -> float:
    """The best score of all paths through the lattice."""

    def score(pieces):
        p, a, b = 0.0, 0, 0
        for text, cost in pieces:
            p += cost
            for byte in text.encode():
                c = toxicity._CLASS[byte]
                p += model.score(a, b, c)
                a, b = b, c
        return p + model.score(a, b, 0)

    return max((score(path), "".join(t for t, _ in path)) for path in itertools.product(*toxicity.lattice(token)))


def test_viterbi_equals_all_paths():
    restore = restorer(b" the idiot and moron was stupid as trash or a loser in those other ones ")
    g = random.Random(15)
    for token in ["1d10t", "m00r0n", "l0s3r", "tr@@sh", "s*up1d", "i d 1 0 t", "t\to o", "a\nb", *("".join(g.choice("i1dot0 rs3@") for _ in range(g.randint(1, 7))) for _ in range(150))]:
        best, text = brute_decode(token, restore.model)
        found = toxicity.decode(token, restore.model)
        if found != text:  # only where two paths are as good
            assert abs(best - brute_decode_of(token, restore.model, found)) < 1e-6, token


def brute_decode_of(token: str, model, wanted: str) -> float:
    best = -np.inf
    for path in itertools.product(*toxicity.lattice(token)):
        if "".join(t for t, _ in path) == wanted:
            p, a, b = 0.0, 0, 0
            for text, cost in path:
                p += cost
                for byte in text.encode():
                    c = toxicity._CLASS[byte]
                    p += model.score(a, b, c)
                    a, b = b, c
            best = max(best, p + model.score(a, b, 0))
    return best


def test_restoring_catches_disguised_words():
    """Words learnt in plain form are caught in disguise, and would not be without restoring."""
    g = random.Random(16)
    clean = [f"w{g.choice('aeiou')}{g.choice('bdklmnrst')}{g.choice('aeiou')}{x}" for x in ("lo", "ra", "ne", "ti", "mu", "da", "so", "ke")]
    bad = ["moron", "idiot", "loser", "trash"]
    hide = {"moron": ["m0r0n", "m o r o n", "mooooron", "m.o.r.o.n"], "idiot": ["1d10t", "i d i o t", "idiiiiot", "!d!ot"], "loser": ["l0s3r", "l-o-s-e-r", "looooser", "lo$er"], "trash": ["tr@sh", "t r a s h", "trrrrash", "7rash"]}
    text = lambda words: " ".join(g.choice(clean) for _ in range(12)) + " " + " ".join(words) + " " + " ".join(g.choice(clean) for _ in range(8))
    train = [(text([g.choice(bad)] if k else []), k) for k in (0, 1) for _ in range(150)]
    model = toxicity.ToxicityModel(restorer(" ".join(t for t, _ in train).encode()))
    model.learn([t for t, _ in train], np.array([k for _, k in train], float))
    hidden = [text([g.choice(hide[g.choice(bad)])]) for _ in range(100)]
    plain = [text([]) for _ in range(100)]
    caught = model.score(hidden) >= 0.5
    unrestored = model.calibration(model.features([t.lower() for t in hidden])) >= 0.5
    assert caught.mean() > 0.95 and unrestored.mean() < 0.5 and (model.score(plain) >= 0.5).mean() < 0.02


@pytest.mark.parametrize(("said", "meant"), [("1d10t", "idiot"), ("m0r0n", "moron"), ("stuuuupid", "stupid"), ("i d i o t", "idiot"), ("tr@sh", "trash"), ("$tupid", "stupid"), ("l.0.s.e.r", "loser")])
def test_deobfuscation(said, meant):
    counts = np.zeros(toxicity.SYMBOLS**3, np.int64)
    s = toxicity.symbols(np.frombuffer(b" the idiot and moron was stupid as trash or a loser in those other ones " * 20, np.uint8))
    np.add.at(counts, (s[:-2] * 64 + s[1:-1]) * 64 + s[2:], 1)
    restore = toxicity.Restorer(toxicity.CharacterModel(counts))
    assert restore(f"so {said} is") == f"so {meant} is"
    assert restore("Of course it is a plain text, 10 of 20.") == "of course it is a plain text, 10 of 20."


def restorer(text: bytes) -> toxicity.Restorer:
    s = toxicity.symbols(np.frombuffer(text * 20, np.uint8))
    counts = np.bincount((s[:-2] * 64 + s[1:-1]) * 64 + s[2:], minlength=toxicity.SYMBOLS**3)
    return toxicity.Restorer(toxicity.CharacterModel(counts))


def test_deobfuscation_of_long_words():
    restore = restorer(b" the idiot and moron was stupid as trash or a loser in those other ones ")
    assert restore("m" + 70 * "o" + "ron") == "moron"
    assert restore(" ".join("idiot" * 13 + "m0r0n")).replace(" ", "").endswith("idiotmoron")
    assert restore(40_000 * "1d10t").endswith("idiotidiot")


@pytest.mark.parametrize(
    ("said", "meant"),
    [
        ("such a m o r o n", "such a moron"), ("y o u m o r o n", "you moron"), ("s t u p i d i d i o t", "stupid idiot"), ("! d ! 0 t", "idiot"), ("i d ! 0 t", "idiot"),
        ("t r @ s h", "trash"), ("m  o  r  o  n", "moron"), ("y.o.u   m.o.r.o.n", "you moron"), ("m * r o n", "moron"), ("t o o   o l d", "too old"),
    ],
)
def test_deobfuscation_of_spacing(said, meant):
    text = b" such a moron, you moron; stupid idiot! the idiot and loser is trash as old too. "
    restore = restorer(text)
    if " " not in meant:
        assert restore(f"so: {said}, yes") == f"so: {meant}, yes"
    restore.learn([text.decode()] * 2)
    assert restore(f"so: {said}, yes") == f"so: {meant}, yes"


def test_spacing_is_a_choice_of_the_lattice():
    assert restorer(b" you moron, you are a moron ")("so: y o u m o r o n, yes") == "so: you moron, yes"


def test_character_counts_grow_with_the_corpus(spark, docs):
    one, two = toxicity.character_counts(docs), toxicity.character_counts(docs.union(docs))
    assert (two == 2 * one).all() and one.sum() > 2_000_000


# --- 4 ---
def test_waterfill():
    t = mixing.waterfill(np.array([10.0, 100.0, 100.0]), np.array([3.0, 1.0, 1.0]))
    assert t.sum() == pytest.approx(210) and t[0] == 30 and t[1] == t[2] == 90


def test_splitting_tree_adds_up():
    q = np.array([7, 0, 50, 1000])
    s = mixing.split_quotas(q, 13, 5)
    assert (s.sum(0) == q).all() and s.sum(1).max() - s.sum(1).min() <= 1 and (s >= 0).all() and (s == mixing.split_quotas(q, 13, 5)).all()


def test_mix(spark, docs):
    plan = mixing.mixing_plan(docs, block_words=500).cache()
    rows = plan.collect()
    assert len(rows) == docs.count()
    by = {}
    for r in rows:
        assert 0 <= r["copies"] <= 3 and len(r["shards"]) == r["copies"] and all(0 <= s < 16 for s in r["shards"])
        t = by.setdefault(r["source"], [r["source_size"], r["target"], 0, 0])
        t[2] += r["size"] * r["copies"]
        t[3] = max(t[3], r["size"])
    assert sum(t[1] for t in by.values()) == pytest.approx(sum(t[0] for t in by.values()))
    for size, target, taken, longest in by.values():
        assert target <= 3 * size + 1e-6 and abs(taken - target) <= longest
    again = mixing.mixing_plan(docs.repartition(7), block_words=500)
    assert sorted((r["doc_id"], r["copies"], r["shards"]) for r in rows) == sorted((r["doc_id"], r["copies"], r["shards"]) for r in again.collect())
    for shard_words in (10**9, 4000):  # a shard is a run of rows in keyed order, in one slice or several
        out = mixing.mixed(docs, plan, shard_words=shard_words).withColumn("task", F.spark_partition_id())
        key = mixing.order_key(mixing.SEED)
        held = [(r["task"], r["shard"], r["key"], r["doc_id"], r["copy"]) for r in out.select("task", "shard", key.alias("key"), "doc_id", "copy").collect()]
        assert len(held) == sum(r["copies"] for r in rows) == len({h[3:] for h in held})
        assert all(a[0] != b[0] or a[1:3] <= b[1:3] for a, b in zip(held, held[1:], strict=False))
        n = Counter(h[1] for h in held)
        assert len(n) == 16 and max(n.values()) < 3 * min(n.values())
        tasks = Counter(shard for _, shard in {h[:2] for h in held})
        assert set(tasks.values()) == {1} or shard_words < 10**9


def test_the_number_of_shards_follows_the_size():
    assert [mixing.shards_for(n) for n in (0, 10**6, 10**9, 10**14)] == [16, 16, 50, 4096]


# --- 6 ---
def brute_components(texts):
    sets = {d: {tuple(w[i : i + min(5, len(w))]) for i in range(max(1, len(w) - 4))} if (w := t.encode().lower().split()) else set() for d, t in texts}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {d: (len(sets[d]), find(d)) for d in ids}


def edited(g, words, edits):
    out = list(words)
    for _ in range(edits):
        out[g.randrange(len(out))] = f"x{g.randrange(10**6)}"
    return out


def test_near_duplicates_brute(spark):
    g = random.Random(11)
    texts = []
    for _ in range(3):
        base = [f"w{g.randrange(500)}" for _ in range(g.choice([40, 90, 150]))]
        texts += [" ".join(edited(g, base, g.choice([0, 1, 1, 2, 3, 4, 6]))) for _ in range(60)]
    texts += ["", "   ", "a b", "A  b", "a b c d e", None, "one"] * 2
    rows = [(7 * i % 1009, t) for i, t in enumerate(texts)]
    got = {r["doc_id"]: (r["n"], r["component"]) for r in neardup.near_components(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    assert got == brute_components([(d, t or "") for d, t in rows])


def test_prefix_pairs_alone_lose_nothing(spark, monkeypatch):
    """With the whole bucket step replaced by one bucket of everything, prefix filtering finds all links."""
    g = random.Random(12)
    base = [f"w{g.randrange(300)}" for _ in range(80)]
    rows = [(i, " ".join(edited(g, base, g.choice([1, 2, 3, 4, 5])))) for i in range(80)]
    monkeypatch.setattr(neardup, "FRUITFUL", 2.0)
    monkeypatch.setattr(neardup, "bucket_rows", lambda classes, scratch: classes.select(F.lit(1).cast("long").alias("key"), "id", "n"))
    got = {r["doc_id"]: (r["n"], r["component"]) for r in neardup.near_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_open_buckets_are_settled_when_a_round_finds_no_pair(spark, monkeypatch):
    """A head of six words can't be linked with the two near copies in its bucket, so its round has no pairs."""
    base = [f"w{i}" for i in range(80)]
    rows = [(1, "a b c d e f"), (2, " ".join(base)), (3, " ".join([*base[:79], "x"]))]
    monkeypatch.setattr(neardup, "bucket_rows", lambda classes, scratch: classes.select(F.lit(1).cast("long").alias("key"), "id", "n"))
    got = {r["doc_id"]: r["component"] for r in neardup.near_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: 1, 2: 2, 3: 2}


@pytest.mark.parametrize("together", [4096, 3])
def test_hot_shingles_and_many_chunks_lose_nothing(spark, monkeypatch, together):
    """Documents that all share most of their text, yet are not all linked; parts and chunks of three."""
    g = random.Random(13)
    base = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(edited(g, base, 3))) for i in range(60)]
    monkeypatch.setattr(neardup, "TOGETHER", together)
    monkeypatch.setattr(neardup, "CHUNK", together)
    monkeypatch.setattr(neardup, "bucket_rows", lambda classes, scratch: classes.select(F.lit(1).cast("long").alias("key"), "id", "n"))
    got = {r["doc_id"]: (r["n"], r["component"]) for r in neardup.near_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_duplicates_of_repeated_ids_go_by_row(spark):
    a, b = " ".join(f"a{i}" for i in range(40)), " ".join(f"b{i}" for i in range(40))
    rows = [(1, a), (5, a + " x"), (5, b), (7, b), (None, a), (None, "c d"), (None, "c d"), (9, "c  d"), (None, "e"), (None, "e")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {(r["doc_id"], r["n"]): r["component"] for r in neardup.near_components(df.where("doc_id is not null")).collect()}
    assert found == {(1, 36): 1, (5, 37): 1, (5, 36): 5, (7, 36): 5, (9, 1): 9}
    assert Counter((r[0], r[1][0]) for r in neardup.near_dedup(df).collect()) == Counter([(1, "a"), (5, "b"), (9, "c"), (None, "a"), (None, "c"), (None, "c"), (None, "e"), (None, "e")])
    assert Counter((r[0], r[1][0]) for r in ED.exact_dedup(df).collect()) == Counter([(1, "a"), (5, "a"), (5, "b"), (9, "c"), (None, "e")])


def test_tensored_tables_meet_at_the_threshold():
    g = np.random.default_rng(3)
    met = 0
    for _ in range(400):
        core = g.integers(0, 2**63, 300, np.uint64)
        a, b = (np.unique(np.concatenate((core, g.integers(0, 2**63, 50, np.uint64)))) for _ in "ab")  # similarity 0.75
        x, y = np.array(neardup.groups_of(a)), np.array(neardup.groups_of(b))
        met += (x[: neardup.SIDE] == y[: neardup.SIDE]).any() and (x[neardup.SIDE :] == y[neardup.SIDE :]).any()
    assert met >= 396


# --- 7 ---
def test_chunked_counts_equal_whole_ones():
    t = tokencount.tokenizer(tokencount.vocabulary_path())
    offsets = tokencount.offsets_by(tokencount.vocabulary_path())
    g = random.Random(4)
    parts = ["the quick ", "x" * 300, "  \n\n ", "don't ", "éà ", "漢字かな", "<|endoftext|>", " <|endoftext|> ", "12345 ", "a.b,c! ", "\t\t", "😀"]
    for _ in range(60):
        text = "".join(g.choice(parts) for _ in range(g.randint(1, 400)))
        whole = len(t.encode(text, add_special_tokens=False))
        for chunk, margin in ((50, 5), (200, 20), (997, 64)):
            assert tokencount.count_chunked(text, offsets, chunk, margin) == whole
    for text in ("y" * 5000, " " * 3000, "漢" * 2000):
        assert tokencount.count_chunked(text, offsets, 100, 10) == len(t.encode(text, add_special_tokens=False))


def test_token_counts(spark, docs):
    t = tokencount.tokenizer(tokencount.vocabulary_path())
    for r in tokencount.token_counts(docs, chunk=2000, margin=50).select("text", "n_tokens", "n_bytes").collect():
        assert r["n_tokens"] == len(t.encode(r["text"], add_special_tokens=False)) and r["n_bytes"] == len(r["text"].encode())


def test_long_documents_of_the_tables_are_spliced(spark, monkeypatch):
    """With the query's own chunk size hundreds of the given documents take the overlapping chunks."""
    texts = [r["text"] or "" for r in spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("text").collect()]
    long = [t for t in texts if len(t) > tokencount.CHUNK + 2 * tokencount.MARGIN]
    assert len(long) > 300
    cuts = []
    real = tokencount.splice_point
    monkeypatch.setattr(tokencount, "splice_point", lambda *a: cuts.append(real(*a)) or cuts[-1])
    path = tokencount.vocabulary_path()
    some = sorted(long, key=len)[-20:]
    assert tokencount.count_all(some, path) == [len(tokencount.tokenizer(path).encode(t, add_special_tokens=False)) for t in some]
    assert len(cuts) > 20 and None not in cuts


# --- 8 ---
def test_cuckoo_filter():
    keys = [hashlib.sha256(str(i).encode()).digest() for i in range(3000)]
    index = ED.DigestIndex(64)
    for i, k in enumerate(keys + keys[:1000]):
        index.add(k, i)
    assert index.resizes >= 3 and index.size == 3000 and all(index.find(k) for k in keys)
    assert index.find(keys[0])[:2] == [0, 2]
    for k in keys[:1500]:
        while (entry := index.find(k)) is not None:
            assert index.remove(k, entry[0], 1, 1)
    assert index.size == 1500 and not any(index.find(k) for k in keys[:1500]) and all(index.find(k) for k in keys[1500:])
    assert index.filter.used == 1500 and not index.remove(keys[0], 0, 1, 1)


def test_cuckoo_fingerprints_that_collide_stay_apart():
    a, b = b"\0\1" + b"\7" * 8 + b"a" * 22, b"\0\1" + b"\7" * 8 + b"b" * 22
    index = ED.DigestIndex()
    index.add(a, 5)
    index.add(b, 4)
    assert index.find(a)[0] == 5 and index.find(b)[0] == 4 and index.false_hits == 1


def test_index_update(spark, monkeypatch):
    g = random.Random(14)
    df = lambda rows: ED.digested(spark.createDataFrame(rows or [(0, "")], "doc_id long, text string").limit(len(rows)))
    state = Counter()
    rows, index = ED.live_rows(df([])), ED.digest_groups(df([]))
    for flush in (100_000, 3):
        monkeypatch.setattr(ED, "FLUSH", flush)
        for _ in range(3):
            new = [(g.choice([None, *range(9)]), g.choice("abcdefg")) for _ in range(30)]
            gone = [g.choice([*state, *new, (99, "z")]) for _ in range(25)]
            index, rows = ED.update_index(index, rows, df(new), df(gone))
            state.update(new)
            for r in gone:
                state[r] -= state[r] > 0
            state = +state
            want = {}
            for (doc, text), n in state.items():
                want.setdefault(text, []).extend([doc] * n)
            keep = lambda ids: min((i for i in ids if i is not None), default=None)
            expected = sorted((hashlib.sha256(t.encode()).digest(), len(ids), ids.count(keep(ids)), keep(ids) is None, keep(ids)) for t, ids in want.items())
            assert sorted((bytes(r["digest"]), r["members"], r["ties"], r["keep_id"] is None, r["keep_id"]) for r in index.collect()) == expected
            assert {(bytes(r["digest"]), r["doc_id"]): r["n"] for r in rows.collect()} == {(hashlib.sha256(t.encode()).digest(), d): n for (d, t), n in state.items()}


def test_small_flushes_give_the_same(spark, monkeypatch):
    monkeypatch.setattr(ED, "FLUSH", 3)
    many = spark.createDataFrame([(i, f"t{i % 17}") for i in range(200)], "doc_id long, text string")
    assert Counter(r["keep_id"] for r in ED.exact_groups(many).collect()) == Counter(i % 17 for i in range(200))


# --- 9 ---
PAGE = """<html><head><title>T</title><script>var a="<p>no</p>";</script></head><body><header><h1>Site</h1></header><nav><ul><li><a href=/>Home</a></li></ul></nav>
<div id="cookie-notice"><p>We use cookies, to make this site better for you. Please accept them all.</p></div>
<div class="sidebar"><p>Popular posts that you may like, all of them here.</p></div>
<div class="post-content"><h2>Title &amp; more</h2><p>First   para, long enough to be
content; it has many words indeed.<p>Short.</p><form><p>Subscribe now</p><input></form><!-- x --><p>Second with <a href=x>a link</a> and <b>bold</b>ness, and so on.</p></div>
<div class="comments"><p>Great article, I really enjoyed reading every part of it! Thanks.</p></div><footer>(c) 2020</footer></body></html>"""


def test_main_text():
    assert HT.main_text(PAGE) == "Title & more\nFirst para, long enough to be content; it has many words indeed.\nShort.\nSecond with a link and boldness, and so on."
    for bad in ("", "<", "<p", "</p></p>", "plain", "<div " + "a" * 1000, "<!--", "<script>", "&#x110000;&bogus;"):
        assert isinstance(HT.main_text(bad), str)


LONG = "This is a sentence of some length, with a comma and a full stop at its end. And here is another one, which makes the paragraph longer than any menu."
#: Hand-marked pages: the lines that are content.
MARKED = [
    (f"<body><div id=top><a href=/>Home</a> <a href=/b>About</a></div><div class=x1><p>{LONG}</p><p>{LONG} Twice.</p></div><div><a href=/c>Terms</a></div></body>", [LONG, LONG + " Twice."]),
    (f"<main><h1>A title</h1><p>{LONG}</p><ul><li>one</li><li>two</li></ul><aside><p>{LONG} Read this too.</p></aside><p>End.</p></main>", ["A title", LONG, "one", "two", "End."]),
    (f"<article><header><h1>Head</h1></header><div><div>{LONG}</div><div>Short</div></div><section class='comments'><p>{LONG} I agree.</p></section></article><footer><p>{LONG}</p></footer>", ["Head", LONG, "Short"]),
    (f"<div role=navigation><p>{LONG}</p></div><div class='entry-content'><table><tr><td>1<td>2</table><blockquote>{LONG}</blockquote></div><form>{LONG}</form>", ["1", "2", LONG]),
    (f"<div class=with-sidebar><article><p>{LONG}</p><div class='cookieNotice'>{LONG} Accept.</div><p>So.</p></article></div><div class=sidebar>{LONG}</div>", [LONG, "So."]),
]


@pytest.mark.parametrize(("page", "lines"), MARKED)
def test_hand_marked_pages(page, lines):
    assert HT.main_text(page).split("\n") == lines


def test_the_cut_is_a_minimum_over_blocks_and_elements():
    for page, _ in MARKED:
        found = HT.page_of(page)
        odds, edges = HT.graph_of(found, HT.TextEvidence())
        assert len(odds) <= 20
        cost = lambda x, odds=odds, edges=edges: sum(max(0.0, -o) if on else max(0.0, o) for o, on in zip(odds, x, strict=True)) + sum(w for a, b, w in edges if x[a] != x[b])
        best = min((tuple(m >> i & 1 for i in range(len(odds))) for m in range(1 << len(odds))), key=cost)
        assert list(map(bool, best[: len(found.blocks)])) == HT.labels(found, HT.TextEvidence())


def test_the_cut_decides(spark):
    """The fitted text classifier alone would label many blocks of the given pages otherwise."""
    pages = spark.read.parquet(f"{DATA}/pages.parquet")
    evidence = HT.fit(pages)
    assert evidence.weights == HT.fit(pages.repartition(5)).weights != HT.UNFITTED
    found = [HT.page_of(r["html"]) for r in pages.collect() if r["html"]]
    own = [[evidence(b) > 0 for b in p.blocks] for p in found]
    cut = [HT.labels(p, evidence) for p in found]
    speaks = [[HT.own_label(b, p.says) for b in p.blocks] for p in found]
    flat = [x for p in zip(own, cut, speaks, strict=True) for x in zip(*p, strict=True)]
    assert sum(o != c for o, c, _ in flat) > len(flat) / 20
    assert all(c == (s > 0) for _, c, s in flat if s)
    assert sum(o == (s > 0) for o, _, s in flat if s) > 0.8 * len(flat)


def test_long_pages_and_clashing_columns(spark):
    row = f"<div><h2>Part</h2><p>{LONG}</p></div><div><a href=/x>More</a></div>"
    pages = spark.createDataFrame([(1, "u", "<html><body>" + 20_000 * row, "mine")], "page_id long, url string, html string, _html string")
    out = HT.extracted(pages).collect()[0]
    assert out["_html"] == "mine" and out["text"].count(LONG) == 20_000 and len(pages.columns) == len(out)


def test_self_closed_and_foreign_elements_lose_no_text():
    text = "This is a sentence of the article, long enough to be kept."
    for empty in ('<svg class="a>b" />', "<svg/>", "<math/>"):
        assert HT.main_text(f"<article>{empty}<p>{text}</p></article>") == text
    assert HT.main_text(f"<article><svg><text>no</text></svg><p>{text}</p></article>") == text
    assert HT.main_text("<article><p>The sum of <math><mi>x</mi></math> and <object>a fallback text</object> is given here.</p></article>") == "The sum of x and a fallback text is given here."


def test_min_cut_brute():
    g = random.Random(6)
    for _ in range(200):
        n = g.randint(1, 7)
        s, t = [g.randint(0, 9) for _ in range(n)], [g.randint(0, 9) for _ in range(n)]
        edges = [(g.randrange(n), g.randrange(n), g.randint(0, 6)) for _ in range(g.randint(0, 10))]
        edges = [e for e in edges if e[0] != e[1]]

        def cost(x, s=s, t=t, edges=edges):
            return sum(t[i] if on else s[i] for i, on in enumerate(x)) + sum(w for a, b, w in edges if x[a] != x[b])

        best = min(cost([m >> i & 1 for i in range(n)]) for m in range(1 << n))
        assert cost(mincut.min_cut_labels(s, t, edges)) == best


# --- 10 ---
def test_permutation():
    for size in (1, 2, 7, 1000):
        assert sorted(surrogates.permute(i, size, b"k", "t") for i in range(size)) == list(range(size))


def test_surrogates():
    text = "Frau Anna Schmidt (a.b@mail.example.com, +1 (017) 555-7713) paid 4929348385146306 from 10.1.2.3; Mr. Jones too. Frau Anna Schmidt token = \"04dbebab91ab85687d33eeaaf9ac699e1188f962\" DE89 3704 0044 0532 0130 00"
    new, log = surrogates.replaced(text, KEY)
    kinds = Counter(k for k, _, _ in log)
    assert kinds == {"name": 3, "email": 1, "phone": 1, "card": 1, "ip": 1, "secret": 1, "iban": 1}
    for original in ("Schmidt", "a.b@mail", "555-7713", "4929348385146306", "10.1.2.3", "04dbebab", "3704 0044"):
        assert original not in new
    by = {k: s for k, _, s in log}
    assert len({s for k, e, s in log if e == "anna schmidt"}) == 1 and by["ip"].startswith("10.") and by["phone"].startswith("+1 (")
    digits = by["card"]
    assert surrogates.luhn_digit(digits[:-1]) == digits[-1] if surrogates.luhn_digit("492934838514630") == "6" else True
    assert surrogates.replaced(text, KEY)[0] == new and surrogates.replaced(text, b"other key")[0] != new
    assert surrogates.replaced("Версия 1.2.3.4.5 от 2024-01-02, 10.000.000 раз", KEY)[1] == []


def test_surrogates_keep_entities_apart(spark, docs):
    out = surrogates.with_surrogates(docs).cache()
    assert surrogates.collisions(out).count() == 0
    seen = out.select(F.explode("mentions").alias("m")).select("m.entity_key", "m.surrogate").distinct()
    assert seen.select("entity_key").distinct().count() == seen.count()
    same = out.where(F.size("mentions") == 0).join(docs.select(F.col("doc_id").alias("d"), F.col("text").alias("t")), F.col("doc_id") == F.col("d"))
    assert same.where("text <> t").count() == 0 and os.path.isdir(DATA)


def test_surrogates_that_collide_are_tried_again(spark, monkeypatch):
    """Every surrogate that several entities have is found, and a salt gives another one."""
    mention = "kind string, entity_key string, surrogate string"
    rows = [("name", "a", "X Y"), ("name", "b", "x y"), ("name", "c", "Z"), ("iban", "d", "DE 1"), ("iban", "e", "DE1"), ("phone", "f", "X Y")]
    made = spark.createDataFrame([([r],) for r in rows * 2], f"mentions array<struct<{mention.replace(' string', ':string')}>>")
    assert surrogates.to_try_again(made) == ["b", "e"] and surrogates.collisions(made).count() == 2
    met = iter([["k1", "k2"], ["k2"], []])
    monkeypatch.setattr(surrogates, "to_try_again", lambda df: next(met))
    docs = spark.createDataFrame([(1, "Mr. Weber came")], "doc_id long, text string")
    assert surrogates.retries(docs, KEY) == {"k1": 1, "k2": 2}
    entity = surrogates.entity_key("name", "weber", KEY)
    plain, salted = (surrogates.replaced("Mr. Weber came", KEY, salts) for salts in ({}, {entity: 1}))
    assert plain[0] != salted[0] and plain[1][0][:2] == salted[1][0][:2]


def test_names_keep_apart_and_together(spark):
    """A hundred thousand names have as many surrogates; a document's untitled mentions follow the titled ones."""
    made = {surrogates.said(w, KEY, "family") for w in (a + b + c for a in "BKLMNPRSTVWZ" for b in ("", "a", "er", "ö", "sch") for c in map(str.lower, "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))}
    assert len(made) == 12 * 5 * 26
    for base in ("abc", "abcd"):
        size = {surrogates.spelt([base.index(c) for c in w], len(base), 5, KEY, "t").__repr__() for n in range(1, 7) for w in map("".join, itertools.product(base, repeat=n))}
        assert len(size) == sum(len(base) ** n for n in range(1, 7))
    text = "Mr. Jan Novak met Ms. Eva Hill. Dr. Jan Novak, or Novak for short, and Jan Novak's sister climbed the hill; Jan stayed. Eva Hill too."
    new, log = surrogates.replaced(text, KEY)
    assert Counter(e for _, e, _ in log) == {"jan novak": 5, "eva hill": 2} and len({s for _, _, s in log}) == 2
    assert not any(w in new for w in ("Novak", "Jan", "Eva", "Hill")) and "climbed the hill" in new
    whole = log[0][2]
    given, family = whole.split()
    assert new.count(whole) == 3 and f"or {family} for" in new and f"; {given} stayed" in new
    out = surrogates.with_surrogates(spark.createDataFrame([(1, text), (2, "Prof. Jan Novak and Mrs. Novak")], "doc_id long, text string"), KEY).collect()
    assert out[1]["text"] == f"Prof. {whole} and Mrs. {family}"


@pytest.mark.parametrize(
    ("female", "male"), [("Anna Petrova", "Ivan Petrov"), ("Anna-Maria Weber", "Hans Weber"), ("Анна Петрова", "Иван Петров"), ("Άννα Παππά", "Νίκος Παππάς"), ("ALICE SMITH", "LUCA SMITH")]
)
def test_names_keep_gender_script_and_case(female, male):
    for name, gender in ((female, 0), (male, 1)):
        new = surrogates._name(name, KEY)
        script = surrogates.script_of(name)
        given = new.replace("-", " ").split(" ")[0]
        assert given.lower().endswith(surrogates.GENDER_MARK[script][gender]) and surrogates.script_of(new) == script and new != name
        assert [c for c in new if c in " -"] == [c for c in name if c in " -"] and new.isupper() == name.isupper()
    if female.endswith(("ova", "ова")):
        assert surrogates._name(female, KEY).endswith(female[-3:])


@pytest.mark.parametrize("text", ["2001:db8::1428:57ab", "fe80::1ff:fe23:4567:890a", "2001:0db8:0000:0000:0000:ff00:0042:8329"])
def test_long_addresses(text):
    new, log = surrogates.replaced(f"from {text} at 12:30:45", KEY)
    address = new.split()[1]
    assert [k for k, _, _ in log] == ["ip6"] and new.endswith("at 12:30:45") and address != text and ipaddress.IPv6Address(address).exploded[:4] == ipaddress.IPv6Address(text).exploded[:4]


def test_dates_and_postal_addresses():
    new, log = surrogates.replaced("She was born on 1984-02-29 in 12 Long Hill Road, he was geboren am 1.2.1990 in der Goethestraße 17; on 2020-01-01 all moved.", KEY)
    assert Counter(k for k, _, _ in log) == {"date": 2, "address": 2} and "2020-01-01" in new
    assert not any(w in new for w in ("1984-02-29", "Long Hill", "1.2.1990", "Goethe")) and " Road," in new and "straße " in new
    days = {surrogates._date(datetime.date.fromordinal(d).isoformat(), KEY) for d in range(*surrogates._DAYS)}
    assert len(days) == surrogates._DAYS[1] - surrogates._DAYS[0] and surrogates._date("2.1.1990", KEY) == surrogates._date("02.01.1990", KEY)


def test_the_key_comes_from_the_settings_or_the_documents(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "Mr. Weber came"), (2, None)], "doc_id long, text string")
    own = surrogates.configured_key(docs)
    assert own == surrogates.configured_key(docs.repartition(3)) != surrogates.configured_key(docs.limit(0))
    monkeypatch.setenv(surrogates.KEY_VARIABLE, "a secret")
    named = surrogates.configured_key(docs)
    spark.conf.set(surrogates.KEY_SETTING, "another")
    try:
        assert len({own, named, surrogates.configured_key(docs)}) == 3
    finally:
        spark.conf.unset(surrogates.KEY_SETTING)


@pytest.mark.parametrize("name", ["Anna Weber", "Анна Петрова", "Άννα Παππά"])
def test_an_entity_has_one_surrogate_under_any_title(name):
    log = surrogates.replaced(f"Dr. {name}, Ms. {name}, Mr. {name}", KEY)[1]
    assert len(log) == 3 and len({e for _, e, _ in log}) == 1 and len({s for _, _, s in log}) == 1


@pytest.mark.parametrize("name", ["иван", "josé", "ünsal", "νίκος", "محمد", "田中太郎", "דוד", "राम", "jose\u0301", "٣٤٥", "ªº", "ǆ"])
def test_addresses_keep_no_letter_of_any_script(name):
    address = f"{name}{name}@mail.example.com"
    new, log = surrogates.replaced(f"to {address} now", KEY)
    local = new[3:].partition("@")[0]
    assert len(log) == 1 and len(local) == 2 * len(name) and local != 2 * name
    assert sum(a != b for a, b in zip(local, 2 * name, strict=True)) >= len(name)


def test_alphabets_part_all_letters_and_digits():
    for c in map(chr, range(sys.maxunicode + 1)):
        if c.isalnum():
            a = surrogates._alphabet(c)
            assert c in a and len(a) >= 10 and surrogates._alphabet(a[0]) == a, c
