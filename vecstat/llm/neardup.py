"""Near duplicates by MinHash with tensored banding; links are confirmed on full shingle sets.

Each document has two small collections of hash groups, U and V, of SIDE groups each; a group joins ROWS
minhashes. A table key is a pair (U_i, V_j), so SIDE * SIDE tables need 2 * SIDE * ROWS minhashes only,
the square root of what separate tables would take. Two sets of similarity s share a table with
probability (1 - (1 - s^ROWS)^SIDE)^2: 0.9991 at 0.75, 0.9999 at 0.8 and 0.01 at 0.2.

Plan: one pass makes sketches. Equal sets fold into one class (partial aggregation, so copies cost a row
a task). Group values that no other class has go first; only classes left with a value on both sides
form pair keys. In a bucket every member is compared with one head, never all with all; verified links
give components. Buckets that still hold several components get other heads as long as that finds links. What
is then open is settled exactly by prefix filtering, always: two sets of the wanted similarity share one of
their rarest shingles, so only documents that do, with sizes and positions that allow a link, are compared.
No link in a bucket is lost. Texts of candidate classes alone are read again; a head's text travels once
for every CHUNK of its pairs, and a shingle that very many prefixes hold is joined in parts.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, SLICE, Scratch, arrow_pass, text_hash, utf8, without_rows
from .components import components

WORDS, PERCENT = 5, 75
SIDE, ROWS = 14, 3
#: Another head is tried while a round links at least this share of the pairs that it compares.
FRUITFUL, MAX_HEADS = 0.1, 8
#: Pairs that one copy of their first document's text serves, and prefixes that one part of a join holds.
CHUNK, TOGETHER = 256, 4096

_MULTIPLY = np.random.Generator(np.random.Philox(7)).integers(0, 2**63, 2 * SIDE * ROWS, np.uint64) * np.uint64(2) + np.uint64(1)
_FLIP = np.random.Generator(np.random.Philox(8)).integers(0, 2**63, 2 * SIDE * ROWS, np.uint64)
_ODD = np.uint64(0x9E3779B97F4A7C15)
#: Words whose hashes a worker keeps at hand.
WORDS_KEPT = 150_000
_WORD_HASHES: dict[bytes, int] = {}


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def word_hashes(words: list[bytes]) -> np.ndarray:
    known = _WORD_HASHES
    if len(known) > WORDS_KEPT:
        known.clear()
    for w in words:
        if w not in known:
            known[w] = xxhash.xxh3_64_intdigest(w)
    return np.fromiter(map(known.__getitem__, words), np.uint64, len(words))


def shingle_set(text: bytes, size: int = WORDS) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles; A-Z lower-cased, words split at ASCII white space.
    A text of fewer words is one shingle; without words the set is empty."""
    words = text.lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    w, k = word_hashes(words), min(size, len(words))
    n = len(w) - k + 1
    h = np.full(n, k, np.uint64)
    for j in range(k):
        h = (h + w[j : j + n]) * _ODD
        h ^= h >> np.uint64(29)
    return np.unique(_mix(h))


def groups_of(shingles: np.ndarray) -> list[int]:
    """The 2 * SIDE group values of a set, U first."""
    least = np.full(len(_MULTIPLY), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(shingles), 2048):
        part = shingles[i : i + 2048, None]
        least = np.minimum(least, ((part ^ _FLIP) * _MULTIPLY).min(axis=0))
    value = np.zeros(2 * SIDE, np.uint64)
    for r in range(ROWS):
        value = _mix(value * _ODD + least[r::ROWS])
    return value.view(np.int64).tolist()


def sketches(docs: DataFrame) -> DataFrame:
    """(doc_id, text_hash, n, set_id, groups): the set's size, its 128-bit digest and its group values."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = [shingle_set(t) for t in utf8(batch.column(1))]
        return pa.RecordBatch.from_arrays(
            [
                batch.column(0), batch.column(2), pa.array([len(s) for s in sets], pa.int64()),
                pa.array([xxhash.xxh3_128_digest(s.tobytes()) for s in sets], pa.binary()),
                pa.array([groups_of(s) if len(s) else [] for s in sets], pa.list_(pa.int64())),
            ],
            ["doc_id", "text_hash", "n", "set_id", "groups"],
        )

    return arrow_pass(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), text_hash("text")), run, "doc_id long, text_hash long, n long, set_id binary, groups array<long>")


def linked(a: np.ndarray, b: np.ndarray, percent: int = PERCENT) -> bool:
    both = np.intersect1d(a, b, assume_unique=True).size
    return both > 0 and 100 * both >= percent * (len(a) + len(b) - both)


def verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) whose full sets are linked. texts: (id, text) of every class in a pair. The pairs of
    one a come together behind its text, in chunks."""

    def run(batches):
        head = None
        for batch in batches:
            found = []
            for at in range(0, batch.num_rows, SLICE):
                some = batch.slice(at, SLICE)
                for a, b, text in zip(some.column(0).to_pylist(), some.column(1).to_pylist(), utf8(some.column(2)), strict=True):
                    own = shingle_set(text)
                    if b is None:
                        head = own
                    elif linked(head, own):
                        found.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in found], pa.int64()), pa.array([x for _, x in found], pa.int64())], ["a", "b"])

    chunks = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / CHUNK).cast("int").alias("chunks"))
    placed = pairs.join(chunks, "a").select("a", "b", F.pmod(F.xxhash64("b"), "chunks").cast("int").alias("chunk"))
    heads = chunks.select("a", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)).alias("chunk"))
    members = placed.join(texts.withColumnRenamed("id", "b"), "b").select("a", "chunk", "b", "text")
    first = heads.join(texts.withColumnRenamed("id", "a"), "a").select("a", "chunk", F.lit(None).cast("long").alias("b"), "text")
    tasks = int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    together = members.unionByName(first).repartition(tasks, "a", "chunk").sortWithinPartitions("a", "chunk", F.col("b").asc_nulls_first())
    return together.select("a", "b", "text").mapInArrow(run, "a long, b long")


def _possible() -> F.Column:
    """Sizes that allow the similarity."""
    return 100 * F.least("n_a", "n_b") >= PERCENT * F.greatest("n_a", "n_b")


def bucket_rows(classes: DataFrame, scratch: Scratch) -> DataFrame:
    """(key, id, n) of every class in every tensored table where it is not alone."""
    values = classes.select("id", "n", F.posexplode("groups").alias("at", "value"))
    shared = values.groupBy("at", "value").agg(F.count(F.lit(1)).alias("c")).where("c > 1").drop("c")
    own = values.join(shared, ["at", "value"], "left_semi").groupBy("id", "n").agg(F.collect_list(F.struct("at", "value")).alias("g"))
    side = lambda u: F.filter("g", lambda x: (x["at"] < SIDE) == F.lit(u))
    key = lambda x: F.transform("v", lambda y: F.xxhash64(x["at"], x["value"], y["at"], y["value"]))
    keyed = own.select("id", "n", side(True).alias("u"), side(False).alias("v")).select("id", "n", F.explode(F.flatten(F.transform("u", key))).alias("key"))
    keyed = scratch.land(keyed, "keyed")
    full = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("c")).where("c > 1").drop("c")
    rows = scratch.land(keyed.join(full, "key", "left_semi"), "buckets")
    scratch.drop("keyed")
    return rows


def near_components(docs: DataFrame) -> DataFrame:
    """(doc_id, text_hash, n, component), a row for each row of docs: the hash of its text, the size of its
    shingle set and the smallest id that it reaches over links.

    Null and empty texts, and those without words, have an empty set and are linked with nothing, as are
    rows without an id; equal sets are linked; rows that repeat each appear, and rows that share an id but
    not the text are linked each by its own text. An empty table gives an empty one; other columns of docs,
    whatever their names, play no part."""
    scratch = Scratch(docs.sparkSession)
    sketched = scratch.land(sketches(docs), "sketches")
    classes, repeated = _classes(sketched, scratch)
    rows = bucket_rows(classes, scratch)
    texts = scratch.land(_texts(docs, scratch.land(rows.select("id").distinct(), "live"), classes if repeated else None), "texts")

    label = links = tested = None
    last, k = False, 0
    while not last:
        placed = rows.withColumn("component", F.col("id"))
        if k:
            placed = rows.join(label.withColumnRenamed("node", "id"), "id", "left").withColumn("component", F.coalesce("component", "id"))
            mixed_keys = placed.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
            placed = scratch.land(placed.join(mixed_keys, "key", "left_semi"), f"open-{k}")
            if not placed.limit(1).count():
                break
            # a round that finds little, or nothing at all, is the last with heads
            last = k == MAX_HEADS or n_new <= FRUITFUL * n_pairs
        pairs = prefix_pairs(placed, texts, scratch) if last else head_pairs(placed, k)
        if tested is not None:
            pairs = pairs.join(tested, ["a", "b"], "left_anti")
        pairs = scratch.land(pairs, f"pairs-{k}")
        new = scratch.land(verified(pairs, texts), f"links-{k}")
        n_pairs, n_new = pairs.count(), new.count()
        tested = pairs if tested is None else tested.unionByName(pairs)
        links = new if links is None else links.unionByName(new)
        if n_new or label is None:
            label = scratch.land(components(links, scratch, f"cc-{k}"), f"label-{k}")
        if k:
            scratch.drop(f"open-{k}")
        k += 1
    scratch.drop("texts")
    scratch.drop("buckets")
    labelled = classes.select("set_id", "id", "first_id").join(label.withColumnRenamed("node", "id"), "id", "left").withColumn("component", F.coalesce("component", "id"))
    if repeated:  # a component's node stands for the id that it was numbered by
        named = classes.select(F.col("id").alias("component"), F.col("first_id").alias("_first"))
        labelled = labelled.join(named, "component").withColumn("component", F.col("_first"))
    out = sketched.join(labelled.select("set_id", "component"), "set_id", "left")
    return out.select("doc_id", "text_hash", "n", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component"))


def _classes(sketched: DataFrame, scratch: Scratch) -> tuple[DataFrame, bool]:
    """(set_id, id, first_id, text_hash, n, groups) of every distinct set, and whether ids repeat. `id` is
    the smallest document id; where an id has several rows, the classes are numbered in that order."""
    with_id = sketched.where("n > 0 and doc_id is not null")
    repeated = with_id.groupBy("doc_id").count().where("count > 1").limit(1).count() > 0
    own = (F.first("n").alias("n"), F.first("groups").alias("groups"))
    if repeated:
        classes = with_id.groupBy("set_id").agg(F.min(F.struct("doc_id", "text_hash")).alias("o"), *own).select("set_id", F.col("o.doc_id").alias("first_id"), "o.text_hash", "n", "groups")
        classes = classes.orderBy("first_id", "set_id").withColumn("id", F.monotonically_increasing_id())
    else:
        classes = with_id.groupBy("set_id").agg(F.min("doc_id").alias("first_id"), *own).withColumns({"id": F.col("first_id"), "text_hash": F.lit(None).cast("long")})
    return scratch.land(classes.select("set_id", "id", "first_id", "text_hash", "n", "groups"), "classes"), repeated


def _texts(docs: DataFrame, live: DataFrame, classes: DataFrame | None) -> DataFrame:
    """(id, text) of the live classes; `classes` tells their documents where ids repeat."""
    few = live.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    hinted = lambda df: F.broadcast(df) if few else df.hint("merge")
    text = F.col("text").cast("string").alias("text")
    if classes is None:
        return docs.select(F.col("doc_id").cast("long").alias("id"), text).join(hinted(live), "id", "left_semi")
    wanted = classes.join(live, "id", "left_semi").select("id", F.col("first_id").alias("doc_id"), "text_hash")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_hash("text"), text)
    return rows.join(hinted(wanted), ["doc_id", "text_hash"]).select("id", "text").dropDuplicates(["id"])


def head_pairs(placed: DataFrame, k: int) -> DataFrame:
    """Each member of a bucket with the bucket's head of round k, where they aren't yet connected."""
    order = F.col("id") if k == 0 else F.xxhash64(F.lit(k), "id")
    head = placed.groupBy("key").agg(F.min(F.struct(order.alias("o"), F.col("id").alias("a"), F.col("n").alias("n_a"), F.col("component").alias("component_a"))).alias("h")).select("key", "h.a", "h.n_a", "h.component_a")
    met = placed.select("key", F.col("id").alias("b"), F.col("n").alias("n_b"), "component").join(head, "key").where((F.col("a") != F.col("b")) & (F.col("component") != F.col("component_a")) & _possible())
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def prefix_pairs(placed: DataFrame, texts: DataFrame, scratch: Scratch) -> DataFrame:
    """Every pair of different components among the open buckets' members that can be linked, by prefix
    filtering over their shingles, rarest first. A set of n shingles has to share one of its first
    n - ceil(0.75 n) + 1 in that order; the first shared one's positions bound the overlap."""
    members = placed.groupBy("id").agg(F.min("component").alias("component"))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = [shingle_set(t) for t in utf8(batch.column(1))]
        sizes = np.array([len(x) for x in sets])
        flat = np.concatenate(sets).view(np.int64)
        ids, own = np.asarray(batch.column(0)), np.asarray(batch.column(2))
        return pa.RecordBatch.from_arrays([pa.array(np.repeat(x, sizes)) for x in (ids, own, sizes)] + [pa.array(flat)], ["id", "component", "n", "s"])

    tokens = scratch.land(arrow_pass(texts.join(members, "id").select("id", "text", "component"), run, "id long, component long, n long, s long"), "tokens")
    common = tokens.groupBy("s").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    known = tokens.join(common, "s")
    own = Window.partitionBy("id")
    at = F.col("n") - F.count(F.lit(1)).over(own) + F.row_number().over(own.orderBy("c", "s"))
    prefix = scratch.land(known.withColumn("at", at).where(100 * F.col("at") <= (100 - PERCENT) * F.col("n") + 100).select("s", "id", "component", "n", "at"), "prefix")
    scratch.drop("tokens")
    # a shingle that many prefixes hold is cut in parts: one side is dealt to them, the other copied
    hot = scratch.land(prefix.groupBy("s").agg(F.ceil(F.count(F.lit(1)) / TOGETHER).cast("int").alias("parts")).where("parts > 1"), "hot")
    few = hot.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    held = prefix.join(F.broadcast(hot) if few else hot.hint("merge"), "s", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    named = lambda df, x: df.select("s", "part", *(F.col(c).alias(f"{c}_{x}") for c in ("id", "component", "n", "at")))
    one = named(held.withColumn("part", F.pmod(F.xxhash64("id"), "parts").cast("int")), "a")
    two = named(held.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))), "b")
    most = 1 + F.least(F.col("n_a") - F.col("at_a"), F.col("n_b") - F.col("at_b"))
    enough = (100 + PERCENT) * most >= PERCENT * (F.col("n_a") + F.col("n_b"))
    met = one.join(two, (one["s"] == two["s"]) & (one["part"] == two["part"]) & (F.col("id_a") < F.col("id_b")) & (F.col("component_a") != F.col("component_b")) & _possible() & enough)
    return met.select(F.col("id_a").alias("a"), F.col("id_b").alias("b")).distinct()


def near_dedup(docs: DataFrame) -> DataFrame:
    """docs with one document of each component, the one with the smallest id, in their own columns. Rows
    without an id or without words stay, as do rows that repeat the one that stays. An empty table gives
    an empty one."""
    found = Scratch(docs.sparkSession).land(near_components(docs).where("doc_id <> component").select("doc_id", "text_hash"), "near")
    return without_rows(docs, found, text_hash("text"))
