"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Every source is cut into blocks of documents by a keyed hash; a keyed permutation orders the blocks. A
source's target fixes its quota: whole passes over the source, then the first blocks of the permutation,
then, inside one block, documents in keyed order until the target is met. The tree divides the vector of
block quotas among the output shards: a node halves its shards and draws how many blocks of each source
go left, a multivariate hypergeometric draw, so quotas add up exactly at every level. A shard gets a run
of the permuted blocks, disjoint from every other shard's, and shuffles its own rows locally.

Plan: texts are read once for their sizes (native expressions); what follows works on (document, source,
size) rows. A hot source has up to MAX_BLOCKS blocks, so no window holds more than a block or a source's
list of blocks. Only the catalogue of sources (a row for each source) reaches the driver. The number of
shards follows the corpus; a shard is a run of rows in keyed order, which large shards hold in slices of
bounded size, so no task sorts more than a slice or two.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, free_name

MAX_COPIES = 3
#: Words a block aims at, and blocks a source may have; larger sources get larger blocks.
BLOCK_WORDS, MAX_BLOCKS = 20_000, 4096
#: Words that a shard, or a slice of one, aims at, and the least and the most shards.
SHARD_WORDS, SHARDS = 20_000_000, (16, 4096)
SEED = 20_240_229


def waterfill(sizes: np.ndarray, weights: np.ndarray, cap: float = MAX_COPIES) -> np.ndarray:
    """Targets in proportion to the weights that share sum(sizes); none is above cap times its size, and
    what a capped source can't take is shared again among the others by weight."""
    targets, total = np.zeros(len(sizes)), float(sizes.sum())
    limit, free = cap * sizes.astype(float), np.ones(len(sizes), bool)
    while free.any():
        left = total - limit[~free].sum()
        targets[free] = left * weights[free] / weights[free].sum()
        over = free & (targets > limit)
        if not over.any():
            break
        targets[over], free = limit[over], free & ~over
    return targets


def split_quotas(quotas: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """quotas (a count of blocks for each source) divided among the shards: an array shards x sources
    whose columns add up to the quotas. Shard totals differ by one block at most."""
    out = np.zeros((shards, len(quotas)), np.int64)

    def split(node: int, lo: int, hi: int, held: np.ndarray) -> None:
        if hi - lo == 1:
            out[lo] = held
            return
        mid, total = (lo + hi) // 2, int(held.sum())
        left = total * (mid - lo) // (hi - lo)
        draw = np.random.Generator(np.random.Philox(key=[seed, node])).multivariate_hypergeometric(held, left, method="marginals") if total else held
        split(2 * node, lo, mid, draw)
        split(2 * node + 1, mid, hi, held - draw)

    if shards:
        split(1, 0, shards, np.asarray(quotas, np.int64))
    return out


def shards_for(words: int) -> int:
    """How many shards a corpus of so many words is mixed into."""
    return min(SHARDS[1], max(SHARDS[0], -(-words // SHARD_WORDS)))


def _keyed(seed: int, *columns) -> F.Column:
    return F.xxhash64(F.lit(seed), *columns)


def document_sizes(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return docs.select(F.col("doc_id"), F.col("source").cast("string").alias("source"), F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long").alias("size"))


def mixing_plan(docs: DataFrame, weights=lambda rank: rank % 3 + 1, shards: int | None = None, block_words: int = BLOCK_WORDS, max_blocks: int = MAX_BLOCKS, seed: int = SEED, cap: int = MAX_COPIES) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies, shards): how often each document is taken and
    the shard of each copy.

    Sources rank by code point, null last; `weights` maps a rank to a weight. Empty and null texts have
    size 0 and are taken as often as their block; a source of size 0 has target 0. Repeated rows share
    their hash and so their block. The same input and seed give the same plan; an empty table gives an
    empty one; other columns of docs, whatever their names, play no part."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession)
    sized = scratch.land(document_sizes(docs), "sizes")
    rows = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")).collect()
    rows.sort(key=lambda r: (r[0] is None, (r[0] or "").encode("utf-32-be")))
    sizes = np.array([r[1] for r in rows], float)
    shards = shards or shards_for(int(sizes.sum()))
    targets = waterfill(sizes, np.array([weights(k) for k in range(len(rows))], float), cap) if rows else sizes
    blocks = [int(min(max_blocks, max(1, round(s / block_words)))) for s in sizes]
    whole = [min(cap, int(t // s)) if s else 0 for t, s in zip(targets, sizes, strict=True)]
    catalogue = [(r[0], int(r[1]), float(t), b, w, int(round(t - w * s))) for r, t, s, b, w in zip(rows, targets, sizes, blocks, whole, strict=True)]
    sources = spark.createDataFrame(catalogue, "source string, source_size long, target double, blocks int, whole int, rest long")

    placed = sized.alias("d").join(F.broadcast(sources).alias("s"), F.col("d.source").eqNullSafe(F.col("s.source"))).select("doc_id", "d.source", "size", "source_size", "target", "whole", "rest", F.pmod(_keyed(seed, "doc_id"), "blocks").cast("int").alias("block"))
    by_source = Window.partitionBy("source").orderBy("key", "block")
    listed = (
        placed.groupBy("source", "block", "rest").agg(F.sum("size").alias("words"))
        .withColumn("key", _keyed(seed + 1, "source", "block"))
        .withColumn("upto", F.sum("words").over(by_source.rowsBetween(Window.unboundedPreceding, 0)))
        .withColumn("place", F.row_number().over(by_source) - 1)
        .select("source", "block", "place", (F.col("rest") - F.col("upto") + F.col("words")).alias("room"), (F.col("upto") <= F.col("rest")).alias("full"))
    )
    listed = scratch.land(listed, "blocks")
    # Full extra blocks come first in the permutation, so they are the places below their count.
    extra = {r[0]: r[1] for r in listed.groupBy("source").agg(F.count_if((F.col("full")) | (F.col("room") > 0)).alias("n")).collect()}
    quotas = np.array([b * w + extra.get(r[0], 0) for r, b, w in zip(rows, blocks, whole, strict=True)], np.int64)
    ends = np.cumsum(split_quotas(quotas, shards, seed), axis=0)  # shard k has a source's places up to ends[k]
    dealt = spark.createDataFrame([(r[0], b, [int(x) for x in ends[:, k]]) for k, (r, b) in enumerate(zip(rows, blocks, strict=True))], "source string, n_blocks int, ends array<long>")
    blocks_of = listed.alias("b").join(F.broadcast(dealt).alias("e"), F.col("b.source").eqNullSafe(F.col("e.source"))).select(F.col("b.source").alias("b_source"), F.col("block").alias("b_block"), "place", "room", "full", "n_blocks", "ends")
    both = placed.join(blocks_of, F.col("source").eqNullSafe(F.col("b_source")) & (F.col("block") == F.col("b_block")))
    # In the block that the target ends in, documents in keyed order as far as their middle is inside it.
    inside = Window.partitionBy("source", "block").orderBy(_keyed(seed + 2, "doc_id"), "doc_id")
    before = F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, -1))
    part = ~F.col("full") & (F.col("room") > 0) & (F.coalesce(before, F.lit(0)) + F.col("size") / 2 <= F.col("room"))
    copies = F.least(F.lit(cap), F.col("whole") + (F.col("full") | part).cast("int"))
    passes = F.when(F.col("copies") > 0, F.sequence(F.lit(0), F.col("copies") - 1)).otherwise(F.array().cast("array<int>"))
    shard = lambda k: F.size(F.filter("ends", lambda e: e <= F.col("place") + k * F.col("n_blocks")))
    return both.withColumn("copies", copies).select("doc_id", "source", "size", "source_size", "target", "copies", F.transform(passes, shard).alias("shards"))


def order_key(seed: int) -> F.Column:
    """What a shard's rows are ordered by."""
    return _keyed(seed + 3, "doc_id", "copy")


def mixed(docs: DataFrame, plan: DataFrame, seed: int = SEED, shard_words: int = SHARD_WORDS) -> DataFrame:
    """The mix itself: a row for each copy, with columns shard and copy (replaced where docs has them) and the
    documents' own. Each shard's rows are in the order of a keyed hash; a shard of more than `shard_words`
    words lies in several tasks, each with ranges of that order. Where an id repeats, the most copies that
    one of its rows has hold for each of them; rows without an id are taken like those of any other id. An
    empty table gives an empty one."""
    words = plan.agg(F.sum(F.col("size") * F.col("copies")), F.max(F.array_max("shards"))).first()
    slices = max(1, -(-(words[0] or 0) // (shard_words * ((words[1] or 0) + 1))))
    plan = plan.groupBy("doc_id").agg(F.max(F.struct("copies", "shards"))["shards"].alias("shards"))
    docs = docs.drop("copy", "shard")
    name = free_name(docs)
    copies = plan.select(F.col("doc_id").alias(name), F.posexplode("shards").alias("copy", "shard"))
    out = docs.join(copies, F.col("doc_id").eqNullSafe(F.col(name))).drop(name)
    key = order_key(seed)
    piece = F.floor((F.shiftright(key, 32) + F.lit(1 << 31)) * F.lit(slices) / F.lit(1 << 32))  # grows with the key
    return out.repartition("shard", piece).sortWithinPartitions("shard", key)
