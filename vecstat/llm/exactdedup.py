"""Exact deduplication through a cuckoo-filter index of live text digests.

The index of a shard is a cuckoo filter (16-bit fingerprints, four to a bucket) beside a store of the
full digests, bucketed as the filter is. A miss in the filter proves a digest new; a hit is checked
against the digests of that bucket; a failed insertion (overflow) doubles the filter and refills it from
the stored keys. Digests can be deleted again, which removes their fingerprint.

Plan: texts become digests where they are read; each input task combines its own copies through an index,
so a text that a third of all rows share leaves one row a task; digests are shuffled (no texts), and each
shard takes its own in the order of their first two bytes, in any order beyond: the index finds the copies,
and is flushed where those bytes change, so memory stays bounded. A last join on the digest, which adaptive
execution can split, brings the result to each row.

A standing index is a table of groups beside one of live rows. update_index() inserts and deletes rows:
deletions take rows off a digest, whose fingerprint goes with the last one; where the row that was kept is
deleted, the next smallest id is looked up among the live rows.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, free_name, without_rows

SLOTS, MAX_KICKS = 4, 200
#: Live digests that one index holds before what the order has passed is flushed, and the bytes of a
#: digest that the order goes by.
FLUSH, PREFIX = 100_000, 2


class CuckooFilter:
    """Partial-key cuckoo hashing over digests (bytes, at least 12, uniformly spread)."""

    def __init__(self, buckets: int = 1024):
        self.mask = buckets - 1
        assert buckets & self.mask == 0, "the number of buckets is a power of two"
        self.slots = array("H", bytes(2 * SLOTS * buckets))
        self.used, self.spin = 0, 1

    def _places(self, key: bytes) -> tuple[int, int, int]:
        fp = int.from_bytes(key[:2], "big") or 1
        one = int.from_bytes(key[2:10], "big") & self.mask
        return fp, one, self._other(one, fp)

    def _other(self, bucket: int, fp: int) -> int:
        return (bucket ^ (fp * 0x5BD1E995 >> 3)) & self.mask

    def bucket(self, key: bytes) -> int:
        return int.from_bytes(key[2:10], "big") & self.mask

    def contains(self, key: bytes) -> bool:
        fp, one, two = self._places(key)
        s = self.slots
        return fp in s[one * SLOTS : one * SLOTS + SLOTS] or fp in s[two * SLOTS : two * SLOTS + SLOTS]

    def _put(self, bucket: int, fp: int) -> bool:
        for k in range(bucket * SLOTS, bucket * SLOTS + SLOTS):
            if not self.slots[k]:
                self.slots[k] = fp
                self.used += 1
                return True
        return False

    def insert(self, key: bytes) -> bool:
        """False on overflow; then a fingerprint is homeless and the filter has to be rebuilt."""
        fp, one, two = self._places(key)
        if self._put(one, fp) or self._put(two, fp):
            return True
        at = one
        for _ in range(MAX_KICKS):
            self.spin = (self.spin * 1103515245 + 12345) & 0x7FFFFFFF
            k = at * SLOTS + (self.spin >> 16) % SLOTS
            fp, self.slots[k] = self.slots[k], fp
            at = self._other(at, fp)
            if self._put(at, fp):
                return True
        return False

    def delete(self, key: bytes) -> bool:
        fp, one, two = self._places(key)
        for bucket in (one, two):
            for k in range(bucket * SLOTS, bucket * SLOTS + SLOTS):
                if self.slots[k] == fp:
                    self.slots[k] = 0
                    self.used -= 1
                    return True
        return False


class DigestIndex:
    """Live digests with the smallest document id, the number of rows and of rows with that id."""

    def __init__(self, buckets: int = 1024):
        self.filter = CuckooFilter(buckets)
        self.store: dict[int, dict[bytes, list]] = {}
        self.false_hits = self.resizes = self.size = 0

    def find(self, key: bytes) -> list | None:
        if not self.filter.contains(key):
            return None
        entry = self.store.get(self.filter.bucket(key), {}).get(key)
        self.false_hits += entry is None
        return entry

    def add(self, key: bytes, doc_id: int | None, rows: int = 1, ties: int = 1) -> None:
        if (entry := self.find(key)) is None:
            self.store.setdefault(self.filter.bucket(key), {})[key] = [doc_id, rows, ties]
            self.size += 1
            if self.size > 0.9 * SLOTS * (self.filter.mask + 1) or not self.filter.insert(key):
                self._resize()
            return
        entry[1] += rows
        if doc_id == entry[0]:
            entry[2] += ties
        elif entry[0] is None or (doc_id is not None and doc_id < entry[0]):
            entry[0], entry[2] = doc_id, ties

    def remove(self, key: bytes, doc_id: int | None, rows: int, ties: int) -> bool:
        """Takes rows off a live digest, `ties` of them with the smallest id doc_id; with the last row the
        digest and its fingerprint go. A digest whose kept id has no row any more has 0 ties."""
        if (entry := self.find(key)) is None:
            return False
        entry[1] -= rows
        if doc_id == entry[0]:
            entry[2] -= ties
        if entry[1] <= 0:
            self.store[self.filter.bucket(key)].pop(key)
            self.filter.delete(key)
            self.size -= 1
        return True

    def _resize(self) -> None:
        keys = dict(self.items())
        buckets = 2 * (self.filter.mask + 1)
        while True:
            self.resizes += 1
            self.filter = CuckooFilter(buckets)
            if all(self.filter.insert(k) for k in keys):
                break
            buckets *= 2
        self.store = {}
        for k, entry in keys.items():
            self.store.setdefault(self.filter.bucket(k), {})[k] = entry

    def items(self) -> Iterator[tuple[bytes, list]]:
        for bucket in self.store.values():
            yield from bucket.items()


STATE = "digest binary, keep_id long, members long, ties long"


def _rows(index: DigestIndex) -> pa.RecordBatch:
    items = list(index.items())
    return pa.RecordBatch.from_arrays(
        [pa.array([k for k, _ in items], pa.binary()), *(pa.array([e[i] for _, e in items], pa.int64()) for i in range(3))],
        ["digest", "keep_id", "members", "ties"],
    )


def _combine(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of STATE, and whether they are deletions, through an index. Rows of a digest that follow one
    another are one pass through it only where no other prefix lies between; flushes fall between prefixes
    where the rows are in that order."""
    index, last = DigestIndex(), None
    for batch in batches:
        for key, doc_id, rows, ties, gone in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if index.size >= FLUSH and key[:PREFIX] != last:
                yield _rows(index)
                index = DigestIndex()
            (index.remove if gone else index.add)(key, doc_id, rows, ties)
            last = key[:PREFIX]
    yield _rows(index)


def _by_shard(states: DataFrame) -> DataFrame:
    """Rows of STATE and `gone`, combined by digest; deletions after all else of their prefix."""
    shards = int(states.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = states.repartition(shards, "digest").sortWithinPartitions(F.substring("digest", 1, PREFIX), "gone")
    return dealt.select("digest", "keep_id", "members", "ties", "gone").mapInArrow(_combine, STATE)


def normalised(text: Column) -> Column:
    """Each run of ASCII white space as one space; null as empty."""
    return F.regexp_replace(F.coalesce(text.cast("string"), F.lit("")), r"[\x20\x09-\x0D]+", " ")


def digested(docs: DataFrame) -> DataFrame:
    """(doc_id, digest) of every row."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(normalised(F.col("text")), 256)).alias("digest"))


def digest_groups(digests: DataFrame) -> DataFrame:
    """(digest, keep_id, members, ties) of rows (digest, doc_id), or (digest, doc_id, n) for n such rows."""
    n = F.col("n") if "n" in digests.columns else F.lit(1).cast("long")
    one = digests.select("digest", F.col("doc_id").alias("keep_id"), n.alias("members"), n.alias("ties"), F.lit(False).alias("gone"))
    return _by_shard(one.mapInArrow(_combine, STATE).withColumn("gone", F.lit(False)))


def exact_groups(docs: DataFrame) -> DataFrame:
    """(doc_id, digest, keep_id, members, ties), a row for each row of docs.

    The smallest id of equal texts stays; a null id counts as larger than any, and is kept only where no
    copy has an id. Null and empty texts are one group. Rows that repeat with their id all show kept;
    exact_dedup() leaves one of them. An empty table gives an empty one; other columns of docs, whatever
    their names, play no part."""
    digests = digested(docs)
    groups = Scratch(docs.sparkSession).land(digest_groups(digests), "groups")
    return digests.join(groups, "digest")


def exact_dedup(docs: DataFrame) -> DataFrame:
    """docs without later copies, in their own columns: of equal texts the row with the smallest id stays,
    one of them where that row repeats. An empty table gives an empty one."""
    groups = Scratch(docs.sparkSession).land(exact_groups(docs), "exact")
    digest = F.unhex(F.sha2(normalised(F.col("text")), 256))
    kept = without_rows(docs, groups.where("not doc_id <=> keep_id").select("doc_id", "digest"), digest)
    if groups.where("ties > 1 and doc_id <=> keep_id").limit(1).count():
        name = free_name(kept)
        return kept.withColumn(name, digest).dropDuplicates(["doc_id", name]).drop(name)
    return kept


def live_rows(digests: DataFrame) -> DataFrame:
    """(digest, doc_id, n) of rows (digest, doc_id): what update_index() needs to know of what is live."""
    return digests.groupBy("digest", "doc_id").agg(F.count(F.lit(1)).alias("n"))


def update_index(index: DataFrame, rows: DataFrame, inserted: DataFrame, deleted: DataFrame) -> tuple[DataFrame, DataFrame]:
    """An index (digest_groups()) and its live rows (live_rows()) after insertions and then deletions, both
    rows (digest, doc_id). A deletion of a row that is not live changes nothing; of rows that repeat it takes
    one. Null ids are ids of their own that any other precedes. Empty tables change nothing."""
    scratch = Scratch(index.sparkSession)
    count = lambda df, name: live_rows(df).withColumnRenamed("n", name)
    every = rows.withColumnRenamed("n", "old").unionByName(count(inserted, "new"), allowMissingColumns=True).unionByName(count(deleted, "off"), allowMissingColumns=True)
    total = lambda c: F.coalesce(F.sum(c), F.lit(0))
    change = scratch.land(every.groupBy("digest", "doc_id").agg(total("old").alias("old"), total("new").alias("new"), F.least(total("off"), total("old") + total("new")).alias("off")), "change")
    live = change.select("digest", "doc_id", (F.col("old") + F.col("new") - F.col("off")).alias("n")).where("n > 0")
    part = lambda name: digest_groups(change.where(F.col(name) > 0).select("digest", "doc_id", F.col(name).alias("n")))
    states = index.withColumn("gone", F.lit(False)).unionByName(part("new").withColumn("gone", F.lit(False))).unionByName(part("off").withColumn("gone", F.lit(True)))
    found = scratch.land(_by_shard(states), "index")
    # where the kept row went, the next smallest id of what is live
    stale = found.where("ties <= 0").select("digest")
    again = digest_groups(live.join(stale, "digest", "left_semi"))
    return found.where("ties > 0").unionByName(again), scratch.land(live, "rows")
