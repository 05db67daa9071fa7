"""Repeated passages by sorted suffixes: bytes covered by a LENGTH-byte string that also starts earlier.

A suffix at every byte would multiply the data by LENGTH. Instead each window of LENGTH bytes is filed
under its anchor, the leftmost of its GRAM-byte strings with the least 64-bit hash. The anchor depends on
the window's bytes alone, so equal windows have equal anchors at equal distances, and a run of neighbouring
windows with one anchor (a segment) travels as one suffix with its left context. About one byte in 43
starts such a suffix.

1. Anchor hashes are exchanged in packed sorted blocks; anchors that occur once in the corpus go. A task
   sends a hash that it holds several times once.
2. The documents that hold repeated anchors give their segments: the suffix from the anchor on, then the
   reversed left context. A task folds equal segments (later ones are covered), sorts the rest and sends
   front-coded runs, bucketed by anchor.
3. A bucket's runs are merged by a loser tree that compares no known prefix again. Equal neighbours fold;
   within a group that shares an anchor, windows that hash alike are compared byte by byte and all but
   the earliest are covered.
4. Covered spans come back to their document, which is cut and digested. Texts are exchanged once: this
   join reads the exchange of step 2 again.

An anchor that very many documents share would fill one bucket with segments that differ in what stands
around the shared passage. The most frequent anchors' segments are therefore cut into single windows,
which are bucketed by their own bytes: those of the passage fold, the others spread.

A document is known by its id and, where an id has several rows, by the hash of its text beside it
(`variant`, else 0). The number of buckets follows from the bytes of text, so a bucket, which one worker
merges, stays the same size at any scale.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, Scratch, arrow_pass, utf8
from .runs import Run, merge, pack

LENGTH, GRAM = 100, 16
REACH = LENGTH - GRAM + 1  # places an anchor may have in a window
#: Bytes of text hashed at a time, bytes of segments a task holds before it sends a run, and windows
#: compared at a time.
PIECE, RUN_BYTES, TOGETHER = 1 << 21, 48 << 20, 1 << 20
#: Bytes of text for each bucket, and pairs of windows whose bytes are gathered at a time.
BUCKET_BYTES, VERIFIED = 32 << 20, 1 << 16
ANCHORS = 1 << 20  # anchors of a block
PLACE = np.int32  # a place in a document: Spark's strings stay under 2 GB
BUCKETS_EACH = 8  # buckets of a task
#: Occurrences from which an anchor counts as frequent, and how many such anchors are told to every task.
FREQUENT, MOST_FREQUENT = 20_000, 100_000

_C1, _C2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def _ahead(x: np.ndarray, n: int) -> np.ndarray:
    """x shifted to the left by n, with zeros behind."""
    out = np.zeros_like(x)
    if n < len(x):
        out[: len(x) - n] = x[n:]
    return out


def _eights(data: np.ndarray) -> np.ndarray:
    """The 8 bytes from each place on as a number."""
    h = data.astype(np.uint64)
    for n in (1, 2, 4):
        h |= _ahead(h, n) << np.uint64(8 * n)
    return h


def gram_hashes(data: np.ndarray) -> np.ndarray:
    h = _eights(data)
    return _mix(h * _C1 + _mix(_ahead(h, 8) * _C2))


def window_hashes(data: np.ndarray) -> np.ndarray:
    """Hashes of the LENGTH bytes from each place on."""
    h, n = _eights(data), 8
    while 2 * n <= LENGTH:
        h = _mix(h * _C1 + _mix(_ahead(h, n) * _C2))
        n *= 2
    return _mix(h * _C1 + _mix(_ahead(h, LENGTH - n) * _C2))


def _sliding_least(x: np.ndarray) -> np.ndarray:
    """The least of the REACH values from each place on."""
    n = 1
    while (step := min(n, REACH - n, len(x) - 1)) > 0:
        x = np.minimum(x[:-step], x[step:])
        n += step
    return x


def _leftmost_least(hashes: np.ndarray) -> np.ndarray:
    """For each place the leftmost place of the least hash among the REACH from there on."""
    # the place rides in the low bits; where that lost the least hash, it is looked up
    low = np.uint64((1 << max(1, len(hashes).bit_length())) - 1)
    place = (_sliding_least((hashes & ~low) | np.arange(len(hashes), dtype=np.uint64)) & low).astype(np.int64)
    for p in np.flatnonzero(hashes[place] != _sliding_least(hashes)).tolist():
        place[p] = p + int(np.argmin(hashes[p : p + REACH]))
    return place


def segments(texts: list[bytes]) -> Iterator[tuple[bytes, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, int, np.ndarray]]:
    """For pieces of the list (data, doc, first, last, anchor, hash, base, starts): for each segment the
    document's index in the list, the places of its first and last window and of its anchor in data, and
    the anchor's hash; `starts` are where the piece's documents begin, `base` is the first one's index."""
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j]) <= PIECE):
            size += len(texts[j])
            j += 1
        piece = texts[i:j]
        lengths = np.array([len(t) for t in piece])
        starts = np.concatenate(([0], np.cumsum(lengths)[:-1]))
        data = b"".join(piece)
        windows = np.maximum(0, lengths - LENGTH + 1)
        if windows.sum():
            full = gram_hashes(np.frombuffer(data, np.uint8))
            least = _leftmost_least(full)
            where = np.repeat(starts - np.concatenate(([0], np.cumsum(windows)[:-1])), windows) + np.arange(windows.sum())
            anchor = least[where]
            doc = np.repeat(np.arange(len(piece)), windows)
            new = np.flatnonzero(np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (doc[1:] != doc[:-1]))))
            end = np.concatenate((new[1:], [len(anchor)])) - 1
            yield data, doc[new] + i, where[new], where[end], anchor[new], full[anchor[new]], i, starts
        i = j


# --- 1: anchors that occur more than once -------------------------------------------------------------


def _anchor_blocks(buckets: int):
    """Batches (doc_id, variant, text) to rows: a packed block of a bucket, or places of a document known
    to repeat."""

    def flush(hashes, docs, variants, places):
        press = zstandard.ZstdCompressor(level=1)
        h, d, v, p = np.concatenate(hashes), np.concatenate(docs), np.concatenate(variants), np.concatenate(places)
        order = np.argsort(h, kind="stable")
        h, d, v, p = h[order], d[order], v[order], p[order]
        first = np.concatenate(([True], h[1:] != h[:-1]))
        count = np.diff(np.concatenate((np.flatnonzero(first), [len(h)])))
        several = np.repeat(count > 1, count)
        yield from _by_document(d[several], v[several], p[several])
        h, d, v, p = h[first], d[first], v[first], np.where(count > 1, -count, p[first])
        bucket = (h % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        edges = np.flatnonzero(np.concatenate(([True], np.diff(bucket[order]) != 0, [True])))
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            o = order[lo:hi]
            yield int(bucket[o[0]]), None, None, press.compress(h[o].tobytes() + d[o].tobytes() + v[o].tobytes() + p[o].astype(PLACE).tobytes())

    def run(batches):
        held: tuple[list, ...] = ([], [], [], [])
        n = 0
        for batch in batches:
            ids, variants = (np.array(batch.column(i).to_pylist(), np.int64) for i in (0, 1))
            for _, doc, _, _, anchor, hashes, base, starts in segments(utf8(batch.column(2))):
                for one, more in zip(held, (hashes, ids[doc], variants[doc], anchor - starts[doc - base]), strict=True):
                    one.append(more)
                n += len(doc)
                if n >= ANCHORS:
                    yield _batch(flush(*held))
                    held, n = ([], [], [], []), 0
        if n:
            yield _batch(flush(*held))

    return run


BLOCK = "bucket long, doc_id long, variant long, blob binary"
BLOCK_ARROW = pa.schema([("bucket", pa.int64()), ("doc_id", pa.int64()), ("variant", pa.int64()), ("blob", pa.binary())])
FREQUENT_ROW = -1  # in place of a bucket: a frequent anchor's hash, with its count in place of the document


def _batch(rows) -> pa.RecordBatch:
    rows = list(rows)
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(BLOCK_ARROW)], schema=BLOCK_ARROW)


def _by_document(docs: np.ndarray, variants: np.ndarray, places: np.ndarray):
    """Rows without a bucket: the places of a document, packed."""
    order = np.lexsort((places, variants, docs))
    docs, variants, places = docs[order], variants[order], places[order].astype(PLACE)
    edges = np.flatnonzero(np.concatenate(([True], (docs[1:] != docs[:-1]) | (variants[1:] != variants[:-1]), [True]))) if len(docs) else []
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        yield None, int(docs[lo]), int(variants[lo]), places[lo:hi].tobytes()


def _repeated(batches):
    """The blocks of whole buckets to the places of anchors with another occurrence."""

    def finish(blobs):
        raw = [zstandard.ZstdDecompressor().decompress(b) for b in blobs]
        n = [len(x) // 28 for x in raw]  # 8 bytes of hash, 8 of document, 8 of variant, 4 of place
        h, d, v, p = (np.concatenate([np.frombuffer(x, kind, k, at * k) for x, k in zip(raw, n, strict=True)]) for kind, at in ((np.uint64, 0), (np.int64, 8), (np.int64, 16), (PLACE, 24)))
        p = p.astype(np.int64)
        each, inverse, count = np.unique(h, return_inverse=True, return_counts=True)
        # a negative place counts places that were sent already; it makes the others repeat
        more = (count[inverse] > 1) & (p >= 0)
        total = np.bincount(inverse, np.where(p < 0, -p, 1)).astype(np.int64)
        frequent = [(FREQUENT_ROW, int(total[k]), None, each[k].tobytes()) for k in np.flatnonzero(total >= FREQUENT)]
        return _batch([*_by_document(d[more], v[more], p[more]), *frequent])

    yield from _whole_buckets(batches, finish)


def _whole_buckets(batches, finish):
    """Rows in order of bucket: `finish` gets the blobs of one bucket; rows without a bucket pass."""
    bucket, blobs = None, []
    for batch in batches:
        passing = batch.filter(pc.is_null(batch.column(0)))
        if passing.num_rows:
            yield passing
        batch = batch.filter(pc.is_valid(batch.column(0)))
        for b, blob in zip(batch.column(0).to_pylist(), batch.column(3).to_pylist(), strict=True):
            if b != bucket and blobs:
                yield finish(blobs)
                blobs = []
            bucket = b
            blobs.append(blob)
    if blobs:
        yield finish(blobs)


def _dealt(rows: DataFrame, partitions: int) -> DataFrame:
    """Blocks to their bucket's partition; rows without a bucket are spread, and come first."""
    key = F.coalesce(F.col("bucket"), F.xxhash64("doc_id", "variant"))
    return rows.repartition(partitions, key).sortWithinPartitions("bucket").select("bucket", "doc_id", "variant", "blob")


# --- 2: segments as front-coded sorted runs -----------------------------------------------------------

#: A document (id, variant) and a start in it; in this order the earlier one stays.
Place = tuple[tuple[int, int], int]


def _fold(own: dict[bytes, Place], key: bytes, place: Place, spans) -> bool:
    """Keeps the earliest place of a key; another one is covered. The same place again (a row that repeats)
    is no other string. True for a new key."""
    before = own.get(key)
    if before is None:
        own[key] = place
        return True
    if place == before:
        return False
    if place < before:
        own[key], place = place, before
    spans[place[0]].append((place[1], place[1] + len(key) - 1))
    return False


def _windows(key: bytes, place: Place) -> Iterator[tuple[bytes, Place]]:
    """A segment's single windows, in the form of segments."""
    right = key[-1]
    text, anchor = key[right:-1][::-1] + key[:right], len(key) - 1 - right
    for i in range(len(text) - LENGTH + 1):
        yield text[anchor : i + LENGTH] + text[i:anchor][::-1] + bytes((i + LENGTH - anchor,)), (place[0], place[1] + i)


def _segment_runs(buckets: int, frequent: np.ndarray):
    """Batches (doc_id, variant, text, blobs of places) to packed runs, and to spans that the task itself finds."""

    def flush(held, cut):
        spans = defaultdict(list)
        for key, place in cut.items():
            for window, at in _windows(key, place):
                _fold(held[xxhash.xxh3_64_intdigest(window) % buckets], window, at, spans)
        for bucket, entries in held.items():
            yield bucket, None, None, pack(sorted((k, d, s) for k, (d, s) in entries.items()))
        yield from _span_rows(spans)

    def run(batches):
        held, cut, size = defaultdict(dict), {}, 0
        for batch in batches:
            ids = list(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True))
            texts, blobs = utf8(batch.column(2)), batch.column(3).to_pylist()
            spans = defaultdict(list)
            for data, doc, first, last, anchor, hashes, base, starts in segments(texts):
                wanted = np.zeros(len(data) + 1, bool)
                for i, start in enumerate(starts):
                    for blob in blobs[base + i]:
                        wanted[start + np.frombuffer(blob, PLACE)] = True
                keep = wanted[anchor]
                columns = (doc[keep], first[keep], last[keep], anchor[keep], hashes[keep] % np.uint64(buckets), starts[doc[keep] - base], np.isin(hashes[keep], frequent))
                for i, p, q, a, b, begin, often in zip(*(c.tolist() for c in columns), strict=True):
                    key = data[a : q + LENGTH] + data[p:a][::-1] + bytes((q + LENGTH - a,))
                    if _fold(cut if often else held[b], key, (ids[i], p - begin), spans):
                        size += (len(key) + 120) * (q - p + 1 if often else 1)
                if size >= RUN_BYTES:
                    yield _batch(flush(held, cut))
                    held, cut, size = defaultdict(dict), {}, 0
            yield _spans(spans)
        yield _batch(flush(held, cut))

    return run


def _span_rows(spans: dict[tuple[int, int], list[tuple[int, int]]]):
    return ((None, *doc, np.array(s, PLACE).tobytes()) for doc, s in spans.items())


def _spans(spans: dict[tuple[int, int], list[tuple[int, int]]]) -> pa.RecordBatch:
    return _batch(_span_rows(spans))


# --- 3: the merge, and windows within a group ---------------------------------------------------------


def _merged(batches):
    yield from _whole_buckets(batches, lambda blobs: _spans(covered([Run(b) for b in blobs])))


def covered(runs: list[Run]) -> dict[tuple[int, int], list[tuple[int, int]]]:
    """The spans of the runs' documents that lie under a window which also starts earlier."""
    spans: dict[tuple[int, int], list[tuple[int, int]]] = defaultdict(list)
    group: list[list] = []
    pending: list[tuple[int, list]] = []
    n_groups = windows = 0

    def close() -> None:
        nonlocal n_groups, windows
        if len(group) > 1:
            n_groups += 1
            for e in group:
                pending.append((n_groups, e))
                windows += len(e[0]) - LENGTH
            if windows > TOGETHER:
                _compare(pending, spans)
                pending.clear()
                windows = 0

    for key, doc, start, shared in merge(runs):
        if group and shared >= min(len(key), len(group[-1][0])) and key == group[-1][0]:
            last = group[-1]
            if (doc, start) == (last[1], last[2]):
                continue
            if (doc, start) < (last[1], last[2]):
                last[1], last[2], doc, start = doc, start, last[1], last[2]
            spans[doc].append((start, start + len(key) - 1))
            continue
        if shared < GRAM and group:
            close()
            group = []
        group.append([key, doc, start])
    close()
    _compare(pending, spans)
    return spans


def _compare(pending: list[tuple[int, list]], spans: dict[int, list[tuple[int, int]]]) -> None:
    """Windows of segments in one group that equal an earlier one."""
    if not pending:
        return
    texts = []
    for _, (key, _, _) in pending:
        right = key[-1]
        texts.append(key[right:-1][::-1] + key[:right])
    lengths = np.array([len(t) for t in texts])
    counts = lengths - LENGTH + 1
    starts = np.concatenate(([0], np.cumsum(lengths)[:-1]))
    element = np.repeat(np.arange(len(texts)), counts)
    within = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    data = np.frombuffer(b"".join(texts), np.uint8)
    at = starts[element] + within  # where each window lies in data
    h = window_hashes(data)[at]
    group = np.array([g for g, _ in pending], np.uint64)
    h = _mix(h + group[element] * _C2)
    docs, variants = (np.array([e[1][i] for _, e in pending], np.int64) for i in (0, 1))
    start = np.array([e[2] for _, e in pending], np.int64)[element] + within
    docs, variants = docs[element], variants[element]
    apart = np.zeros(len(h), np.int64)  # tells strings of one hash apart
    order = np.lexsort((start, variants, docs, h))
    alike = np.flatnonzero(h[order][1:] == h[order][:-1])
    unequal = order[1:][alike[~_equal(data, at, order[:-1][alike], order[1:][alike])]]
    if len(unequal):
        strings: dict[bytes, int] = {}
        for k in np.flatnonzero(np.isin(h, h[unequal])):
            apart[k] = strings.setdefault(data[at[k] : at[k] + LENGTH].tobytes(), len(strings))
        order = np.lexsort((start, variants, docs, apart, h))
    late = np.concatenate(([False], (h[order][1:] == h[order][:-1]) & (apart[order][1:] == apart[order][:-1])))
    hit = np.sort(order[late])
    if not len(hit):
        return
    new = np.concatenate(([True], (hit[1:] != hit[:-1] + 1) | (element[hit[1:]] != element[hit[:-1]])))
    lo = np.flatnonzero(new)
    hi = np.concatenate((lo[1:], [len(hit)])) - 1
    for d, v, s, e in zip(*(x.tolist() for x in (docs[hit[lo]], variants[hit[lo]], start[hit[lo]], start[hit[hi]] + LENGTH)), strict=True):
        spans[d, v].append((s, e))


def _equal(data: np.ndarray, at: np.ndarray, one: np.ndarray, two: np.ndarray) -> np.ndarray:
    """Whether the windows `one` and `two` have the same bytes. Where the pair before lies a byte earlier in
    both texts, only the last byte is new."""
    order = np.lexsort((at[one], at[two] - at[one]))
    a, b = at[one][order], at[two][order]
    goes_on = np.concatenate(([False], (a[1:] == a[:-1] + 1) & (b[1:] == b[:-1] + 1))) if len(a) else np.zeros(0, bool)
    same = data[a + LENGTH - 1] == data[b + LENGTH - 1]
    whole, span = np.flatnonzero(~goes_on), np.arange(LENGTH)
    for k in range(0, len(whole), VERIFIED):
        w = whole[k : k + VERIFIED]
        same[w] = (data[a[w, None] + span] == data[b[w, None] + span]).all(1)
    # a pair that goes on is equal where all pairs from the one compared whole are
    first = np.maximum.accumulate(np.where(goes_on, 0, np.arange(len(a))))
    wrong = np.concatenate(([0], np.cumsum(~same)))
    out = np.empty(len(a), bool)
    out[order] = wrong[1:] == wrong[first]
    return out


# --- 4: results ---------------------------------------------------------------------------------------


def joined_spans(blobs: list[bytes] | None) -> list[tuple[int, int]]:
    """Maximal runs of covered bytes."""
    out: list[list[int]] = []
    for s, e in sorted(map(tuple, np.concatenate([np.frombuffer(b, PLACE).reshape(-1, 2) for b in blobs]).tolist())) if blobs else ():
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [tuple(x) for x in out]


def _cut(batch: pa.RecordBatch) -> pa.RecordBatch:
    rows = []
    for text, blobs in zip(utf8(batch.column(1)), batch.column(2).to_pylist(), strict=True):
        spans, kept, at = joined_spans(blobs), hashlib.sha256(), 0
        for s, e in spans:
            kept.update(text[at:s])
            at = e
        kept.update(text[at:])
        rows.append((len(text), sum(e - s for s, e in spans), [{"first": s, "end": e} for s, e in spans], kept.hexdigest()))
    n, removed, spans, sha = zip(*rows, strict=True)
    kind = pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())]))
    return pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, kind), pa.array(sha, pa.string())], ["doc_id", "n_bytes", "n_removed", "spans", "kept_sha256"])


def _documents(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, list[str], int]:
    """The rows with an id, the columns that tell documents apart, and the bytes of all texts. Where ids
    have several rows, these columns are the id and `variant`: the text's hash for such an id, else 0."""
    texts = docs.where("doc_id is not null").select("doc_id", "text")
    if dict(texts.dtypes) != {"doc_id": "bigint", "text": "string"}:  # without need a cast keeps the exchange from being read twice
        texts = texts.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    ids = texts.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text")).alias("bytes"))
    ids = scratch.land(ids, "ids")
    total, several = ids.agg(F.sum("bytes"), F.count_if(F.col("n") > 1)).first()
    if not several:
        return texts, ["doc_id"], total or 0
    repeated = ids.where("n > 1").select(F.col("doc_id").alias("_id"))
    repeated = F.broadcast(repeated) if several <= BROADCAST_ROWS else repeated.hint("merge")
    texts = texts.join(repeated, F.col("doc_id") == F.col("_id"), "left")
    variant = F.when(F.col("_id").isNotNull(), F.xxhash64(F.coalesce("text", F.lit("")))).otherwise(F.lit(0).cast("long"))
    return texts.select("doc_id", variant.alias("variant"), "text"), ["doc_id", "variant"], total or 0


def _spans_of(texts: DataFrame, key: list[str], total: int, scratch: Scratch) -> DataFrame:
    """`key` and blobs: packed spans of every document with a byte that is to go."""
    spark = texts.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-total // (BUCKETS_EACH * BUCKET_BYTES)))
    buckets = BUCKETS_EACH * tasks
    variant = (F.col("variant") if "variant" in key else F.lit(0).cast("long")).alias("variant")
    blocks = _dealt(texts.where(F.octet_length("text") >= LENGTH).select("doc_id", variant, "text").mapInArrow(_anchor_blocks(buckets), BLOCK), tasks).mapInArrow(_repeated, BLOCK)
    blocks = scratch.land(blocks, "places")
    often = blocks.where(F.col("bucket") == FREQUENT_ROW).orderBy(F.col("doc_id").desc(), "blob").limit(MOST_FREQUENT).select("blob").collect()
    frequent = np.frombuffer(b"".join(r[0] for r in often), np.uint64)
    places = blocks.where(F.col("bucket").isNull()).groupBy(*key).agg(F.collect_set("blob").alias("places"))
    runs = texts.join(places, key).select("doc_id", variant, "text", "places").mapInArrow(_segment_runs(buckets, frequent), BLOCK)
    spans = _dealt(runs, tasks).mapInArrow(_merged, BLOCK)
    return spans.groupBy(*key).agg(F.collect_set("blob").alias("blobs"))


def suffix_dedup(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_removed, spans, kept_sha256), a row for each row of docs.

    Null counts as an empty text; texts under LENGTH bytes lose nothing; matches never cross documents.
    Documents are ordered by id. Rows without an id lose nothing and cause no removal. Rows that repeat in
    id and text are one document: what stays of it stays in each of them. Rows that share an id but not
    the text are documents of their own, in the order of their texts' hashes. An empty table gives an
    empty one; other columns of docs, whatever their names, play no part."""
    scratch = Scratch(docs.sparkSession)
    texts, key, total = _documents(docs, scratch)
    whole = texts.join(_spans_of(texts, key, total, scratch), key, "left").select("doc_id", "text", "blobs")
    unnamed = docs.where("doc_id is null").select(F.lit(None).cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.lit(None).cast("array<binary>").alias("blobs"))
    return arrow_pass(whole.unionByName(unnamed), _cut, "doc_id long, n_bytes long, n_removed long, spans array<struct<first:long,end:long>>, kept_sha256 string")
