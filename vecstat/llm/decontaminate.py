"""Benchmark decontamination by a prefix-filtered set join.

An item's windows (10 consecutive words, or the whole item when shorter) are sets of word shingles. A
window can only occur where all of its shingles occur, so the necessary prefix for full containment is
one shingle: its rarest one, by document frequency counted over the whole corpus. The documents probe
those prefix shingles; the shingle's offset in the window and the lengths bound where the window could
lie; then the words are compared exactly.

Plan: two narrow passes over the documents, no shuffle of texts. Items are handled in blocks of bounded
size (`block_words`), each block against all documents, so what is broadcast never grows with the data.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SLICE, Scratch, arrow_pass, free_name, utf8

WORD = re.compile(rb"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
WINDOW, SHINGLE = 10, 3
#: Words of benchmark text that one block (and so one broadcast) may hold: about 200 MB in a worker.
BLOCK_WORDS = 250_000
SPANS = T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("end", T.LongType())]))
SPANS_ARROW = pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())]))


def words(text: bytes) -> list[bytes]:
    """Lower-cases A-Z only; runs of digits, letters and non-ASCII bytes."""
    return WORD.findall(text.lower())


def item_blocks(benchmark: DataFrame, window: int, block_words: int) -> Iterator[dict[tuple, set[str]]]:
    """Distinct windows with the ids of their items, in blocks. Items without an id or words give none."""
    block, held = defaultdict(set), 0
    for item, text in benchmark.select("item_id", "text").where("item_id is not null and text is not null").toLocalIterator():
        w = words(text.encode())
        for i in range(max(1, len(w) - window + 1) if w else 0):
            block[tuple(w[i : i + window])].add(str(item))
        held += len(w)
        if held >= block_words:
            yield block
            block, held = defaultdict(set), 0
    if block:
        yield block


def shingles_of(window: tuple, size: int) -> list[tuple]:
    size = min(size, len(window))
    return [window[i : i + size] for i in range(len(window) - size + 1)]


class Probe:
    """Shingles by their first word, and what each one stands for."""

    def __init__(self, values: dict[tuple, object]):
        self.sizes = sorted({len(s) for s in values})
        self.values = values
        self.first = {s[0] for s in values}

    def places(self, w: list[bytes]) -> Iterator[tuple[int, object]]:
        first, values = self.first, self.values
        for p in [i for i, x in enumerate(w) if x in first]:
            for size in self.sizes:
                if (found := values.get(tuple(w[p : p + size]))) is not None:
                    yield p, found


def document_frequencies(docs: DataFrame, shingles: list[tuple]) -> dict[tuple, int]:
    """In how many documents each of these shingles occurs: one pass, partial counts per batch."""
    probe = docs.sparkSession.sparkContext.broadcast(Probe({s: i for i, s in enumerate(shingles)}))

    def run(batches):
        for batch in batches:
            seen = Counter()
            for at in range(0, batch.num_rows, SLICE):
                for text in utf8(batch.column(0).slice(at, SLICE)):
                    seen.update({n for _, n in probe.value.places(words(text))})
            yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int64()), pa.array(list(seen.values()), pa.int64())], ["shingle", "n"])

    found = docs.select(F.col("text").cast("string")).mapInArrow(run, "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n"))
    return {shingles[r[0]]: r[1] for r in found.toLocalIterator()}


def rarest_prefixes(docs: DataFrame, windows: dict[tuple, set[str]], size: int) -> Probe:
    """Each window under its rarest shingle, with that shingle's offset in it."""
    every = sorted({s for w in windows for s in shingles_of(w, size)})
    df = document_frequencies(docs, every)
    prefixes, shared = defaultdict(list), {}
    for w, items in windows.items():
        own = shingles_of(w, size)
        n, offset = min((df.get(s, 0), i) for i, s in enumerate(own))
        if n:  # a window with a shingle that no document holds can't occur
            some = tuple(sorted(items))
            prefixes[own[offset]].append((offset, w, shared.setdefault(some, some)))
    return Probe(dict(prefixes))


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The maximal runs that the spans cover together."""
    out: list[tuple[int, int]] = []
    for first, end in sorted(spans):
        if out and first <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], end))
        else:
            out.append((first, end))
    return out


def occurrences(text: bytes, probe: Probe) -> tuple[int, list[tuple[int, int]], set[str]]:
    """The number of words, the runs of words that windows cover, and the items of these windows."""
    w = words(text)
    found, items = [], set()
    for p, candidates in probe.places(w):
        for offset, window, own in candidates:
            at, end = p - offset, p - offset + len(window)
            if at >= 0 and end <= len(w) and tuple(w[at:end]) == window:
                found.append((at, end))
                items.add(own)
    return len(w), merged(found), {i for own in items for i in own}


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, shingle: int = SHINGLE, block_words: int = BLOCK_WORDS) -> DataFrame:
    """docs with `n_words`, `spans` (the maximal runs of words that benchmark windows cover) and `items` (the
    ids, as sorted strings, of the items that have such windows), a row for each row of docs.

    Null and empty texts have no words; rows that repeat are reported each; items without an id or words
    have no windows; an empty benchmark gives empty spans, an empty table an empty one; other columns of
    docs pass through (ones of the three names are replaced)."""
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession)
    out = docs.drop("n_words", "spans", "items").withColumns({"n_words": F.lit(0).cast("long"), "spans": F.array().cast(SPANS), "items": F.array().cast("array<string>")})
    schema = out.schema
    at = {k: out.columns.index(k) for k in ("text", "n_words", "spans", "items")}
    blocks = item_blocks(benchmark, window, block_words)
    first = next(blocks, None)
    out = _add_hits(spark, out, schema, at, rarest_prefixes(docs, first, shingle) if first else Probe({}))
    for k, block in enumerate(blocks):
        out = _add_hits(spark, scratch.land(out, f"block{k}"), schema, at, rarest_prefixes(docs, block, shingle))
    return out


def _add_hits(spark, frame: DataFrame, schema: T.StructType, at: dict[str, int], probe: Probe) -> DataFrame:
    shared = spark.sparkContext.broadcast(probe)

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        columns, counts, spans, items = list(batch.columns), [], [], []
        for text, before, known in zip(utf8(batch.column(at["text"])), batch.column(at["spans"]).to_pylist(), batch.column(at["items"]).to_pylist(), strict=True):
            n, found, own = occurrences(text, shared.value)
            counts.append(n)
            spans.append([{"first": s, "end": e} for s, e in merged([*((x["first"], x["end"]) for x in before), *found])])
            items.append(sorted(own.union(known)))
        columns[at["n_words"]] = pa.array(counts, pa.int64())
        columns[at["spans"]] = pa.array(spans, SPANS_ARROW)
        columns[at["items"]] = pa.array(items, pa.list_(pa.string()))
        return pa.RecordBatch.from_arrays(columns, schema.fieldNames())

    return arrow_pass(frame, run, schema)


def decontaminate(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents in which no benchmark window occurs, with their own columns; rows that repeat stay or go
    together. An empty table gives an empty one."""
    names = [free_name(docs, c) for c in ("n_words", "spans", "items")]
    plain = docs.withColumnsRenamed({c: n for c, n in zip(("n_words", "spans", "items"), names, strict=True) if c in docs.columns})
    kept = contamination(plain, benchmark, **options).where(F.size("spans") == 0)
    return kept.select(*(F.col(n).alias(c) for c, n in zip(docs.columns, plain.columns, strict=True)))


def hit_words() -> F.Column:
    """How many words `spans` covers."""
    return F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["first"])
