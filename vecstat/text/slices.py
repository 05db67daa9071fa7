"""Similar documents without a row for each candidate: texts are packed, equal counts are one class, and slices
of an index are sent to all tasks in turn. Every document meets every slice; nothing is sampled or capped."""

from __future__ import annotations

import hashlib
import re
from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import landed

#: Documents and entries of a slice; documents met at once; the commonest terms, which are multiplied as a dense matrix.
SLICE_DOCS, SLICE_ENTRIES, AT_ONCE, HEAD = 16_384, 6_000_000, 128, 512
#: Entries of a slice of like documents; documents of a block and of a strip of a slice that meet; the share of a strip from which a term is multiplied densely;
#: documents from which centres are made, and how many; how far a product in single precision may be off.
NEAR_ENTRIES, BLOCK, WIDTH, DENSE, CENTRE_DOCS, CENTRES, OFF = 4_000_000, 256, 4096, 0.025, 8192, 64, 1e-5
#: Common terms, by falling weight, are multiplied in steps that begin here.
STEPS = (0, 128, 512, 1536)


def packed_counts(df: DataFrame, doc: str, text: str, pattern: str = "[a-z]+") -> DataFrame:
    """(doc, t, n, sig): hashes of a document's terms in rising order, their counts, and a digest of both that
    documents of equal counts share (null without terms). Rows of one doc count as one text."""
    rows = df.select(F.col(doc).alias("doc"), F.col(text).alias("text")).where(F.col("doc").isNotNull())
    if rows.groupBy("doc").count().where("count > 1").limit(1).count():
        rows = rows.groupBy("doc").agg(F.concat_ws("\n", F.collect_list("text")).alias("text"))
    kind = rows.schema["doc"].dataType.simpleString()

    def run(batches):
        find = re.compile(pattern).findall
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                batch = whole.slice(at, 1000)
                words = [find((text or "").lower()) for text in batch.column(1).to_pylist()]
                m, lengths = batch.num_rows, np.array([len(w) for w in words], np.int64)
                coded = pa.array([w for ws in words for w in ws], pa.string()).dictionary_encode()
                hashes = np.array([int.from_bytes(hashlib.blake2b(w.encode(), digest_size=8).digest(), "little", signed=True) for w in coded.dictionary.to_pylist()], np.int64)
                order = np.argsort(hashes)
                rank = np.empty(len(order), np.int64)
                rank[order] = np.arange(len(order))
                width = max(1, len(order))
                keys, n = np.unique(np.repeat(np.arange(m), lengths) * width + rank[coded.indices.to_numpy()], return_counts=True)
                t, n = hashes[order][keys % width], n.astype(np.int32)
                ptr = np.r_[0, np.cumsum(np.bincount(keys // width, minlength=m))].astype(np.int32)
                sig = [hashlib.md5(t[a:b].tobytes() + n[a:b].tobytes()).hexdigest() if b > a else None for a, b in zip(ptr[:-1], ptr[1:], strict=True)]
                lists = [pa.ListArray.from_arrays(pa.array(ptr), pa.array(v)) for v in (t, n)]
                yield pa.RecordBatch.from_arrays([batch.column(0), *lists, pa.array(sig, pa.string())], ["doc", "t", "n", "sig"])

    return landed(rows.mapInArrow(run, f"doc {kind}, t array<long>, n array<int>, sig string"), "counts")


class Corpus:
    """Classes of equal term counts and the unit tf-idf vectors (share of the text, plain idf) of their
    representatives: `reps` (doc, c, r, n, unit, norm, slice) has ranks r of terms by rising document
    frequency, and c documents of the class; `classes` (doc, rep, weighted) has every document with terms, and
    `members` (doc, rep) those with a weighted one."""

    def __init__(self, df: DataFrame, doc: str, text: str, asked: Column | None = None):
        """asked: marks documents (an expression of `doc`); `asked` of a class is true if one of them is."""
        self.spark, packed = df.sparkSession, packed_counts(df, doc, text)
        self.kind = packed.schema["doc"].dataType.simpleString()
        n_docs = packed.where("sig is not null").count()
        found = packed.select(F.explode("t").alias("t")).groupBy("t").agg(F.count(F.lit(1)).cast("int").alias("c")).where("c > 1").toArrow()
        t, c = found.column("t").to_numpy(), found.column("c").to_numpy()
        order = np.lexsort((t, c))
        self.idf = np.log(n_docs / c[order]) if n_docs else np.empty(0)
        by_hash = np.argsort(t)
        rank = np.empty(len(t), np.int32)
        rank[order] = np.arange(len(t))
        known = self.spark.sparkContext.broadcast((t[by_hash], rank[by_hash], self.idf, float(np.log(max(n_docs, 1)))))
        classes = packed.where("sig is not null").groupBy("sig").agg(F.min("doc").alias("rep"), F.count(F.lit(1)).alias("c"), F.max(F.lit(False) if asked is None else asked).alias("asked"))
        classes = landed(classes, "classes")
        kind = self.kind

        def run(batches):
            terms, ranks, idf, once = known.value
            for batch in batches:
                lists = batch.column(3)
                ptr, t, n = lists.offsets.to_numpy(), lists.flatten().to_numpy(), batch.column(4).flatten().to_numpy().astype(float)
                ptr = ptr - ptr[0]
                row = np.repeat(np.arange(batch.num_rows), np.diff(ptr))
                at = np.minimum(np.searchsorted(terms, t), max(len(terms) - 1, 0))
                shared = terms[at] == t if len(terms) else np.zeros(len(t), bool)
                r = np.where(shared, ranks[at] if len(terms) else 0, -1)
                w = n * np.where(shared, idf[r] if len(idf) else 0.0, once)
                unit = np.sqrt(np.bincount(row, w * w, batch.num_rows))
                total = np.bincount(row, n, batch.num_rows)
                keep = np.flatnonzero(shared & (w > 0))
                keep = keep[np.lexsort((r[keep], row[keep]))]
                to = np.r_[0, np.cumsum(np.bincount(row[keep], minlength=batch.num_rows))].astype(np.int32)
                lists = [pa.ListArray.from_arrays(pa.array(to), pa.array(v[keep].astype(np.int32))) for v in (r, n)]
                yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(3)), *lists, pa.array(unit), pa.array(unit / np.maximum(total, 1))], ["doc", "c", "asked", "r", "n", "unit", "norm"])

        rows = packed.join(classes.select(F.col("rep").alias("doc"), "c", "asked"), "doc").select("doc", "c", "asked", "t", "n")
        reps = rows.mapInArrow(run, f"doc {kind}, c long, asked boolean, r array<int>, n array<int>, unit double, norm double").where("unit > 0")
        self.reps = landed(reps.repartition(4 * self.spark.sparkContext.defaultParallelism, "doc"), "reps")
        known.destroy()
        real = self.reps.select(F.col("doc").alias("rep"), F.lit(True).alias("weighted"))
        self.classes = landed(packed.select("doc", "sig").join(classes.select("sig", "rep"), "sig").join(real, "rep", "left").select("doc", "rep", "weighted"), "classes")
        self.members = self.classes.where("weighted").select("doc", "rep")
        self.docs, self._beside = packed.select("doc"), None

    def _rounds(self, index: DataFrame, kernel, schema: str) -> DataFrame:
        """kernel(slice) meets every block of representatives, for each slice of `index`."""
        docs, entries = index.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("r")), F.lit(0))).first()
        n = max(1, -(-docs // SLICE_DOCS), -(-entries // SLICE_ENTRIES))
        place = F.pmod(F.xxhash64("doc"), F.lit(n)).cast("int")
        context, head = self.spark.sparkContext, HEAD
        shared, out = context.broadcast(self.idf), None
        for s in range(n):
            table = index.where(place == s).orderBy("doc").toArrow()
            part = context.broadcast(Slice.of(table, self.idf, head))

            def run(batches, part=part):
                held, idf = part.value, shared.value
                held.open()
                step = kernel(held)
                for batch in batches:
                    for at in range(0, batch.num_rows, AT_ONCE):
                        yield from step.meet(Probe(batch.slice(at, AT_ONCE), idf))
                yield from step.close()

            got = landed(self.reps.select("doc", "c", "r", "n", "unit", "norm").mapInArrow(run, schema), "met")
            out = got if out is None else out.unionByName(got)
            part.destroy()
        shared.destroy()
        return out

    def beside(self) -> tuple[DataFrame, list[tuple[int, int]]]:
        """The representatives in an order that brings like ones together, dealt to parts, and slices of
        (first, last) part. The order saves work and decides no result."""
        if self._beside is None:
            docs, entries = self.reps.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("r")), F.lit(0))).first()
            some = self.reps.orderBy(F.xxhash64("doc"), "doc").limit(CENTRE_DOCS).toArrow()
            known = self.spark.sparkContext.broadcast((self.idf, centres(sketch(some, self.idf))))

            def run(batches):
                idf, middle = known.value
                for batch in batches:
                    for at in range(0, batch.num_rows, 2000):
                        part = batch.slice(at, 2000)
                        like = sketch(part, idf) @ middle.T
                        yield pa.RecordBatch.from_arrays([*part.columns, pa.array(like.argmax(axis=1).astype(np.int32)), pa.array(like.max(axis=1).astype(float))], [*part.schema.names, "near", "like"])

            rows = self.reps.select("doc", "c", "r", "n", "unit", "norm")
            keyed = rows.mapInArrow(run, f"doc {self.kind}, c long, r array<int>, n array<int>, unit double, norm double, near int, like double") if docs else rows.withColumns({"near": F.lit(0), "like": F.lit(0.0)})
            order = ["near", "like", "doc"]
            dealt = keyed.repartitionByRange(8 * max(1, -(-docs // SLICE_DOCS), -(-entries // NEAR_ENTRIES)), *order).sortWithinPartitions(*order)
            dealt, slices, n, size = landed(dealt.withColumn("part", F.spark_partition_id()), "beside"), [], 0, 0
            known.destroy()
            for part, d, e in dealt.groupBy("part").agg(F.count(F.lit(1)), F.sum(F.size("r"))).orderBy("part").collect():
                if not slices or n + d > SLICE_DOCS or size + e > NEAR_ENTRIES:
                    slices.append((part, part))
                    n = size = 0
                slices[-1], n, size = (slices[-1][0], part), n + d, size + e
            self._beside = dealt, slices
        return self._beside

    def _meet(self, kernel, schema: str) -> DataFrame:
        """kernel(slice) meets every block of representatives, each pair of documents once. The next slice is
        fetched while one is worked on."""
        rows, slices = self.beside()
        context, idf = self.spark.sparkContext, self.idf
        shared, out = context.broadcast(idf), self.spark.createDataFrame([], schema)

        def fetched(first, last):
            return context.broadcast(Near(rows.where(F.col("part").between(first, last)).orderBy("near", "like", "doc").toArrow()))

        with ThreadPoolExecutor(1) as ahead:
            coming = ahead.submit(fetched, *slices[0]) if slices else None
            for s, (first, last) in enumerate(slices):
                part = coming.result()
                coming = ahead.submit(fetched, *slices[s + 1]) if s + 1 < len(slices) else None

                def run(batches, part=part, last=last):
                    held, idf = part.value, shared.value
                    held.open(idf)
                    step = kernel(held)
                    for batch in batches:
                        for at in range(0, batch.num_rows, BLOCK):
                            yield from step.meet(Block(batch.slice(at, BLOCK), idf, held, last))
                    yield from step.close()

                probes = rows.where(F.col("part") >= first).select("doc", "c", "r", "n", "unit", "norm", "part")
                out = out.unionByName(landed(probes.mapInArrow(run, schema), "met"))
                part.destroy()
        shared.destroy()
        return out

    def links(self, min_cos: float, metric: str = "cosine") -> DataFrame:
        """(doc, class_id, n_links, theta) for every document: the smallest document of equal counts, the number of
        others with a cosine of at least min_cos, and the greatest value of the metric among those."""
        met = self._meet(lambda held: Links(held, min_cos, metric), f"doc {self.kind}, n long, best double")
        by = met.groupBy("doc").agg(F.sum("n").alias("n"), F.max("best").alias("best"))
        own = F.lit(1.0) if metric == "cosine" else 1 / (F.col("norm") * F.col("norm"))
        by = self.reps.select("doc", "c", own.alias("own")).join(by, "doc", "left")
        by = by.select(F.col("doc").alias("rep"), (F.coalesce("n", F.lit(0)) + F.col("c") - 1).alias("n_links"), F.greatest("best", F.when(F.col("c") > 1, F.col("own"))).alias("theta"))
        rows = self.docs.join(self.classes.join(by, "rep", "left"), "doc", "left")
        return rows.select("doc", F.coalesce("rep", "doc").alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), "theta")

    def pairs(self, min_cos: float) -> DataFrame:
        """(doc_i, doc_j, theta) of representatives, i > j, with a cosine of at least min_cos."""
        met = self._meet(lambda held: Pairs(held, min_cos), f"doc_i {self.kind}, doc_j {self.kind}, theta double")
        return met.select(F.greatest("doc_i", "doc_j").alias("doc_i"), F.least("doc_i", "doc_j").alias("doc_j"), "theta")

    def copies(self) -> DataFrame:
        """(doc_i, doc_j): every document of a class with its representative."""
        return self.members.where("doc <> rep").select(F.col("doc").alias("doc_i"), F.col("rep").alias("doc_j"))

    def top(self, k: int, asked: Column) -> DataFrame:
        """(doc, other, theta, rank): the k most similar of all documents for each asked one, ties by id, among those
        that share a weighted term. The best k + 1 classes and the first k + 1 of each class have them all."""
        from pyspark.sql import Window

        met = self._rounds(self.reps.where("asked"), lambda held: Top(held, k + 1), f"q {self.kind}, doc {self.kind}, theta double")
        best = lambda df, by, n, *order: df.withColumn("rank", F.row_number().over(Window.partitionBy(by).orderBy(*order))).where(F.col("rank") <= n)
        order = F.round("theta", 9).desc()
        classes = best(met, "q", k + 1, order, "doc").select("q", F.col("doc").alias("rep"), "theta")
        first = best(self.members, "rep", k + 1, "doc").select("rep", F.col("doc").alias("other"))
        asking = self.members.where(asked).select("doc", F.col("rep").alias("q"))
        every = asking.join(classes.join(first, "rep"), "q").where(F.col("doc") != F.col("other"))
        return best(every, "doc", k, order, "other").select("doc", "other", "theta", "rank")


def _vectors(table, idf: np.ndarray):
    """(ptr, row, r, u) of an Arrow table of representatives."""
    lists = [table.column(c) for c in ("r", "n")]
    lists = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in lists]
    ptr = lists[0].offsets.to_numpy().astype(np.int64)
    ptr = ptr - ptr[0] if len(ptr) else np.zeros(1, np.int64)
    r, n = (c.flatten().to_numpy() for c in lists)
    row = np.repeat(np.arange(len(ptr) - 1), np.diff(ptr))
    return ptr, row, r, n * idf[r] / table.column("unit").to_numpy()[row]


def sketch(table, idf: np.ndarray, width: int = 512) -> np.ndarray:
    """Unit vectors in which each term adds to one place, with a sign."""
    ptr, row, r, u = _vectors(table, idf)
    mixed = (r.astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
    place, sign = (mixed >> np.uint64(40)).astype(np.int64) % width, 1.0 - 2.0 * ((mixed >> np.uint64(39)) & np.uint64(1)).astype(float)
    x = np.bincount(row * width + place, u * sign, (len(ptr) - 1) * width).reshape(-1, width).astype(np.float32)
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


def centres(x: np.ndarray, rounds: int = 8) -> np.ndarray:
    """Middles of groups of like rows."""
    c = x[:CENTRES]
    for _ in range(rounds if len(x) else 0):
        own = (x @ c.T).argmax(axis=1)
        c = np.array([x[own == k].sum(axis=0) if (own == k).any() else c[k] for k in range(len(c))])
        c = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-9)
    return c


def _runs(start, length):
    """start[0], start[0] + 1, ... of the first run, then those of the next."""
    return np.repeat(start - (np.cumsum(length) - length), length) + np.arange(length.sum())


class Near:
    """A slice of like documents, cut into strips of WIDTH documents."""

    def __init__(self, table):
        self.docs, self.c, self.norm = table.column("doc").to_numpy(), table.column("c").to_numpy(), table.column("norm").to_numpy()
        self.table, self.n = table.select(["r", "n", "unit"]), table.num_rows

    def open(self, idf):
        """Vectors, and places of the slice's terms, made where they are used."""
        if not hasattr(self, "strips"):
            self.ptr, _, r, self.u = _vectors(self.table, idf)
            self.table = None
            there = np.zeros(len(idf), bool)
            there[r] = True
            self.place, self.width = np.cumsum(there, dtype=np.int32) - np.int32(1), int(there.sum())
            self.place[~there] = -1
            self.t, self.mine = self.place[r], np.zeros(self.width)
            self.strips = [Strip(self, a, min(self.n, a + WIDTH)) for a in range(0, self.n, WIDTH)]

    def exact(self, block, i, j):
        """Cosines of pairs, i rising, in double precision."""
        out = np.empty(len(i))
        ends = np.flatnonzero(np.r_[i[1:] != i[:-1], True]) + 1 if len(i) else []
        a = 0
        for b in ends:
            own = slice(block.ptr[i[a]], block.ptr[i[a] + 1])
            self.mine[block.t[own]] = block.u[own]
            for x in range(a, b, 4096):
                js = j[x : min(b, x + 4096)]
                length = self.ptr[js + 1] - self.ptr[js]
                k = _runs(self.ptr[js], length)
                out[x : x + len(js)] = np.add.reduceat(self.mine[self.t[k]] * self.u[k], np.cumsum(length) - length)
            self.mine[block.t[own]] = 0.0
            a = b
        return out


class Strip:
    """Documents from lo to hi of a slice: postings of their rare terms, and a matrix of the common ones."""

    def __init__(self, held, lo, hi):
        ptr, at = held.ptr[lo : hi + 1], slice(held.ptr[lo], held.ptr[hi])
        t, u, self.lo, self.n = held.t[at], held.u[at], lo, hi - lo
        row = np.repeat(np.arange(self.n), np.diff(ptr))
        df = np.bincount(t, minlength=held.width)
        common = np.flatnonzero(df >= max(4, DENSE * self.n))
        common = common[np.argsort(-np.bincount(t, u * u, held.width)[common], kind="stable")]
        self.kind = np.full(held.width, -1, np.int32)
        self.kind[df == 0] = -2
        self.kind[common] = np.arange(len(common))
        k = self.kind[t]
        on = k >= 0
        self.dense = np.zeros((self.n, len(common)), np.float32)
        self.dense[row[on], k[on]] = u[on]
        self.steps = [a for a in STEPS if a < len(common)] + [len(common)]
        # norms of what is common from each step on
        self.rest = [np.sqrt(np.bincount(row[on], u[on] * u[on] * (k[on] >= a), self.n)) for a in self.steps]
        row, t, u = row[~on], t[~on], u[~on]
        order = np.argsort(t, kind="stable")
        self.post, self.weight = row[order].astype(np.int32), u[order]
        self.at = np.r_[0, np.cumsum(np.bincount(t, minlength=held.width))].astype(np.int32)


class Block:
    """Some documents that meet a slice. Weights are positive, so that a product of two vectors is at most that of the
    rare terms plus that of the norms of what is common."""

    def __init__(self, batch, idf, held, last):
        self.docs, self.c, self.norm = batch.column("doc").to_numpy(zero_copy_only=False), batch.column("c").to_numpy(), batch.column("norm").to_numpy()
        ptr, row, r, u = _vectors(batch, idf)
        self.n, self.held, self.same = len(self.docs), held, batch.column("part").to_numpy() <= last
        t = held.place[r]
        on = t >= 0
        self.t, self.u, self.row = t[on], u[on], row[on]
        self.ptr = np.r_[0, np.cumsum(np.bincount(self.row, minlength=self.n))]

    def over(self, least: float):
        """(i, j, cos) of the slice's documents with a cosine of about `least` or more, i rising in each strip."""
        for strip in self.held.strips:
            if (got := self._over(strip, least)) is not None and len(got[0]):
                yield got

    def _over(self, strip, least):
        kind = strip.kind[self.t]
        has = kind > -2
        live = np.bincount(self.row[has], self.u[has] ** 2, self.n) >= least * least
        if not live.any():
            return None
        docs, keep = np.flatnonzero(live), has & live[self.row]
        m, n, row, u, t, kind = len(docs), strip.n, (np.cumsum(live) - 1)[self.row[keep]], self.u[keep], self.t[keep], kind[keep]
        on = kind >= 0
        common, place, weight = row[on], kind[on], u[on]
        rest = [np.sqrt(np.bincount(common, weight * weight * (place >= a), m)) for a in strip.steps]
        start, row, u = strip.at[t[~on]], row[~on], u[~on]
        length = strip.at[t[~on] + 1] - start
        cos = np.zeros(m * n)
        if length.any():
            k = _runs(start, length)
            cos = np.bincount(np.repeat(row * n, length) + strip.post[k], np.repeat(u, length) * strip.weight[k], m * n)
        cos = cos.reshape(m, n)
        i = np.flatnonzero(cos.max(axis=1) + rest[0] * strip.rest[0].max(initial=0) >= least)
        cos = cos[i]
        on = cos + np.outer(rest[0][i], strip.rest[0]) >= least
        if self.same.any():
            on &= ~self.same[docs[i], None] | (self.docs[docs[i], None] > self.held.docs[None, strip.lo : strip.lo + n])
        ends, found = np.searchsorted(common, np.arange(m + 1)), []
        mine = None
        for q, (a, b) in enumerate(zip(strip.steps, strip.steps[1:] + [None], strict=True)):
            open_ = on.sum(axis=1)
            # rows with few documents left are finished one by one, the others go a step on
            for x in np.flatnonzero((open_ > 0) & ((open_ <= n // 32) | (b is None))):
                js, own = np.flatnonzero(on[x]), slice(ends[i[x]], ends[i[x] + 1])
                left = place[own] >= a
                got = cos[x, js]
                if left.any():
                    got = got + strip.dense[js[:, None], place[own][None, left]] @ weight[own][left].astype(np.float32)
                js, got = js[got >= least], got[got >= least]
                found.append((np.full(len(js), i[x]), js, got))
            many = np.flatnonzero(open_ > n // 32)
            if b is None or not len(many):
                break
            if mine is None:
                mine = np.zeros((m, strip.dense.shape[1]), np.float32)
                mine[common, place] = weight
            i, on = i[many], on[many]
            cos = cos[many] + mine[i, a:b] @ strip.dense[:, a:b].T
            on &= cos + np.outer(rest[q + 1][i], strip.rest[q + 1]) >= least
        if not found:
            return None
        i, j, cos = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.argsort(i, kind="stable")
        return docs[i[order]], j[order] + strip.lo, cos[order]


def settled(block, i, j, cos, least):
    """The pairs of `over` with a cosine of at least `least`: those close to it are computed in double precision."""
    close = np.flatnonzero(np.abs(cos - least) < OFF)
    cos[close] = block.held.exact(block, i[close], j[close])
    on = cos >= least
    return i[on], j[on], cos[on]


class Slice:
    """Postings by term of some documents."""

    @classmethod
    def of(cls, table, idf, head):
        self = cls()
        _, row, r, u = _vectors(table, idf)
        self.docs, self.n, self.first = table.column("doc").to_numpy(), table.num_rows, max(0, len(idf) - head)
        order = np.argsort(r, kind="stable")
        self.post, self.weight = row[order].astype(np.int32), u[order]
        self.at = np.r_[0, np.cumsum(np.bincount(r, minlength=len(idf)))].astype(np.int64)
        return self

    def open(self):
        """The dense part, made where it is used."""
        if not hasattr(self, "dense"):
            a, width = self.at[self.first], len(self.at) - 1 - self.first
            self.dense = np.zeros((width, self.n))
            self.dense[np.repeat(np.arange(width), np.diff(self.at[self.first :])), self.post[a:]] = self.weight[a:]


class Probe:
    """Some documents that meet a slice."""

    def __init__(self, batch, idf):
        self.docs = batch.column("doc").to_numpy(zero_copy_only=False)
        _, self.row, self.r, self.u = _vectors(batch, idf)
        self.n = len(self.docs)

    def scores(self, held: Slice, at_once: int = 2_000_000) -> np.ndarray:
        """Dot products."""
        row, r, u = self.row, self.r, self.u
        common = r >= held.first
        mine = np.zeros((self.n, len(held.dense)))
        mine[row[common], r[common] - held.first] = u[common]
        out = (mine @ held.dense).ravel() if len(held.dense) else np.zeros(self.n * held.n)
        row, r, u = row[~common], r[~common], u[~common]
        start, length = held.at[r], held.at[r + 1] - held.at[r]
        ends = np.cumsum(length)
        a = 0
        while a < len(r):
            before = ends[a - 1] if a else 0
            b = max(a + 1, int(np.searchsorted(ends, before + at_once, "right")))
            le = length[a:b]
            k = np.repeat(start[a:b] - (ends[a:b] - le - before), le) + np.arange(ends[b - 1] - before)
            if len(k):
                out += np.bincount(np.repeat(row[a:b] * held.n, le) + held.post[k], np.repeat(u[a:b], le) * held.weight[k], len(out))
            a = b
        return out.reshape(self.n, held.n)


class Links:
    def __init__(self, held, min_cos, metric):
        self.held, self.min_cos, self.printed = held, min_cos, metric == "squared_norm"
        self.n, self.best = np.zeros(held.n, np.int64), np.full(held.n, -np.inf)

    def _out(self, docs, n, best):
        k = np.flatnonzero(n)
        return pa.RecordBatch.from_arrays([pa.array(docs[k]), pa.array(n[k].astype(np.int64)), pa.array(best[k])], ["doc", "n", "best"])

    def meet(self, block):
        held, n, best = self.held, np.zeros(block.n, np.int64), np.full(block.n, -np.inf)
        for i, j, cos in block.over(self.min_cos - OFF):
            i, j, cos = settled(block, i, j, cos, self.min_cos)
            self.n += np.bincount(j, block.c[i], held.n).astype(np.int64)
            n += np.bincount(i, held.c[j], block.n).astype(np.int64)
            per = block.norm[i] * held.norm[j] if self.printed else np.ones(len(i))
            theta = cos / per
            # what may be greatest is computed in double precision
            mine, other = best.copy(), self.best.copy()
            np.maximum.at(mine, i, theta)
            np.maximum.at(other, j, theta)
            k = np.flatnonzero(theta * (1 + 4 * OFF) >= np.minimum(mine[i], other[j]))
            theta = held.exact(block, i[k], j[k]) / per[k]
            np.maximum.at(best, i[k], theta)
            np.maximum.at(self.best, j[k], theta)
        yield self._out(block.docs, n, best)

    def close(self):
        yield self._out(self.held.docs, self.n, self.best)


class Pairs:
    def __init__(self, held, min_cos):
        self.held, self.min_cos = held, min_cos

    def meet(self, block):
        for i, j, cos in block.over(self.min_cos - OFF):
            i, j, cos = settled(block, i, j, cos, self.min_cos)
            yield pa.RecordBatch.from_arrays([pa.array(block.docs[i]), pa.array(self.held.docs[j]), pa.array(cos)], ["doc_i", "doc_j", "theta"])

    def close(self):
        return ()


class Top:
    """The best k of the documents met, for each document of the slice."""

    def __init__(self, held, k):
        self.held, self.k, self.least, self.rows, self.size = held, k, np.full(held.n, -np.inf), [], 0

    def _settle(self):
        if self.rows:
            q, doc, theta = (np.concatenate(x) for x in zip(*self.rows, strict=True))
            near = np.round(theta, 9)
            order = np.lexsort((doc, -near, q))
            q, doc, theta, near = q[order], doc[order], theta[order], near[order]
            start = np.flatnonzero(np.r_[True, q[1:] != q[:-1]])
            nth = np.arange(len(q)) - np.repeat(start, np.diff(np.r_[start, len(q)]))
            last = nth == self.k - 1
            self.least[q[last]] = near[last] - 2e-9
            self.rows, self.size = [(q[nth < self.k], doc[nth < self.k], theta[nth < self.k])], 0

    def meet(self, probe):
        cos = probe.scores(self.held)
        i, q = np.nonzero((cos > 0) & (cos >= self.least[None, :]))
        self.rows.append((q, probe.docs[i], cos[i, q]))
        self.size += len(q)
        if self.size > 1_000_000:
            self._settle()
        return ()

    def close(self):
        self._settle()
        for q, doc, theta in self.rows:
            yield pa.RecordBatch.from_arrays([pa.array(self.held.docs[q]), pa.array(doc), pa.array(theta)], ["q", "doc", "theta"])
