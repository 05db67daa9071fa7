"""Storage kinds and partitioned tables: a manifest of partitions, each with its own format.

A table is a folder with `manifest/vNNN.json`; the highest version holds the partition list. A change
writes new data aside and then one new manifest file, so readers keep the snapshot that they opened and a
failure in between leaves the table as it was. Manifests go through Hadoop's file system, so any store
that Spark reads serves."""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class StorageSpec:
    """kind: 'external', 'heap', 'append_row' or 'append_column'; codec: off, medium or most."""

    kind: str = "append_column"
    codec: str = "medium"

    @property
    def format(self) -> str:
        return {"external": "csv", "heap": "parquet", "append_row": "json", "append_column": "parquet"}[self.kind]

    @property
    def compression(self) -> str:
        if self.format in ("csv", "json"):
            return {"off": "none", "medium": "gzip", "most": "bzip2"}[self.codec]
        return {"off": "uncompressed", "medium": "snappy", "most": "zstd"}["off" if self.kind == "heap" else self.codec]


@dataclass(frozen=True)
class Part:
    """A list partition (value) or a range partition (lo <= key < hi); sub is a list value below it."""

    part_id: str
    lo: str | None
    hi: str | None
    value: str | None
    sub: str | None
    path: str
    spec: StorageSpec = field(default_factory=StorageSpec)
    rows: int = 0
    checksum: str = ""
    archived: bool = False


class Manifest:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self.jvm = spark.sparkContext._jvm
        self.conf = spark.sparkContext._jsc.hadoopConfiguration()

    def _path(self, name: str):
        return self.jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")

    def _fs(self):
        return self._path("x").getFileSystem(self.conf)

    def version(self) -> int:
        fs, at = self._fs(), self._path("manifest")
        if not fs.exists(at):
            return 0
        return max([0, *(int(s.getPath().getName()[1:-5]) for s in fs.listStatus(at) if s.getPath().getName().startswith("v"))])

    def read(self, version: int | None = None) -> list[Part]:
        v = self.version() if version is None else version
        if not v:
            return []
        stream = self._fs().open(self._path(f"manifest/v{v:09d}.json"))
        try:
            text = self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        return [Part(**{**p, "spec": StorageSpec(**p["spec"])}) for p in json.loads(text)]

    def publish(self, parts: list[Part], expected: int) -> int:
        """Writes version expected + 1; a rival that published first makes this fail, not overwrite."""
        fs, v = self._fs(), expected + 1
        target = self._path(f"manifest/v{v:09d}.json")
        aside = self._path(f"manifest/.{uuid.uuid4().hex}")
        out = fs.create(aside, True)
        out.write(bytearray(json.dumps([asdict(p) for p in parts], indent=1).encode()))
        out.close()
        if fs.exists(target) or not fs.rename(aside, target):
            fs.delete(aside, False)
            raise RuntimeError(f"version {v} was published by another writer; read again and retry")
        return v


def distribute_by(df: DataFrame, table: str, cols: list[str], buckets: int) -> DataFrame:
    """df as a table hashed by the columns into sorted buckets: joins and groupings on them need no
    exchange. Rows meet their bucket before the write, so each bucket is one file."""
    df.repartition(buckets, *cols).write.mode("overwrite").bucketBy(buckets, *cols).sortBy(*cols).saveAsTable(table)
    return df.sparkSession.table(table)


def checksum(df: DataFrame) -> tuple[int, str]:
    """(rows, digest) independent of order and of storage."""
    row = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.xxhash64(*sorted(df.columns)).cast("decimal(38,0)")), F.lit(0))).first()
    return row[0], str(row[1])


#: Rows of a file that a load writes.
FILE_ROWS = 4_000_000


class PartitionedTable:
    """A table partitioned by a key column (ranges or a list) with list sub-partitions by another. Archived
    partitions are in the same manifest; `archived` opens those instead."""

    def __init__(self, spark: SparkSession, root: str, schema: T.StructType, key: str, sub: str | None = None, version: int | None = None, archived: bool = False):
        self.spark, self.root, self.schema, self.key, self.sub = spark, root.rstrip("/"), schema, key, sub
        self.manifest = Manifest(spark, root)
        self.pinned, self.archived = version, archived

    # --- writing ---
    def _write(self, df: DataFrame, spec: StorageSpec) -> str:
        path = f"{self.root}/data/{uuid.uuid4().hex}"
        df.select(*self.schema.fieldNames()).write.format(spec.format).option("compression", spec.compression).option("header", "true").save(path)
        return path

    def _read(self, p: Part) -> DataFrame:
        reader = self.spark.read.schema(self.schema).format(p.spec.format)
        return (reader.option("header", "true") if p.spec.format == "csv" else reader).load(p.path)

    def inside(self, p: Part) -> Column:
        k = F.col(self.key).cast("string")
        ok = F.lit(True)
        if p.value is not None:
            ok = ok & (k == p.value)
        if p.lo is not None:
            ok = ok & (k >= p.lo)
        if p.hi is not None:
            ok = ok & (k < p.hi)
        return ok & (F.col(self.sub).cast("string") == p.sub) if p.sub is not None else ok

    def load(self, df: DataFrame, bounds: list[tuple[str, str]], subs: list[str | None] | None = None, spec: StorageSpec | None = None) -> int:
        """Splits df into partitions [lo, hi) (string order of the key) and their sub-partitions, in one
        write; a row outside every partition is an error."""
        return self._load(df, [Part(f"{lo}:{hi}:{s}", lo, hi, None, s, "") for lo, hi in bounds for s in subs or [None]], spec)

    def load_list(self, df: DataFrame, values: list[str], spec: StorageSpec | None = None) -> int:
        """One list partition for each value of the key."""
        return self._load(df, [Part(f"{v}:None", None, None, v, None, "") for v in values], spec)

    def _place(self, parts: dict[int, Part]) -> Column:
        """The number of the partition that a row belongs to, or -1."""
        return F.coalesce(*(F.when(self.inside(p), F.lit(k)) for k, p in parts.items()), F.lit(-1))

    def _load(self, df: DataFrame, new: list[Part], spec: StorageSpec | None) -> int:
        version, parts = self.manifest.version(), self.manifest.read()
        made = self._written(df.withColumn("_part", self._place(dict(enumerate(new)))), dict(enumerate(new)), spec or StorageSpec())
        return self.manifest.publish([*parts, *made.values()], version)

    def _written(self, dealt: DataFrame, parts: dict[int, Part], spec: StorageSpec) -> dict[int, Part]:
        """The rows of a table with `_part` written as the content of these partitions, in one write; a row
        of no partition is an error."""
        names = self.schema.fieldNames()
        dealt = dealt.select(*names, "_part")
        digest = F.coalesce(F.sum(F.xxhash64(*sorted(names)).cast("decimal(38,0)")), F.lit(0))
        found = {r[0]: (r[1], str(r[2])) for r in dealt.groupBy("_part").agg(F.count(F.lit(1)), digest).collect()}
        if -1 in found:
            raise ValueError("rows outside the partitions")
        root = f"{self.root}/data/{uuid.uuid4().hex}"
        files = {k: max(1, -(-rows // FILE_ROWS)) for k, (rows, _) in found.items()}
        spread = dealt.repartition("_part")
        if sum(files.values()) > len(files):  # a large partition is written by several tasks
            salt = F.pmod(F.xxhash64(*names), F.element_at(F.create_map(*(F.lit(x) for item in files.items() for x in item)), F.col("_part")))
            spread = dealt.repartition(sum(files.values()), "_part", salt)
        spread.write.format(spec.format).option("compression", spec.compression).option("header", "true").partitionBy("_part").save(root)
        nothing = self._write(self.spark.createDataFrame([], self.schema), spec) if len(found) < len(parts) else ""
        out = {}
        for k, p in parts.items():
            rows, sums = found.get(k, (0, "0"))
            out[k] = replace(p, path=f"{root}/_part={k}" if rows else nothing, spec=spec, rows=rows, checksum=sums)
        return out

    def _numbered(self, parts: dict[int, Part]) -> DataFrame | None:
        """All rows of these partitions with their number."""
        out = None
        for k, p in parts.items():
            rows = self._read(p).withColumn("_part", F.lit(k))
            out = rows if out is None else out.unionByName(rows)
        return out

    def _rewritten(self, parts: list[Part], changed: DataFrame, numbers: list[int]) -> list[Part]:
        """parts with those of these numbers holding the rows of `changed`: a write for each storage."""
        out = list(parts)
        for spec in {parts[k].spec for k in numbers}:
            own = {k: parts[k] for k in numbers if parts[k].spec == spec}
            for k, p in self._written(changed.where(F.col("_part").isin(list(own))), own, spec).items():
                out[k] = p
        return out

    def add(self, df: DataFrame, lo: str | None = None, hi: str | None = None, value: str | None = None, sub: str | None = None, spec: StorageSpec | None = None) -> int:
        """A new range or list partition, at any time; rows outside it are an error."""
        spec = spec or StorageSpec()
        version, parts = self.manifest.version(), self.manifest.read()
        p = Part(f"{value}:{sub}" if value is not None else f"{lo}:{hi}:{sub}", lo, hi, value, sub, "", spec)
        if any(q.part_id == p.part_id for q in parts):
            raise ValueError(f"partition {p.part_id} exists")
        if df.where(~F.coalesce(self.inside(p), F.lit(False))).limit(1).count():
            raise ValueError(f"rows lie outside partition {p.part_id}")
        p = replace(p, path=self._write(df, spec))
        rows, digest = checksum(self._read(p))
        return self.manifest.publish([*parts, replace(p, rows=rows, checksum=digest)], version)

    def _changed(self, part_id: str, change) -> int:
        version, parts = self.manifest.version(), self.manifest.read()
        if all(p.part_id != part_id for p in parts):
            raise KeyError(part_id)
        return self.manifest.publish([q for p in parts for q in ([change(p)] if p.part_id == part_id else [p]) if q is not None], version)

    def exchange(self, part_id: str, staged: DataFrame, validate: bool = True) -> int:
        """Swaps a partition's content for a staged table in one manifest step, after checking schema and
        bounds."""

        def change(p: Part) -> Part:
            if validate and staged.select(*self.schema.fieldNames()).where(~F.coalesce(self.inside(p), F.lit(False))).limit(1).count():
                raise ValueError(f"staged rows lie outside partition {part_id}")
            new = replace(p, path=self._write(staged, p.spec))
            rows, digest = checksum(self._read(new))
            return replace(new, rows=rows, checksum=digest)

        return self._changed(part_id, change)

    def migrate(self, part_id: str, spec: StorageSpec) -> int:
        """The same rows in another storage; a differing checksum stops the swap."""

        def change(p: Part) -> Part:
            new = replace(p, spec=spec, path=self._write(self._read(p), spec))
            rows, digest = checksum(self._read(new))
            if (rows, digest) != (p.rows, p.checksum):
                raise RuntimeError("content changed in migration")
            return new

        return self._changed(part_id, change)

    def drop(self, part_id: str) -> int:
        return self._changed(part_id, lambda p: None)

    def roll_off(self, keep_from: str) -> int:
        """Partitions that end at or before keep_from move to the archive: one manifest step, so a row is in
        the table or in the archive at any time, never in both or neither."""
        version, parts = self.manifest.version(), self.manifest.read()
        old = lambda p: p.hi is not None and p.hi <= keep_from
        return self.manifest.publish([replace(p, archived=p.archived or old(p)) for p in parts], version)

    def archive(self) -> PartitionedTable:
        """The archived partitions as a table to read."""
        return PartitionedTable(self.spark, self.root, self.schema, self.key, self.sub, self.pinned, archived=True)

    def upsert(self, df: DataFrame, keys: list[str]) -> int:
        """Rows of df replace or join those with the same keys, which leave whatever partition holds them;
        only touched partitions are rewritten. A row outside every partition, or keys that repeat in df,
        are an error and change nothing. Archived partitions stay as they are."""
        version, parts = self.manifest.version(), self.manifest.read()
        live = {k: p for k, p in enumerate(parts) if not p.archived}
        new = df.select(*self.schema.fieldNames()).withColumn("_part", self._place(live) if live else F.lit(-1))
        touched = {r[0] for r in new.select("_part").distinct().collect()}
        if -1 in touched:
            raise ValueError("rows outside the partitions")
        if df.groupBy(*keys).count().where("count > 1").limit(1).count():
            raise ValueError(f"keys {keys} repeat")
        if not touched:
            return version
        wanted, now = df.select(*keys), self._numbered(live)
        touched |= {r[0] for r in now.join(wanted, keys, "left_semi").select("_part").distinct().collect()}
        kept = self._numbered({k: live[k] for k in sorted(touched)}).join(wanted, keys, "left_anti")
        return self.manifest.publish(self._rewritten(parts, kept.unionByName(new), sorted(touched)), version)

    def update(self, where: Column, changes: dict[str, Column]) -> int:
        """Sets columns of the rows that a condition holds for, in partitions of updatable storage (heap); rows
        elsewhere, and changes that would move a row to another partition, are an error. One manifest step."""
        version, parts = self.manifest.version(), self.manifest.read()
        live, hit = {k: p for k, p in enumerate(parts) if not p.archived}, F.coalesce(where, F.lit(False))
        touched = sorted(r[0] for r in self._numbered(live).where(hit).select("_part").distinct().collect()) if live else []
        if fixed := [parts[k].part_id for k in touched if parts[k].spec.kind != "heap"]:
            raise ValueError(f"migrate it to heap first: {fixed}")
        if not touched:
            return version
        own = {k: live[k] for k in touched}
        changed = self._numbered(own).withColumns({c: F.when(hit, x).otherwise(F.col(c)) for c, x in changes.items()})
        if changed.where(F.col("_part") != self._place(own)).limit(1).count():
            raise ValueError("rows would leave partitions")
        return self.manifest.publish(self._rewritten(parts, changed, touched), version)

    # --- reading ---
    def parts(self, lo: str | None = None, hi: str | None = None, sub: str | None = None) -> list[Part]:
        """The partitions that can hold keys in [lo, hi) and the sub value: what a scan opens."""
        found = []
        for p in self.manifest.read(self.pinned):
            if p.archived != self.archived:
                continue
            outside = (lo is not None and p.hi is not None and p.hi <= lo) or (hi is not None and p.lo is not None and p.lo >= hi) or (p.value is not None and ((lo is not None and p.value < lo) or (hi is not None and p.value >= hi)))
            if not outside and (sub is None or p.sub is None or p.sub == sub):
                found.append(p)
        return found

    def scan(self, lo: str | None = None, hi: str | None = None, sub: str | None = None) -> DataFrame:
        """Rows with keys in [lo, hi): excluded partitions are never opened; the rest, whatever their
        formats, are one union with the exact predicate on top."""
        out = None
        for p in self.parts(lo, hi, sub):
            part = self._read(p)
            out = part if out is None else out.unionByName(part)
        if out is None:
            return self.spark.createDataFrame([], self.schema)
        k = F.col(self.key).cast("string")
        for cond in ([k >= lo] if lo is not None else []) + ([k < hi] if hi is not None else []) + ([F.col(self.sub).cast("string") == sub] if sub is not None else []):
            out = out.where(cond)
        return out

    def snapshot(self) -> PartitionedTable:
        """The table as it is now, whatever is published later."""
        return PartitionedTable(self.spark, self.root, self.schema, self.key, self.sub, self.manifest.version(), self.archived)
