"""Shared pieces of the training-data operators: scratch tables, checked broadcasts, Arrow passes."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import ship

#: Rows of (doc_id) that a broadcast may hold; above this the join shuffles instead.
BROADCAST_ROWS = 1_000_000
#: Rows that a Python worker takes apart at a time.
SLICE = 1024


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir; a local folder only for a local master."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="vecstat-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


class Scratch:
    """Intermediate Parquet tables of one operator run. Writing one cuts the lineage: a lost
    executor costs the recomputation of unfinished stages only."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root = ship(spark), f"{scratch_root(spark)}/vecstat-{uuid.uuid4().hex}"

    def land(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def arrow_pass(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema) -> DataFrame:
    """A narrow pass: Arrow batches, in slices that bound a worker's memory, give batches of `schema`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SLICE):
                if (out := fn(batch.slice(at, SLICE))) is not None:
                    yield out
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, schema)


def utf8(column: pa.Array) -> list[bytes]:
    """The values' UTF-8 bytes; null counts as empty."""
    return [v or b"" for v in column.cast(pa.binary()).to_pylist()]


def free_name(df: DataFrame, name: str = "_key") -> str:
    """A column name that df does not have."""
    while name in df.columns:
        name = f"_{name}"
    return name


def text_hash(column: str) -> Column:
    """Tells apart the texts of rows that share an id; null counts as empty."""
    return F.xxhash64(F.coalesce(F.col(column).cast("string"), F.lit(""))).alias("text_hash")


def without_rows(docs: DataFrame, gone: DataFrame, mark: Column, id_col: str = "doc_id") -> DataFrame:
    """docs without the rows whose (id, mark) are in `gone`, whose columns those are; a null id equals a
    null id. `gone` is broadcast when a count shows it has few rows, and shuffled otherwise."""
    few = gone.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    id_name, mark_name = free_name(docs), free_name(docs, "_mark")
    gone = gone.select(F.col(gone.columns[0]).alias(id_name), F.col(gone.columns[1]).alias(mark_name)).distinct()
    same = F.col(id_col).cast("long").eqNullSafe(F.col(id_name)) & (mark == F.col(mark_name))
    return docs.join(F.broadcast(gone) if few else gone.hint("merge"), same, "left_anti")


def is_held_out(doc_id: Column) -> Column:
    """The fifth of documents never learnt from: crc32 of the id as text, modulo 5, is 0."""
    return F.crc32(doc_id.cast("string")) % 5 == 0


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_class: int, held_out: bool | None = False) -> list[tuple[int, str, int]]:
    """(doc_id, text, label) of at most `per_class` labelled documents of each class, chosen by a hash
    of the id among those not held out. `per_class` bounds what reaches the driver; whole texts."""
    marked = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull())
    if held_out is not None:
        marked = marked.where(is_held_out(F.col("doc_id")) == held_out)
    marked = marked.groupBy("doc_id").agg(F.max(label).cast("int").alias("_y"))
    chosen = None
    for y in (0, 1):
        part = marked.where(F.col("_y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class)
        chosen = part if chosen is None else chosen.unionByName(part)
    few = chosen.withColumnRenamed("doc_id", "_id")
    rows = docs.select("doc_id", "text").join(F.broadcast(few), F.col("doc_id") == F.col("_id")).select("doc_id", "text", "_y").collect()
    return sorted((r[0], r[1] or "", r[2]) for r in rows)
