"""External files attached in place, landed, unloaded and reported on; bad records are kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def attach(spark: SparkSession, name: str, fmt: str, path: str, schema: T.StructType | str, **options) -> DataFrame:
    """A view over raw files, read when queried. Rows that don't parse keep their text in _corrupt_record."""
    declared = schema if isinstance(schema, T.StructType) else T._parse_datatype_string(schema)
    if fmt in ("csv", "json") and "_corrupt_record" not in declared.fieldNames():
        declared = T.StructType([*declared.fields, T.StructField("_corrupt_record", T.StringType())])
    reader = spark.read.schema(declared).format(fmt).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt_record").options(**options)
    df = reader.load(path)
    df.createOrReplaceTempView(name)
    return df


def clean(df: DataFrame) -> DataFrame:
    return df.where(F.col("_corrupt_record").isNull()).drop("_corrupt_record") if "_corrupt_record" in df.columns else df


def load_files(df: DataFrame, path: str, mode: str = "land", **options) -> DataFrame:
    """'view' streams external rows through; 'land' writes them as Parquet first. Splittable files give a
    task each, so no node is a funnel."""
    if mode == "view":
        return df
    df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def unload(df: DataFrame, fmt: str, path: str, max_rows: int = 0, partition_by: list[str] | None = None, **options) -> None:
    w = df.write.format(fmt).options(**options)
    if max_rows:
        w = w.option("maxRecordsPerFile", max_rows)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def preview(df: DataFrame, limit: int = 20) -> list:
    """A few transformed rows of an external table. Only narrow plans stop early; a plan with an exchange
    reads everything first."""
    return df.limit(limit).collect()


def quality_report(df: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(column, n, nulls, nans, distinct_approx) for each column, and a row key(...) with surplus rows."""
    kinds = dict(df.dtypes)
    parts = []
    for c in df.columns:
        nan = F.count_if(F.isnan(F.col(c))) if kinds[c] in ("double", "float") else F.lit(0).cast("long")
        parts += [F.count_if(F.col(c).isNull()).alias(f"u_{c}"), nan.alias(f"a_{c}"), F.approx_count_distinct(c).alias(f"d_{c}")]
    row = df.agg(F.count(F.lit(1)).alias("n"), *parts).first()
    rows = [(c, row["n"], row[f"u_{c}"], row[f"a_{c}"], row[f"d_{c}"]) for c in df.columns]
    if keys:
        surplus = df.groupBy(*keys).agg((F.count(F.lit(1)) - 1).alias("s")).agg(F.coalesce(F.sum("s"), F.lit(0))).first()[0]
        rows.append((f"key({', '.join(keys)})", row["n"], surplus, 0, row["n"] - surplus))
    return df.sparkSession.createDataFrame(rows, "column string, n long, nulls long, nans long, distinct_approx long")


class FeedSource(DataSource):
    """A simulated service feed: option `files` has the Parquet files of readings that the service holds, by
    URI, one to a line; each is a parallel part."""

    @classmethod
    def name(cls) -> str:
        return "vecstat_feed"

    def schema(self) -> str:
        return "reading long, sensor int, level double"

    def reader(self, schema):
        return FeedReader(self.options.get("files", "").split())


class FeedReader(DataSourceReader):
    def __init__(self, files: list[str]):
        self.files = files

    def partitions(self):
        return [InputPartition(f) for f in self.files]

    def read(self, partition):
        import pyarrow.parquet as pq
        from pyarrow import fs

        store, path = fs.FileSystem.from_uri(partition.value)
        with store.open_input_file(path) as f:
            yield from pq.ParquetFile(f).iter_batches(columns=["reading", "sensor", "level"])
