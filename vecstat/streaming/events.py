"""Windows, sessions, late rows and running states over the events as a file stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..session import ship
from ..storage import new_folder
from ..tables import load


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events*.parquet as a stream; ts becomes a timestamp, which watermarks need."""
    schema = load(spark, sf_dir, "events").schema
    return ship(spark).readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """The final content of a streaming aggregate: everything that is there is processed, batch by batch,
    into Parquet; in complete mode the last batch's table counts."""
    spark = stream.sparkSession
    out, marks = new_folder(spark, "stream"), new_folder(spark, "marks")

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id:09d}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(out)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    folders = sorted(s.getPath().toString() for s in fs.listStatus(root)) if fs.exists(root) else []
    if not folders:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(folders[-1]) if mode == "complete" else spark.read.schema(stream.schema).parquet(*folders)


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    w = F.window("ts", width)
    return stream.withWatermark("ts", "1 hour").groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "event_type", "n", "total")


def sliding(stream: DataFrame, width: str = "1 day", slide: str = "6 hours") -> DataFrame:
    return stream.groupBy(F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("window.start").alias("start"), "n", "total")


def sessions(stream: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(stream: DataFrame) -> DataFrame:
    return stream.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"])


def with_static(stream: DataFrame, static: DataFrame, stream_key: str, static_key: str) -> DataFrame:
    """The stream beside a table: an inner join of each micro-batch."""
    return stream.join(static, stream[stream_key] == static[static_key])


def user_state(stream: DataFrame) -> DataFrame:
    """(user_id, n, total, squares): running sums kept for each user over all micro-batches, a row for each
    user that a batch touches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def run(key, frames, state):
        n, total, squares = state.get if state.exists else (0, 0.0, 0.0)
        for f in frames:
            n, total, squares = n + len(f), total + float(f["value"].sum()), squares + float((f["value"] ** 2).sum())
        state.update((n, total, squares))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "total": [total], "squares": [squares]})

    shape = "n long, total double, squares double"
    return stream.select("user_id", "value").groupBy("user_id").applyInPandasWithState(run, f"user_id long, {shape}", shape, "update", GroupStateTimeout.NoTimeout)


def late_rows(df: DataFrame, order: str, time: str, delay: str, span: int = 10_000) -> DataFrame:
    """One row, n_late: rows that arrive (in order of an integer column) more than `delay` behind the
    greatest time before them. Ranges of arrivals are windows of their own; the ranges' maxima carry over
    between them by a second level of ranges, so no window holds all rows, nor all ranges of a long feed."""
    ranged = df.select(F.floor(F.col(order) / span).alias("r"), F.col(order).alias("o"), F.col(time).cast("timestamp").alias("t"))
    tops = ranged.groupBy("r").agg(F.max("t").alias("top")).withColumn("rr", F.floor(F.col("r") / span))
    high = tops.groupBy("rr").agg(F.max("top").alias("high"))
    before = lambda part, by: Window.partitionBy(part).orderBy(by).rowsBetween(Window.unboundedPreceding, -1)
    # one row for every span^2 arrivals: these few are one window
    first = high.select(F.col("rr").alias("_rr"), F.max("high").over(before(F.lit(1), "rr")).alias("_first"))
    later = lambda a, b: F.greatest(F.coalesce(a, b), F.coalesce(b, a))
    carried = tops.join(first, tops["rr"] == first["_rr"]).select(F.col("r").alias("_r"), later(F.max("top").over(before("rr", "r")), F.col("_first")).alias("carried"))
    seen = ranged.join(carried, ranged["r"] == carried["_r"]).withColumn("seen", later(F.max("t").over(before("r", "o")), F.col("carried")))
    return seen.agg(F.count_if(F.col("t") < F.col("seen") - F.expr(f"INTERVAL {delay}")).alias("n_late"))


class RunningGram:
    """Sums of products kept over micro-batches. A batch's state replaces any earlier one of its id, so a
    batch that runs again after a failure counts once."""

    def __init__(self, spark: SparkSession, cols: list[str]):
        self.spark, self.cols, self.folder = spark, cols, new_folder(spark, "gram")

    def merge(self, batch: DataFrame, batch_id: int) -> None:
        from ..linalg import gram as G

        cols = [F.col(c).cast("double") for c in self.cols]
        batch.where(G.used_rows(cols)).agg(*G.sum_exprs(cols)).write.mode("overwrite").parquet(f"{self.folder}/batch={batch_id}")

    def state(self):
        import numpy as np

        from ..linalg import gram as G

        k = len(self.cols)
        stored = self.spark.read.option("basePath", self.folder).parquet(f"{self.folder}/batch=*").drop("batch")
        return G.from_row(stored.agg(*(F.sum(c).alias(c) for c in stored.columns)).first(), k, np.zeros(k))


def stream_fit(stream: DataFrame, cols: list[str]):
    """Least squares of the last column on the others after the stream is drained."""
    from ..regress.ols import from_gram

    run = RunningGram(stream.sparkSession, cols)
    query = stream.writeStream.option("checkpointLocation", new_folder(stream.sparkSession, "marks")).trigger(availableNow=True).foreachBatch(run.merge).start()
    query.awaitTermination()
    return from_gram(run.state(), cols[:-1], True)
