"""Partitioned tables, layers, raw files, MapReduce, running estimates, streams, plans and the registry."""

import json
import uuid

import pytest
from pyspark.sql import functions as F

from vecstat import metrics, registry
from vecstat.baselines import baselines as B
from vecstat.functionals.mannwhitney import mann_whitney
from vecstat.linalg.layouts import MatrixHandle, choose_layout
from vecstat.linalg.matrix import RowMatrix
from vecstat.mapreduce.job import MapReduce, Pipeline, named, run_config
from vecstat.online.running import rare_first, running_mean
from vecstat.operators.joins import asof_join, interval_join, salted_join
from vecstat.plans.advisor import advise
from vecstat.regress.ols import ols
from vecstat.sources import external as X
from vecstat.streaming import events as S
from vecstat.warehouse.layers import Layers, PolicyError
from vecstat.warehouse.storage import PartitionedTable, StorageSpec, checksum

DATA = "/root/testdata/sf0.001"


@pytest.fixture
def table(spark, tmp_path):
    df = spark.range(100).select(F.format_string("%03d", "id").alias("k"), F.when(F.col("id") % 2 == 0, "a").otherwise("b").alias("s"), F.col("id").cast("double").alias("v"))
    t = PartitionedTable(spark, f"file://{tmp_path}/t", df.schema, "k", "s")
    t.load(df, [("000", "050"), ("050", "100")], ["a", "b"])
    return t, df


def test_partition_exclusion_and_formats(table):
    t, df = table
    assert len(t.parts()) == 4 and len(t.parts("000", "010")) == 2 and len(t.parts("000", "010", "a")) == 1
    before = checksum(t.scan())
    for part, spec in (("000:050:a", StorageSpec("append_row", "medium")), ("000:050:b", StorageSpec("heap")), ("050:100:a", StorageSpec("append_column", "most"))):
        t.migrate(part, spec)
    assert checksum(t.scan()) == before == checksum(df)
    assert t.scan("010", "012").count() == 2


def test_exchange_is_atomic(table):
    t, df = table
    old = t.snapshot()
    staged = t.scan("000", "050", "a").withColumn("v", F.lit(-1.0))
    t.exchange("000:050:a", staged)
    assert t.scan().where("v = -1").count() == 25 and old.scan().where("v = -1").count() == 0
    with pytest.raises(ValueError, match="outside partition"):
        t.exchange("000:050:a", df)
    assert t.scan().count() == 100
    with pytest.raises(RuntimeError, match="another writer"):
        t.manifest.publish([], 0)


def test_roll_off_and_drop(table):
    t, _ = table
    t.roll_off("050")
    assert t.scan().count() == 50 == t.archive().scan().count() and t.archive().scan().agg(F.max("k")).first()[0] == "049"
    t.drop("050:100:b")
    assert t.scan().count() == 25
    with pytest.raises(KeyError):
        t.drop("nothing")


def test_upsert_moves_rows_and_loses_none(table, spark):
    t, df = table
    rows = lambda *r: spark.createDataFrame(r, "k string, s string, v double")
    t.upsert(rows(("001", "b", 7.0), ("002", "a", 8.0)), ["k"])
    assert t.scan("001", "003").agg(F.sum("v")).first()[0] == 15 and t.scan().count() == 100
    t.upsert(rows(("003", "a", -3.0)), ["k"])  # to another sub-partition
    assert [tuple(r) for r in t.scan("003", "004").collect()] == [("003", "a", -3.0)] and t.scan().count() == 100
    t.upsert(rows(("095", "b", 4.0)), ["v"])  # a key that is not the partition's: the row with v = 4 moves
    assert t.scan("004", "005").count() == 0 and t.scan("095", "096").count() == 2 and t.scan().count() == 100
    before = t.manifest.version()
    for bad, why in ((rows(("200", "a", 1.0), ("001", "b", 2.0)), "outside"), (rows((None, "a", 1.0)), "outside"), (rows(("001", "b", 2.0), ("001", "b", 3.0)), "repeat")):
        with pytest.raises(ValueError, match=why):
            t.upsert(bad, ["k"])
    assert t.manifest.version() == before and t.scan().count() == 100


def test_update_in_place(table):
    t, _ = table
    with pytest.raises(ValueError, match="migrate it to heap"):
        t.update(F.col("v") < 3, {"v": F.lit(0.0)})
    for part in ("000:050:a", "000:050:b"):
        t.migrate(part, StorageSpec("heap"))
    old = t.snapshot()
    t.update(F.col("v") < 3, {"v": F.col("v") - 10})
    assert sorted(r["v"] for r in t.scan("000", "004").collect()) == [-10, -9, -8, 3] and old.scan().where("v < 0").count() == 0
    with pytest.raises(ValueError, match="leave partitions"):
        t.update(F.col("k") == "001", {"s": F.lit("a")})


def test_large_partitions_are_written_by_several_tasks(spark, tmp_path, monkeypatch):
    monkeypatch.setattr("vecstat.warehouse.storage.FILE_ROWS", 10)
    df = spark.range(100).select(F.lit("x").alias("k"), "id")
    t = PartitionedTable(spark, f"file://{tmp_path}/wide", df.schema, "k")
    t.load_list(df, ["x"])
    assert len(t.scan().select(F.input_file_name()).distinct().collect()) > 3 and checksum(t.scan()) == checksum(df)


def test_layers(spark):
    prefix = f"t{uuid.uuid4().hex[:8]}_"
    layers = Layers(spark, prefix).ensure()
    df = spark.range(5).withColumnRenamed("id", "k")
    assert layers.promote(df, "production", "k", ["k"]).count() == 5
    with pytest.raises(ValueError, match="repeat"):
        layers.promote(df.union(df), "production", "k2", ["k"])
    with pytest.raises(PolicyError):
        Layers(spark, prefix, "analyst").write(df, "production", "x")
    old = layers.table("production", "k")
    assert layers.promote(df.where("k < 3"), "production", "k", ["k"]).count() == 3 and old.count() == 5
    with pytest.raises(ValueError, match="other columns"):
        layers.promote(df.withColumn("x", F.lit(1)), "production", "k", ["k"])
    assert layers.promote(df.withColumn("x", F.lit(1)), "production", "k", ["k"], evolve=True).columns == ["k", "x"]
    layers.experiment_log("try", {"a": 1}, 5, "k")
    assert layers.table("sandbox", "experiment_log").first()["rows"] == 5


def test_raw_files(spark, tmp_path):
    (tmp_path / "in.json").write_text('{"a": 1}\n{"a": broken\n{"a": 3}\n')
    raw = X.attach(spark, "raw_in", "json", str(tmp_path / "in.json"), "a long")
    assert len(X.clean(raw).collect()) == 2 and len(spark.table("raw_in").collect()) == 3
    report = {r["column"]: r for r in X.quality_report(spark.createDataFrame([(1, None), (1, float("nan"))], "a long, b double"), ["a"]).collect()}
    assert report["b"]["nulls"] == 1 and report["b"]["nans"] == 1 and report["key(a)"]["nulls"] == 1


def test_map_reduce(spark, tmp_path):
    df = spark.createDataFrame([("a b a",), ("b",), (None,)], "text string")
    df.write.parquet(f"{tmp_path}/in")
    stage = {"map": "vecstat.mapreduce.functions.words_map", "map_schema": "word string, n long", "combine": "vecstat.mapreduce.functions.sum_combine"}
    reduce = {"reduce": "vecstat.mapreduce.functions.sum_reduce", "reduce_schema": "word string, n long"}
    for more in (reduce, {"associative": True}):
        config = {"input": {"file": f"{tmp_path}/in"}, "stages": [{**stage, **more, "materialize": True}, {"sql": "SELECT word, n FROM {input} WHERE n > 0"}], "output": {"view": "counts"}}
        assert dict(run_config(spark, json.dumps(config)).collect()) == {"a": 2, "b": 2}
    with pytest.raises(ValueError, match="allowed"):
        named("os.system")
    steps = Pipeline([("twice", lambda d: d.union(d)), ("count", lambda d: d.groupBy().count())], {"twice"})
    assert steps.run(df).first()[0] == 6
    assert MapReduce("SELECT text FROM {input} WHERE text IS NOT NULL", "text string").run(df).count() == 2


def test_running_mean_ends_at_the_mean(spark):
    df = spark.range(1000).select("id", F.sqrt("id").alias("v"), (F.col("id") < 5).alias("g"))
    out = running_mean(df, "id", "v", 5).orderBy("step").collect()
    assert out[-1]["n"] == 1000 and out[-1]["mean"] == pytest.approx(df.agg(F.avg("v")).first()[0]) and out[-1]["half_width"] == 0
    early = rare_first(df, "id", "g", 10)
    assert early.where("g").agg(F.max("step")).first()[0] <= 2 and early.count() == 1000


def test_joins(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, t int")
    right = spark.createDataFrame([(1, 2, "x"), (1, 5, "y")], "k int, at int, v string")
    got = {(r["k"], r["t"]): r["v"] for r in asof_join(left, right, "k", "t", "at", ["v"]).collect()}
    assert got == {(1, 1): None, (1, 5): "y", (2, 9): None}
    assert {(r["k"], r["t"]): r["v"] for r in asof_join(left, right, "k", "t", "at", ["v"], strict=True).collect()}[1, 5] == "x"
    bands = spark.createDataFrame([(0, 0.0, 2.5), (1, 2.5, 7.0)], "b int, lo double, hi double")
    points = spark.createDataFrame([(0.0,), (2.5,), (6.9,), (7.0,)], "p double")
    assert sorted((r["p"], r["b"]) for r in interval_join(points, bands, "p", "lo", "hi", 1.0).collect()) == [(0.0, 0), (2.5, 1), (6.9, 1)]
    hot = spark.range(50).select(F.lit(1).alias("k"), "id")
    assert salted_join(hot, spark.createDataFrame([(1, "z")], "k int, z string"), "k").count() == 50


def test_layout_rules(spark):
    assert choose_layout("matmul", 1000, 1000, nnz=10).layout == "coord"
    assert choose_layout("matmul", 1000, 10, other_bytes=80).method == "matmul_small"
    assert choose_layout("matmul", 10**6, 10**5, other_bytes=1 << 40).layout == "block"
    assert choose_layout("rmatvec", 10, 10).method == "rmatvec"
    m = RowMatrix(spark.createDataFrame([(0, [1.0, 2.0]), (1, [3.0, 4.0])], "row_id long, vector array<double>"))
    h = MatrixHandle("m", m).materialize(["row", "row_t", "coord"])
    assert spark.table("m__row_t").count() == 2 and h.coord().trace() == 5


def test_advice():
    assert advise(1 << 20, 1).action == "leave external"
    assert advise(1 << 20, 3, "csv").action == "land"
    assert advise(1 << 40, 5, join_key="k").action == "bucket"
    assert advise(1 << 20, 9, iterative=True).action == "persist"


def test_plans(spark):
    li = spark.read.parquet(f"{DATA}/lineitem.parquet")
    from vecstat.linalg import gram as G

    cols = [F.col(c) for c in ("l_quantity", "l_discount", "l_extendedprice")]
    one = li.agg(*G.sum_exprs(cols))
    text = metrics.plan_text(one)
    assert metrics.passes(one) == 1 and "l_shipdate" not in text.split("ReadSchema")[1].split("\n")[0]
    assert any("l_quantity" in p for p in metrics.pushed(li.where("l_quantity > 49").select("l_tax")))
    assert metrics.plan_nodes(one).get("HashAggregate") == 2
    assert metrics.transpose_cells(10, 4, "series") == 4 * metrics.transpose_cells(10, 4, "cells")


def test_extract_equals_engine(spark):
    li = spark.read.parquet(f"{DATA}/lineitem.parquet")
    x = ["l_quantity", "l_discount"]
    out = B.extract_ols(li, "l_extendedprice", x)
    assert out["beta"] == pytest.approx(ols(li, "l_extendedprice", x).beta, rel=1e-6)
    with pytest.raises(MemoryError):
        B.extract_ols(li, "l_extendedprice", x, max_rows=10)
    assert B.sampled_ols(li, "l_extendedprice", x, "l_orderkey", 0.3)["rows"] < out["rows"]


def test_stream_restart_counts_once(spark):
    stream = S.event_stream(spark, DATA)
    run = S.RunningGram(spark, ["user_id", "value"])
    batch = spark.read.parquet(f"{DATA}/events.parquet")
    run.merge(batch, 0)
    run.merge(batch, 0)
    assert run.state().n == batch.count() and stream.isStreaming


def test_registry(spark):
    assert len(registry.describe_methods()) == len(registry.METHODS) >= 35
    names = registry.register_all(spark)
    assert "mann_whitney" in names and "ols_coef" in names
    df = spark.createDataFrame([(1.0, [1.0]), (2.0, [2.0]), (2.0, [3.0])], "y double, v array<double>")
    df.createOrReplaceTempView("xy")
    coef, r2 = spark.sql("SELECT ols_coef(y, v), ols_r2(y, v) FROM xy").first()
    assert coef == pytest.approx([2 / 3, 0.5]) and r2 == pytest.approx(0.75)
    spark.createDataFrame([("A", 1.0), ("A", 2.0), ("B", 2.0), ("B", 3.0)], "s string, v double").createOrReplaceTempView("sv")
    found = spark.sql("SELECT * FROM mann_whitney(TABLE(sv) WITH SINGLE PARTITION) ORDER BY sample").collect()
    assert [(r["sample"], r["n"], r["rank_sum"], r["u"]) for r in found] == [("A", 2, 3.5, 0.5), ("B", 2, 6.5, 3.5)]
    whole = {r["sample"]: r for r in mann_whitney(spark.table("sv"), "s", "v").collect()}
    assert all((r["z"], r["p"]) == pytest.approx((whole[r["sample"]]["z"], whole[r["sample"]]["p"])) for r in found)
    assert registry.call("z_score", df=df, col="y", mu=1, sd=1).count() == 3
