"""Map and reduce functions beside SQL: Arrow streams in and out, chained stages, shredding."""

from __future__ import annotations

import importlib
import json
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import landed

#: Modules whose functions a configuration may name.
ALLOWED = ["vecstat.mapreduce.functions"]

Mapper = Callable[[dict], Iterable[tuple]]
Combiner = Callable[[pd.DataFrame], pd.DataFrame]


def piped(df: DataFrame, command: list[str], schema: str) -> DataFrame:
    """A map in any language: each task starts the command, writes its rows to it as tab-separated text and
    reads rows of `schema` from what it prints. A command that fails fails the task."""
    names = [c.split()[0] for c in schema.split(",")]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import io
        import subprocess

        for frame in frames:
            text = frame.to_csv(sep="\t", header=False, index=False)
            out = subprocess.run(command, input=text, capture_output=True, text=True, check=True).stdout
            if out:
                yield pd.read_csv(io.StringIO(out), sep="\t", header=None, names=names, keep_default_na=False)

    return df.mapInPandas(run, schema)


@dataclass
class MapReduce:
    """map: a row (dict) to rows of map_schema, whose first column is the key; or SQL text with {input}.
    reduce: (key, frame) to a frame of reduce_schema; or SQL text. combine: frame to frame of map_schema, run
    in the map task, for sums and the like. ordered_by: columns in whose order map sees the rows of a key."""

    map: Mapper | str
    map_schema: str
    reduce: Callable[[Any, pd.DataFrame], pd.DataFrame] | str | None = None
    reduce_schema: str | None = None
    combine: Combiner | None = None
    #: combine alone reduces (sums and the like): keys meet sorted in partitions, without a call for each key
    associative: bool = False
    key: str | None = None
    ordered_by: list[str] | None = None

    def run(self, df: DataFrame) -> DataFrame:
        spark = df.sparkSession
        if self.ordered_by:
            df = df.repartition(F.col(self.ordered_by[0])).sortWithinPartitions(*self.ordered_by)
        if isinstance(self.map, str):
            mapped = spark.sql(self.map, input=df) if "{input}" in self.map else df.selectExpr(*[self.map])
        else:
            names = [c.split()[0] for c in self.map_schema.split(",")]
            mapper, combiner = self.map, self.combine

            def run_map(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
                for frame in frames:
                    out = pd.DataFrame([row for record in frame.to_dict("records") for row in mapper(record)], columns=names)
                    if len(out):
                        yield combiner(out) if combiner else out

            mapped = df.mapInPandas(run_map, self.map_schema)
        if self.associative and self.combine:
            return self._combined(mapped)
        if self.reduce is None:
            return mapped
        if isinstance(self.reduce, str):
            return spark.sql(self.reduce, input=mapped)
        reducer = self.reduce
        return mapped.groupBy(self.key or mapped.columns[0]).applyInPandas(lambda key, frame: reducer(key[0], frame), self.reduce_schema)


    def _combined(self, mapped: DataFrame) -> DataFrame:
        key, combiner = self.key or mapped.columns[0], self.combine

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            carried = None  # the last key's row, whose rows may go on in the next frame
            for frame in frames:
                whole = combiner(frame if carried is None else pd.concat([carried, frame], ignore_index=True))
                last = whole[key] == frame[key].iloc[-1]
                carried = whole[last]
                yield whole[~last]
            if carried is not None:
                yield carried

        return mapped.repartition(key).sortWithinPartitions(key).mapInPandas(run, self.map_schema)


def named(name: str) -> Any:
    """A function by dotted name, from the allowed modules only."""
    module, _, attribute = name.rpartition(".")
    if module not in ALLOWED:
        raise ValueError(f"{module} is not among the allowed modules {ALLOWED}")
    return getattr(importlib.import_module(module), attribute)


def source(spark: SparkSession, spec: dict) -> DataFrame:
    if "table" in spec or "view" in spec:
        return spark.table(spec.get("table") or spec["view"])
    return spark.read.format(spec.get("format", "parquet")).options(**spec.get("options", {})).load(spec["file"])


def sink(df: DataFrame, spec: dict) -> DataFrame:
    if "table" in spec:
        df.write.mode(spec.get("mode", "overwrite")).saveAsTable(spec["table"])
    elif "file" in spec:
        df.write.format(spec.get("format", "parquet")).mode(spec.get("mode", "errorifexists")).save(spec["file"])
    elif "view" in spec:
        df.createOrReplaceTempView(spec["view"])
    elif spec.get("console"):
        df.show(spec.get("rows", 20), truncate=False)
    return df


def run_config(spark: SparkSession, config: str | dict) -> DataFrame:
    """Runs stages from JSON: {"input": {...}, "stages": [{"sql": ...} | {"map": name, "map_schema": ...,
    "reduce": name, "reduce_schema": ..., "combine": name, "materialize": true}], "output": {...}}."""
    spec = json.loads(config) if isinstance(config, str) else config
    df = source(spark, spec["input"])
    for k, stage in enumerate(spec["stages"]):
        if "sql" in stage:
            df = spark.sql(stage["sql"], input=df)
        else:
            get = lambda key: named(stage[key]) if stage.get(key) else None  # noqa: B023, E731
            df = MapReduce(get("map"), stage["map_schema"], get("reduce"), stage.get("reduce_schema"), get("combine"), stage.get("associative", False), stage.get("key"), stage.get("ordered_by")).run(df)
        if stage.get("materialize"):
            df = landed(df, f"stage-{k}")
    return sink(df, spec.get("output", {}))


class Pipeline:
    """Steps (name, DataFrame -> DataFrame), lazy but for those named in `materialize`."""

    def __init__(self, steps: list[tuple[str, Callable[[DataFrame], DataFrame]]], materialize: set[str] = frozenset()):
        self.steps, self.materialize = steps, set(materialize)

    def run(self, df: DataFrame) -> DataFrame:
        for name, step in self.steps:
            df = step(df)
            if name in self.materialize:
                df = landed(df, name)
        return df


def shred(df: DataFrame, outputs: dict[str, list]) -> dict[str, DataFrame]:
    """One input to many tables: each output is a list of columns over df, the last of which may explode.
    df is written once, so each output is a pruned scan of it."""
    base = landed(df, "shred")
    return {tag: base.select(*cols) for tag, cols in outputs.items()}
