"""Staging, production, reporting and sandboxes as databases, with advisory rights."""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LAYERS = ("staging", "production", "reporting")
#: Who may write where. Plain Spark grants nothing, so the wrapper only advises.
WRITERS = {"staging": {"engineer", "analyst"}, "production": {"engineer"}, "reporting": {"engineer"}}


#: Versions of a table that a writer leaves for readers that opened them.
KEPT = 2


class PolicyError(PermissionError):
    pass


class Layers:
    def __init__(self, spark: SparkSession, prefix: str = "", role: str = "engineer", user: str = "me"):
        self.spark, self.prefix, self.role, self.user = spark, prefix, role, user
        self._known: dict[str, list[str]] = {}

    def name(self, layer: str) -> str:
        return f"{self.prefix}{layer}"

    def ensure(self) -> Layers:
        for layer in LAYERS:
            self.spark.sql(f"CREATE DATABASE IF NOT EXISTS {self.name(layer)}")
        return self

    def sandbox(self) -> str:
        """The user's own database, writable by the user alone."""
        name = self.name(f"sandbox_{self.user}")
        self.spark.sql(f"CREATE DATABASE IF NOT EXISTS {name}")
        return name

    def _may_write(self, layer: str) -> None:
        if layer in WRITERS and self.role not in WRITERS[layer]:
            raise PolicyError(f"{self.role} does not write to {layer}")

    def write(self, df: DataFrame, layer: str, table: str) -> DataFrame:
        """A table of the layer. The data are written aside as a version of their own, then one change of the
        catalogue makes the name point there: readers see the old version or the new one, whole."""
        self._may_write(layer)
        database = self.sandbox() if layer == "sandbox" else self.name(layer)
        version = f"{database}.{table}__{uuid.uuid4().hex[:12]}"
        df.write.saveAsTable(version)
        self.spark.sql(f"CREATE OR REPLACE VIEW {database}.{table} AS SELECT * FROM {version}")
        for old in self.spark.catalog.listTables(database, f"{table}__*"):
            if not version.endswith(f".{old.name}") and old.name not in self._known.get(f"{database}.{table}", [])[-KEPT + 1 :]:
                self.spark.sql(f"DROP TABLE IF EXISTS {database}.{old.name}")
        self._known.setdefault(f"{database}.{table}", []).append(version.rpartition(".")[2])
        return self.spark.table(f"{database}.{table}")

    def table(self, layer: str, table: str) -> DataFrame:
        return self.spark.table(f"{self.sandbox() if layer == 'sandbox' else self.name(layer)}.{table}")

    def promote(self, source: DataFrame, layer: str, table: str, keys: list[str], evolve: bool = False) -> DataFrame:
        """Publishes a table into a layer once its keys are present and unique, in one step. Where the table
        exists, its columns and types must be the same unless `evolve`."""
        full = f"{self.sandbox() if layer == 'sandbox' else self.name(layer)}.{table}"
        if not evolve and self.spark.catalog.tableExists(full):
            now, new = dict(self.spark.table(full).dtypes), dict(source.dtypes)
            if now != new:
                raise ValueError(f"{full} has other columns or types: {sorted(set(now.items()) ^ set(new.items()))}")
        bad = source.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where(" OR ".join(["n > 1", *(f"{k} IS NULL" for k in keys)])).limit(1).count()
        if bad:
            raise ValueError(f"keys {keys} are null or repeat")
        return self.write(source, layer, table)

    def publish_report(self, df: DataFrame, table: str, sort: list[str], files: int = 1) -> DataFrame:
        """A small static aggregate in few sorted files."""
        return self.write(df.repartitionByRange(files, *sort).sortWithinPartitions(*sort), "reporting", table)

    def experiment_log(self, name: str, params: dict, rows: int, result_table: str) -> None:
        full = f"{self.sandbox()}.experiment_log"
        row = [(name, json.dumps(params, sort_keys=True), rows, result_table)]
        self.spark.createDataFrame(row, "name string, params string, rows long, result_table string").withColumn("started", F.current_timestamp()).write.mode("append").saveAsTable(full)
