"""What a plan costs: scans and exchanges of a plan, and what the executed plan counted."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


def plan_nodes(df: DataFrame) -> dict[str, int]:
    """How often each kind of node stands in the physical plan."""
    text = plan_text(df, "simple")
    found: dict[str, int] = {}
    for name in re.findall(r"^[\s:+\-*]*(?:\(\d+\) )?([A-Z]\w+)", text, re.M):
        found[name] = found.get(name, 0) + 1
    return found


def passes(df: DataFrame) -> int:
    """Scans of files in one execution."""
    return len(re.findall(r"FileScan|BatchScan", plan_text(df, "simple")))


def pushed(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", plan_text(df, "simple"))


def seconds(f, *args, **kw) -> tuple[float, object]:
    t = time.time()
    out = f(*args, **kw)
    return time.time() - t, out


def _children(node):
    name = node.getClass().getSimpleName()
    if name == "AdaptiveSparkPlanExec":
        return [node.executedPlan()]
    if name.endswith("QueryStageExec"):
        return [node.plan()]
    kids = node.children()
    return [kids.apply(i) for i in range(kids.size())]


def executed(df: DataFrame) -> dict[str, int]:
    """Runs the plan and adds up what its nodes counted: scans, files opened, bytes and rows read from files,
    rows and bytes written to exchanges, rows that joins and explosions put out. A reused exchange counts once."""
    execution = df._jdf.queryExecution()
    execution.toRdd().count()
    total = dict.fromkeys(("scans", "files", "bytes_read", "rows_read", "exchanges", "rows_exchanged", "bytes_exchanged", "rows_joined", "rows_generated"), 0)

    def value(node, name: str) -> int:
        found = node.metrics().get(name)
        return max(0, found.get().value()) if found.isDefined() else 0

    def visit(node) -> None:
        kind = node.getClass().getSimpleName()
        if kind in ("FileSourceScanExec", "BatchScanExec"):
            total["scans"] += 1
            for key, name in (("files", "numFiles"), ("bytes_read", "filesSize"), ("rows_read", "numOutputRows")):
                total[key] += value(node, name)
        if kind == "ShuffleExchangeExec":
            total["exchanges"] += 1
            for key, name in (("rows_exchanged", "shuffleRecordsWritten"), ("bytes_exchanged", "shuffleBytesWritten")):
                total[key] += value(node, name)
        if kind == "GenerateExec" or kind.endswith("JoinExec"):
            total["rows_generated" if kind == "GenerateExec" else "rows_joined"] += value(node, "numOutputRows")
        if not kind.startswith("ReusedExchange"):
            for child in _children(node):
                visit(child)

    visit(execution.executedPlan())
    return total


def transpose_cells(n_rows: int, k: int, method: str) -> int:
    """Cells read into the grouping of a dense transpose: each row once, or one copy for each column."""
    return n_rows * k if method == "cells" else n_rows * k * k
