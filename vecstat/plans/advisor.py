"""Physical design hints from the size of a table and how often a pipeline reads it."""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..metrics import plan_text


@dataclass(frozen=True)
class Advice:
    action: str
    reason: str


MEMORY_BYTES = 8 << 30


def advise(size_bytes: int, reads: int, fmt: str = "parquet", join_key: str | None = None, iterative: bool = False, memory_bytes: int = MEMORY_BYTES) -> Advice:
    if reads <= 1:
        return Advice("leave external", "read once: landing costs more than it saves")
    if fmt in ("csv", "json", "text"):
        return Advice("land", f"{reads} reads of a text format: one columnar copy serves them all")
    if join_key and reads >= 3 and size_bytes > memory_bytes:
        return Advice("bucket", f"joined {reads} times on {join_key} and too large for memory: bucketing saves each shuffle")
    if iterative and size_bytes <= memory_bytes:
        return Advice("persist", f"{reads} passes over {size_bytes >> 20} MB that fit in memory")
    return Advice("leave", "columnar already; scans are pruned")


def reuse_counts(df: DataFrame) -> dict[str, int]:
    """How often each file location occurs in a plan."""
    out: dict[str, int] = {}
    for place in re.findall(r"InMemoryFileIndex\([^)]*\)\[([^\],]*)", plan_text(df, "simple")):
        out[place] = out.get(place, 0) + 1
    return out
