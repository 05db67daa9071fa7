"""Which layout suits an operation: rules with reasons, and handles that hold a matrix in several."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..storage import landed
from .matrix import CoordMatrix, RowMatrix

SMALL_BYTES, WIDE, DENSE, BLOCK_SIDE = 64 << 20, 4096, 0.10, 1024


@dataclass(frozen=True)
class Choice:
    layout: str
    method: str
    reason: str


def choose_layout(op: str, n: int, k: int, nnz: int | None = None, other_bytes: int | None = None) -> Choice:
    density = 1.0 if nnz is None or not n * k else nnz / (n * k)
    if op == "rmatvec":
        return Choice("row", "rmatvec", "u'A is a weighted sum of rows; no transpose is built")
    if op == "matmul" and density < DENSE:
        return Choice("coord", "join", f"density {density:.3f} is under {DENSE}: zeros are never joined")
    if op == "matmul" and other_bytes is not None and other_bytes <= SMALL_BYTES:
        return Choice("row", "matmul_small", "the other side fits a broadcast")
    if op == "matmul":
        return Choice("block", "blocks", f"both sides large and dense: blocks of {BLOCK_SIDE}")
    if op == "transpose":
        return Choice("coord", "swap", "in coordinates a transpose only renames columns")
    if op in ("matvec", "gram", "add", "scale") and k <= WIDE:
        return Choice("row", op, f"width {k} is at most {WIDE}: rows hold whole vectors")
    return Choice("coord", op, f"width {k} is over {WIDE}")


@dataclass
class MatrixHandle:
    """One matrix under several layouts, each a table of its own and a view name__layout."""

    name: str
    source: RowMatrix
    layouts: dict[str, DataFrame] = field(default_factory=dict)

    def materialize(self, layouts: list[str]) -> MatrixHandle:
        for layout in layouts:
            made = {"row": lambda: self.source.df, "row_t": lambda: self.source.transpose().df, "coord": lambda: self.source.to_coord().df, "coord_t": lambda: self.source.to_coord().T.df}[layout]()
            self.layouts[layout] = landed(made, f"{self.name}-{layout}")
            self.layouts[layout].createOrReplaceTempView(f"{self.name}__{layout}")
        return self

    def row(self) -> RowMatrix:
        return RowMatrix(self.layouts.get("row", self.source.df))

    def coord(self) -> CoordMatrix:
        return CoordMatrix(self.layouts["coord"]) if "coord" in self.layouts else self.source.to_coord()
