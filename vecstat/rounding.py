"""Values that two engines print alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def stable(col: Column | str, digits: int = 6) -> Column:
    """The value as a double rounded to `digits` decimals, without a negative zero."""
    c = F.col(col) if isinstance(col, str) else col
    return F.round(c.cast("double"), digits) + F.lit(0.0)
