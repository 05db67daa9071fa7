"""Shape features of a text, as one array expression."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SHAPES = ["log_length", "distinct_words", "mean_word", "letters", "symbols", "distinct_lines"]


def shape_vector(text: str) -> Column:
    t = F.coalesce(F.col(text), F.lit(""))
    n = F.greatest(F.char_length(t), F.lit(1)).cast("double")
    words = F.filter(F.split(t, r"\s+"), lambda w: w != "")
    count = F.greatest(F.size(words), F.lit(1)).cast("double")
    lines = F.split(t, "\n")
    return F.array(
        F.log1p(n), F.size(F.array_distinct(words)) / count, n / count,
        F.char_length(F.regexp_replace(t, r"[^\p{L}]", "")) / n, F.char_length(F.regexp_replace(t, r"[^#$%&*!|]", "")) / n,
        F.size(F.array_distinct(lines)) / F.size(lines).cast("double"),
    )
