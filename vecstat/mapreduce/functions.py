"""Map and reduce functions that configurations may name."""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pandas as pd

WORD = re.compile(r"[a-z]+")


def words_map(row: dict):
    for word, n in Counter(WORD.findall((row["text"] or "").lower())).items():
        yield word, n


def sum_combine(frame: pd.DataFrame) -> pd.DataFrame:
    return frame.groupby(frame.columns[0], as_index=False, sort=False).sum()


def sum_reduce(key, frame: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({frame.columns[0]: [key], frame.columns[1]: [frame.iloc[:, 1].sum()]})


def gram_map(row: dict):
    """Products of (1, quantity, discount, tax, price): the summation form of least squares."""
    x = np.array([1.0, row["l_quantity"], row["l_discount"], row["l_tax"], row["l_extendedprice"]])
    for i in range(5):
        for j in range(i, 5):
            yield 5 * i + j, float(x[i] * x[j])
