"""Vectorised functions that SQL lacks."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F


def _and_count(maps: pd.Series) -> pd.Series:
    """Bits set in the intersection of bitmaps of equal length."""
    out = np.empty(len(maps), np.int64)
    for i, row in enumerate(maps):
        acc = np.frombuffer(row[0], np.uint8)
        for b in row[1:]:
            acc = acc & np.frombuffer(b, np.uint8)
        out[i] = int(np.bitwise_count(acc).sum())
    return pd.Series(out)


def _gini(values: pd.Series) -> float:
    """Inequality of loads: 0 when all are equal."""
    x = np.sort(values.to_numpy(dtype=float))
    n, total = len(x), x.sum()
    return 0.0 if not n or total == 0 else float((2 * np.arange(1, n + 1) - n - 1) @ x / (n * total))


def and_count(maps):
    return F.pandas_udf(_and_count, "long")(maps)


def gini(values):
    return F.pandas_udf(_gini, "double")(values)


class _Pairs:
    def eval(self, items: list[int]):
        for a, left in enumerate(items):
            for right in items[a + 1 :]:
                yield left, right


def pairs_of():
    """Table function: every pair of a basket's items, ids ascending."""
    return F.udtf(_Pairs, returnType="i1 int, i2 int")
