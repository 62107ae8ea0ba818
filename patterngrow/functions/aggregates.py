"""Aggregates and scalar functions over Arrow arrays, where SQL has no built-in form."""

from __future__ import annotations

import heapq

import pandas as pd
import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql import types as T


def bounded_topk(k: int):
    """Grouped aggregate of (pattern text, support): the best ``k`` texts, by support and then by text."""

    @F.pandas_udf(T.ArrayType(T.StringType()))
    def best(pattern: pd.Series, support: pd.Series) -> list:
        return [p for _, p in heapq.nsmallest(k, zip((-support).tolist(), pattern.tolist()))]

    return best


@F.arrow_udf(T.LongType())
def common_items(a: pa.Array, b: pa.Array) -> pa.Array:
    """Number of items that two lists share; null for a null list."""
    return pa.array([None if x is None or y is None else len(set(x) & set(y)) for x, y in zip(a.to_pylist(), b.to_pylist())], pa.int64())
