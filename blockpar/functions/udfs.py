"""Functions for SQL: registered by name, vectorised where they run in Python."""

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def bucket_of(values: pd.Series, pivots: pd.Series) -> pd.Series:
    """The number of pivots strictly below each value; pivots are an ascending array, the same in every row of a batch."""
    if not len(values):
        return pd.Series([], dtype="int32")
    if all(p is pivots.iloc[0] or np.array_equal(p, pivots.iloc[0]) for p in pivots):
        return pd.Series(np.searchsorted(np.asarray(pivots.iloc[0], dtype=float), values.to_numpy(dtype=float), side="left").astype("int32"))
    return pd.Series([int(np.searchsorted(p, v, side="left")) for v, p in zip(values, pivots)], dtype="int32")


def lower_median(values: pd.Series) -> float:
    """The item of rank ceil(n / 2), by partial sorting."""
    x = values.dropna().to_numpy()
    return float(np.partition(x, (len(x) - 1) // 2)[(len(x) - 1) // 2]) if len(x) else float("nan")


class EveryKth:
    """A table function: the elements of an array whose number, from 1, is divisible by k."""

    def eval(self, items: list, k: int) -> Iterator[tuple[int, float]]:
        for i in range(k - 1, len(items or []), k):
            yield i + 1, float(items[i])


class Ranges:
    """A table function: n positions cut into p even, contiguous shares."""

    def eval(self, n: int, p: int) -> Iterator[tuple[int, int, int]]:
        for s in range(p):
            yield s, -(-s * n // p), -(-(s + 1) * n // p)


def register(spark: SparkSession) -> None:
    """bucket_of(value, pivots), lower_median(value), every_kth(items, k) and ranges(n, p) for SQL."""
    spark.udf.register("bucket_of", F.pandas_udf(bucket_of, T.IntegerType()))

    def median(v: pd.Series) -> float:
        return lower_median(v)

    spark.udf.register("lower_median", F.pandas_udf(median, T.DoubleType()))
    spark.udtf.register("every_kth", F.udtf(EveryKth, returnType="idx int, item double"))
    spark.udtf.register("ranges", F.udtf(Ranges, returnType="seg int, first bigint, stop bigint"))
