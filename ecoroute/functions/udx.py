"""Functions in Python where SQL has none, and batch forms of those it has: UDFs, an aggregate, table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ecoroute.operators import lines


@F.pandas_udf(T.DoubleType())
def line_distance_vec(cost: pd.Series, base: pd.Series, slope: pd.Series) -> pd.Series:
    """Distance of wide vectors to a line each, a batch at a time."""
    c, e, m = (np.stack(x.to_numpy()).astype(float) for x in (cost, base, slope))
    size = (m * m).sum(1)
    at = np.divide(((c - e) * m).sum(1), size, out=np.zeros(len(c)), where=size > lines.EPS)
    return pd.Series(np.linalg.norm(c - e - at[:, None] * m, axis=1))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def slope_pca(cost: pd.Series) -> list[float]:
    """First principal direction of a group's cost vectors."""
    return lines.slope_of(np.stack(cost.to_numpy()).astype(float), "pca").tolist()


class _MaximalWindows:
    """(start, end) rows of an array of furthest ends by start (0: none): those beyond all earlier ends."""

    def eval(self, ends: list[int]) -> Iterator[tuple[int, int]]:
        before = 0
        for start, end in enumerate(ends or [], 1):
            if end is not None and end > before:
                yield start, end
                before = end


class _Subtrips:
    """(start, path, cost) rows of every stretch of ``n`` segments."""

    def eval(self, path: list[int], cost: list[float], n: int) -> Iterator[tuple[int, list[int], list[float]]]:
        for k in range(len(path or []) - n + 1):
            yield k + 1, path[k : k + n], cost[k : k + n]


_INT, _INTS, _DOUBLES = T.IntegerType(), T.ArrayType(T.IntegerType()), T.ArrayType(T.DoubleType())
maximal_windows = F.udtf(_MaximalWindows, returnType=T.StructType().add("start", _INT).add("end", _INT))
subtrips = F.udtf(_Subtrips, returnType=T.StructType().add("start", _INT).add("path", _INTS).add("cost", _DOUBLES))


def register(spark) -> None:
    """All of them for SQL."""
    spark.udf.register("line_distance_vec", line_distance_vec)
    spark.udf.register("slope_pca", slope_pca)
    spark.udtf.register("maximal_windows", maximal_windows)
    spark.udtf.register("subtrips", subtrips)
