"""The function surface for SQL text: array functions in Arrow batches, and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType

from dyadic.functions.address import cubic_cover as cubes
from dyadic.functions.address import dyadic_cover as cover
from dyadic.operators import kernels


@pandas_udf(ArrayType(DoubleType()))
def haar_array(values: pd.Series) -> pd.Series:
    """Exact transform of arrays of 2^n numbers, linear layout; equal lengths are done together."""
    return _by_length(values, lambda a: _last_axis(a, kernels.forward_axis))


@pandas_udf(ArrayType(DoubleType()))
def ihaar_array(values: pd.Series) -> pd.Series:
    return _by_length(values, lambda a: _last_axis(a, kernels.inverse_axis))


def _last_axis(a: np.ndarray, kernel) -> np.ndarray:
    return kernel(a, a.ndim - 1)


def _by_length(values: pd.Series, kernel) -> pd.Series:
    out = [None] * len(values)
    groups: dict[int, list[int]] = {}
    for i, v in enumerate(values):
        if v is not None:
            n = len(v)
            if n == 0 or n & (n - 1):
                raise ValueError("the length of an array must be a power of two")
            groups.setdefault(n, []).append(i)
    for where in groups.values():
        block = kernel(np.array([np.asarray(values.iloc[i], np.float64) for i in where]))
        for i, row in zip(where, block, strict=True):
            out[i] = row
    return pd.Series(out)


@udtf(returnType="lev int, pos bigint")
class DyadicCover:
    """Fewest dyadic nodes whose union is [low, high)."""

    def eval(self, low: int, high: int):
        if low is not None and high is not None:
            yield from cover(low, high)


@udtf(returnType="lev int, pos array<bigint>")
class CubicCover:
    """Cubes whose disjoint union is the box of cells [low, high) of each dimension."""

    def eval(self, low: list, high: list):
        if low is not None and high is not None and None not in (*low, *high):
            for lev, pos in cubes(list(zip(low, high, strict=True))):
                yield lev, list(pos)


@udtf(returnType="lev int, pos bigint, w bigint")
class RootPath:
    """Nodes over cell x of a domain of 2^n, with weights: sum(val * w) is 2^n times the cell."""

    def eval(self, x: int, n: int):
        if x is None or n is None:
            return
        for j in range(1, n + 1):
            yield j, x >> j, (1 - 2 * ((x >> (j - 1)) & 1)) << (n - j)
        yield -n, 0, 1


@udtf(returnType="lev int, pos bigint, sg bigint")
class SplitPath:
    """Where the total of chunk k of level m goes in a domain of 2^n."""

    def eval(self, k: int, m: int, n: int):
        if k is None or m is None or n is None:
            return
        for j in range(m + 1, n + 1):
            yield j, k >> (j - m), 1 - 2 * ((k >> (j - m - 1)) & 1)
        yield -n, 0, 1


def register(spark: SparkSession) -> None:
    """Makes the functions known to SQL text."""
    spark.udf.register("haar_array", haar_array)
    spark.udf.register("ihaar_array", ihaar_array)
    spark.udtf.register("dyadic_cover", DyadicCover)
    spark.udtf.register("cubic_cover", CubicCover)
    spark.udtf.register("root_path", RootPath)
    spark.udtf.register("split_path", SplitPath)


def haar_column(values, n: int):
    """The same transform by array functions alone, for short vectors in whole-stage plans."""
    from dyadic.operators.forms import haar_array as by_functions

    return by_functions(values, n)


__all__ = ["CubicCover", "DyadicCover", "RootPath", "SplitPath", "haar_array", "haar_column", "ihaar_array", "register"]
