"""Scalar helpers and user-facing wrappers of the kernels."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def json_field(col: str, path: str, kind: str = "double") -> Column:
    return F.get_json_object(col, path).cast(kind)


def date_parts(col: str) -> list[Column]:
    return [F.year(col).cast("long").alias("y"), F.month(col).cast("long").alias("m"), F.dayofmonth(col).cast("long").alias("d"), F.hour(col).cast("long").alias("h")]


def slide_of(col: str, seconds: int) -> Column:
    return F.floor(F.unix_micros(col) / (seconds * 1_000_000)).cast("long")


def rank_map(ids: str, perm: str) -> Column:
    """A map from the place in one order to the rank in the other, from two arrays of a block row."""
    return F.map_from_arrays(F.sequence(F.lit(1), F.size(ids)), perm)


def in_band(width: float):
    """A pandas UDF: whether two numbers differ by less than width."""

    @F.pandas_udf("boolean")
    def near(a: pd.Series, b: pd.Series) -> pd.Series:
        return (a - b).abs() < width

    return near


def range_count(op: str):
    """A pandas aggregate: how many values of a group satisfy `bound op value`."""
    from thetaweave.functions.kernels import bounds

    @F.pandas_udf("long")
    def count(v: pd.Series, bound: pd.Series) -> int:
        v = np.sort(v.dropna().to_numpy())
        if not len(bound):
            return 0
        a, b = bounds(v, np.array([bound.iloc[0]], float), op)
        return int(len(v) - (b - a)[0]) if op == "!=" else int((b - a)[0])

    return count


def pair_table():
    """A table function: places of a sorted array that satisfy `value op element`."""
    from thetaweave.functions.kernels import bounds

    @F.udtf(returnType="place: long")
    class PairTable:
        def eval(self, values: list, value: float, op: str):
            a, b = bounds(np.array(values, float), np.array([value]), op)
            for i in range(int(a[0]), int(b[0])):
                yield (i,)

    return PairTable
