"""User-defined functions where built-in ones fall short, each with a built-in twin in tests or queries."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


def _longs(*names: str) -> T.StructType:
    return T.StructType([T.StructField(n, T.LongType()) for n in names])


@pandas_udf(T.DoubleType())
def great_circle_arrow(lat1: pd.Series, lon1: pd.Series, lat2: pd.Series, lon2: pd.Series) -> pd.Series:
    import numpy as np

    a = np.sin(np.radians(lat2 - lat1) / 2) ** 2 + np.cos(np.radians(lat1)) * np.cos(np.radians(lat2)) * np.sin(np.radians(lon2 - lon1) / 2) ** 2
    return 2 * 6371.0088 * np.arcsin(np.minimum(1.0, np.sqrt(a)))


@pandas_udf(T.DoubleType())
def weighted_ccdf(value: pd.Series, weight: pd.Series, x: pd.Series) -> float:
    """Share of weight at values of at least x (a constant column)."""
    return float(weight[value >= x].sum() / weight.sum()) if len(value) and weight.sum() else 0.0


@udtf(returnType=_longs("s", "at_us"))
class ExpandDrive:
    """The record times of a drive: step s at start + s * pace."""

    def eval(self, start_us: int, pace_s: int, steps: int):
        for s in range(steps + 1):
            yield s, start_us + s * pace_s * 1_000_000


@udtf(returnType=_longs("pos", "edge"))
class ExplodePath:
    """The roads of a path written as 'a>b>c'."""

    def eval(self, path: str):
        for k, e in enumerate(path.split(">") if path else []):
            yield k, int(e)


def register(spark) -> None:
    spark.udtf.register("expand_drive", ExpandDrive)
    spark.udtf.register("explode_path", ExplodePath)
    spark.udf.register("great_circle_arrow", great_circle_arrow)
