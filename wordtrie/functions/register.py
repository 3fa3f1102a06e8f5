"""SQL names of the kernels: ts_znorm, ts_dft, ts_paa, ts_dist, ts_lb_dft, ts_mindist, ts_box, ts_windows."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import core
from .series import arrays

VALUES = T.ArrayType(T.DoubleType())


@F.pandas_udf(VALUES)
def ts_dft(values: pd.Series, w: pd.Series) -> pd.Series:
    return pd.Series([core.dft(np.asarray(v, float)[None], int(k))[0] for v, k in zip(values, w)])


@F.pandas_udf(VALUES)
def ts_paa(values: pd.Series, w: pd.Series) -> pd.Series:
    return pd.Series([core.paa(np.asarray(v, float)[None], int(k))[0] for v, k in zip(values, w)])


@F.pandas_udf(T.DoubleType())
def ts_dist(a: pd.Series, b: pd.Series) -> pd.Series:
    return pd.Series([float(core.distance(np.asarray(x, float), np.asarray(y, float)[None])[0]) for x, y in zip(a, b)])


@F.pandas_udf(VALUES)
def ts_box(coeffs: pd.Series) -> list:
    """Aggregate: the least values of all positions, then the greatest."""
    x = np.stack(coeffs.to_numpy())
    return [*x.min(axis=0).tolist(), *x.max(axis=0).tolist()]


@F.udtf(returnType=T.StructType().add("start_pos", T.IntegerType()).add("win", VALUES))
class TsWindows:
    def eval(self, values: list, n: int, stride: int):
        for start in range(0, len(values) - n + 1, stride):
            yield start, values[start : start + n]


def register(spark: SparkSession) -> None:
    spark.udf.register("ts_znorm", arrays(core.znorm))
    for name, f in (("ts_dft", ts_dft), ("ts_paa", ts_paa), ("ts_dist", ts_dist), ("ts_box", ts_box)):
        spark.udf.register(name, f)
    spark.udtf.register("ts_windows", TsWindows)
    # functions in SQL stay visible to the optimiser
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION ts_lb_dft(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE
        RETURN sqrt(2 * aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))""")
    spark.sql("""CREATE OR REPLACE TEMPORARY FUNCTION ts_mindist(lo ARRAY<DOUBLE>, hi ARRAY<DOUBLE>, q ARRAY<DOUBLE>) RETURNS DOUBLE
        RETURN sqrt(2 * aggregate(zip_with(arrays_zip(lo, hi), q, (e, x) -> pow(greatest(0D, e.lo - x, x - e.hi), 2)), 0D, (s, x) -> s + x))""")
