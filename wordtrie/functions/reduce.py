"""Reductions of series: Fourier (three ways), segment means, wavelets, polynomials, adaptive segments."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import core
from .series import PLACES, arrays

#: name -> (kernel of (rows, w), weight of squared differences of (n, w)); adaptive segments have a bound of their own.
REDUCTIONS = {
    "dft": (core.dft, core.weights),
    "paa": (core.paa, lambda n, w: n / w),
    "haar": (core.haar, lambda n, w: 1.0),
    "chebyshev": (core.chebyshev, lambda n, w: 1.0),
    "piecewise_linear": (core.piecewise_linear, lambda n, w: 1.0),
}


def reduce(series: DataFrame, w: int, method: str = "dft", normalise: bool = True, column: str = "coeffs") -> DataFrame:
    """series with the reduced values, normalisation and transform in one Arrow function."""
    kernel = REDUCTIONS[method][0] if method in REDUCTIONS else core.adaptive_constant
    return series.withColumn(column, arrays(lambda x: kernel(core.znorm(x) if normalise else x, w))("values"))


def dft_expr(values: Column | str, n: int, w: int) -> Column:
    """The same values by column expressions only: JVM-side, for sessions without Python workers."""
    values = F.col(values) if isinstance(values, str) else values
    out = []
    for i in range(w):
        f, wave = 1 + i // 2, math.cos if i % 2 == 0 else lambda a: -math.sin(a)
        basis = F.array(*[F.lit(wave(2 * math.pi * f * t / n) / math.sqrt(n)) for t in range(n)])
        out.append(F.aggregate(F.zip_with(values, basis, lambda x, b: x * b), F.lit(0.0), lambda a, x: a + x))
    return F.array(*out)


def dft_long(readings: DataFrame, n: int, w: int) -> DataFrame:
    """series_id, i, value from (series_id, pos, value): a join with the small table of basis values, then sums."""
    spark = readings.sparkSession
    rows = [(i, t, (math.cos if i % 2 == 0 else lambda a: -math.sin(a))(2 * math.pi * (1 + i // 2) * t / n) / math.sqrt(n)) for i in range(w) for t in range(n)]
    basis = spark.createDataFrame(pd.DataFrame(rows, columns=["i", "pos", "b"]))
    joined = readings.join(F.broadcast(basis), "pos")
    return joined.groupBy("series_id", "i").agg(F.sum(F.col("value") * F.col("b")).alias("value"))


def extend(series: DataFrame, w2: int, normalise: bool = True) -> DataFrame:
    """Longer coefficients: those that are there stay as they are, and only the missing ones are appended."""

    @F.pandas_udf("array<double>")
    def more(values: pd.Series, coeffs: pd.Series) -> pd.Series:
        rows = np.stack(values.to_numpy())
        full = core.dft(core.znorm(rows) if normalise else rows, w2)
        return pd.Series([np.concatenate([np.asarray(c, float), f[len(c) :]]) for c, f in zip(coeffs, full)])

    return series.withColumn("coeffs", more("values", "coeffs"))


def dft_sliding(series: DataFrame, n: int, w: int, stride: int = 1) -> DataFrame:
    """Coefficients of all windows of each recording by the shift recurrence (values as they are)."""

    def run(batches):
        for rows in batches:
            out = []
            for source, values in zip(rows["series_id"], rows["values"]):
                found = core.sliding_dft(np.asarray(values, float), n, w, stride) if len(values) >= n else []
                out.extend((source * PLACES + j * stride, source, j * stride, list(c)) for j, c in enumerate(found))
            yield pd.DataFrame(out, columns=["series_id", "source_id", "start_pos", "coeffs"])

    return series.select("series_id", "values").mapInPandas(run, "series_id bigint, source_id bigint, start_pos int, coeffs array<double>")


def idft(coeffs: DataFrame, n: int) -> DataFrame:
    return coeffs.withColumn("approx", arrays(lambda x: core.idft(x, n))("coeffs"))


def spectrum(series: DataFrame, normalise: bool = True) -> DataFrame:
    """f, energy: mean squared magnitude of each frequency over all series."""

    def kernel(x):
        x = core.znorm(x) if normalise else x
        return np.abs(np.fft.rfft(x, axis=1)[:, 1:]) ** 2 / x.shape[1]

    long = series.select(F.posexplode(arrays(kernel)("values")).alias("at", "e"))
    return long.groupBy((F.col("at") + 1).alias("f")).agg(F.avg("e").alias("energy"))
