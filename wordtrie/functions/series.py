"""Series from readings, windows, normalisation, walks, and picks of queries and pairs."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import core


def arrays(kernel):
    """An Arrow function from array column to array column: rows of one length go through the kernel together."""

    @F.pandas_udf("array<double>")
    def run(values: pd.Series) -> pd.Series:
        rows = [None if v is None else np.asarray(v, float) for v in values]
        out: list = [None] * len(rows)
        by_length: dict[int, list[int]] = {}
        for i, r in enumerate(rows):
            if r is not None and len(r) and not np.isnan(r).any():
                by_length.setdefault(len(r), []).append(i)
        for at in by_length.values():
            for i, r in zip(at, kernel(np.stack([rows[i] for i in at]))):
                out[i] = r
        return pd.Series(out)

    return run


def assemble(readings: DataFrame, key: str, order: list[str], value: str) -> DataFrame:
    """series_id, values: the readings of each key in order. Nulls make a series null: fill them first, or drop it."""
    rows = F.array_sort(F.collect_list(F.struct(*order, F.col(value).cast("double").alias("_v"))))
    grouped = readings.groupBy(F.col(key).cast("bigint").alias("series_id")).agg(rows.alias("_r"))
    return grouped.select("series_id", F.transform("_r", lambda r: r["_v"]).alias("values"))


def fill(readings: DataFrame, key: str, order: list[str], value: str, how: str = "forward") -> DataFrame:
    """Nulls become the last known reading ("forward") or 0 ("zero")."""
    if how == "zero":
        return readings.withColumn(value, F.coalesce(value, F.lit(0)))
    return readings.withColumn(value, F.last(value, ignorenulls=True).over(W.partitionBy(key).orderBy(*order)))


#: A window's series_id holds its recording's number and its place, which has 32 bits: recordings from -2**31 to 2**31 - 1 don't clash.
PLACES = 1 << 32


def window_id(source_id: Column, start_pos: Column) -> Column:
    return source_id * F.lit(PLACES) + start_pos


def source_of(series_id: Column | str) -> Column:
    return F.shiftright(series_id, 32)


def start_of(series_id: Column | str) -> Column:
    return (F.col(series_id) if isinstance(series_id, str) else series_id).bitwiseAND(F.lit(PLACES - 1)).cast("int")


def windows(series: DataFrame, n: int, stride: int = 1) -> DataFrame:
    """series_id, source_id, start_pos, values: the windows of n values at multiples of stride; shorter series give none."""
    last = F.size("values") - F.lit(n)
    starts = F.when(last >= 0, F.sequence(F.lit(0), last, F.lit(stride))).otherwise(F.array().cast("array<int>"))
    cut = series.select(F.col("series_id").alias("source_id"), "values", F.explode(starts).alias("start_pos"))
    own = window_id(F.col("source_id"), F.col("start_pos"))
    return cut.select(own.alias("series_id"), "source_id", "start_pos", F.slice("values", F.col("start_pos") + 1, n).alias("values"))


def windows_of_readings(readings: DataFrame, key: str, order: list[str], value: str, n: int, stride: int = 1) -> DataFrame:
    """The same from readings, without ever gathering a recording: each reading goes to the n / stride windows that hold it."""
    at = F.row_number().over(W.partitionBy(key).orderBy(*order)).cast("bigint") - 1
    rows = readings.select(F.col(key).cast("bigint").alias("source_id"), F.col(value).cast("double").alias("_v"), at.alias("_at"))
    first = F.greatest(F.lit(0), F.ceil((F.col("_at") - (n - 1)) / stride)).cast("bigint")
    last = F.floor(F.col("_at") / stride).cast("bigint")
    rows = rows.withColumn("_w", F.explode(F.when(first <= last, F.sequence(first, last)).otherwise(F.array().cast("array<bigint>"))))
    grouped = rows.groupBy("source_id", (F.col("_w") * stride).cast("int").alias("start_pos")).agg(F.array_sort(F.collect_list(F.struct("_at", "_v"))).alias("_r"))
    whole = grouped.filter(F.size("_r") == n)
    return whole.select(window_id(F.col("source_id"), F.col("start_pos")).alias("series_id"), "source_id", "start_pos", F.transform("_r", lambda r: r["_v"]).alias("values"))


def znorm(series: DataFrame) -> DataFrame:
    return series.withColumn("values", arrays(core.znorm)("values"))


def walk(series: DataFrame) -> DataFrame:
    """Cumulative sum of the values less their mean."""
    return series.withColumn("values", arrays(lambda x: np.cumsum(x - x.mean(axis=1, keepdims=True), axis=1))("values"))


def diff(series: DataFrame) -> DataFrame:
    return series.withColumn("values", arrays(lambda x: np.diff(x, axis=1))("values"))


def moving_avg(series: DataFrame, m: int) -> DataFrame:
    """Means of m consecutive values; the first m - 1 places have none."""

    def kernel(x):
        run = np.concatenate([np.zeros((len(x), 1)), np.cumsum(x, axis=1)], axis=1)
        return (run[:, m:] - run[:, :-m]) / m

    return series.withColumn("values", arrays(kernel)("values"))


def pad(series: DataFrame, n: int) -> DataFrame:
    """Zeros after the end up to n values, or only the first n."""
    return series.withColumn("values", F.slice(F.concat("values", F.array_repeat(F.lit(0.0), n)), 1, n))


def random_walk_of(ids: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """series_id, values: the walk of each series_id of ids."""

    @F.pandas_udf("array<double>")
    def make(ids: pd.Series) -> pd.Series:
        return pd.Series(list(core.gaussian_walk(ids.to_numpy(), n, seed)))

    return ids.select("series_id", make("series_id").alias("values"))


def random_walk(spark: SparkSession, n_series: int, n: int, seed: int = 0, parts: int | None = None) -> DataFrame:
    return random_walk_of(spark.range(0, n_series, 1, parts).withColumnRenamed("id", "series_id"), n, seed)


def pick_queries(series: DataFrame, q: int, seed: int = 0) -> DataFrame:
    """q series with the smallest hashes, as queries; of windows that are cut when they are read, only those are cut."""
    if hasattr(series, "some"):
        chosen = series.ids().orderBy(F.xxhash64("series_id", F.lit(seed)), "series_id").limit(q)
        return series.some(chosen).select(F.col("series_id").alias("query_id"), "values")
    chosen = series.orderBy(F.xxhash64("series_id", F.lit(seed)), "series_id").limit(q)
    return chosen.select(F.col("series_id").alias("query_id"), "values")


def pick_pairs(series: DataFrame, m: int, seed: int = 0) -> DataFrame:
    """m pairs of different series: a series drawn by hash and the next one in another hashed order."""
    few = series.select("series_id").orderBy(F.xxhash64("series_id", F.lit(seed)), "series_id").limit(2 * m)
    one = W.orderBy(F.xxhash64("series_id", F.lit(seed + 1)), "series_id")
    numbered = few.withColumn("r", F.row_number().over(one))
    pairs = numbered.groupBy(F.floor((F.col("r") - 1) / 2).alias("pair")).agg(F.min("series_id").alias("a"), F.max("series_id").alias("b"), F.count(F.lit(1)).alias("n"))
    return pairs.filter("n = 2").select("a", "b")


def long_form(series: DataFrame, id_col: str = "series_id", column: str = "values") -> DataFrame:
    return series.select(id_col, F.posexplode(column).alias("pos", "value"))


def rounded(column: Column | str, digits: int = 6) -> Column:
    """Rounded, and without a negative zero."""
    return F.round(F.col(column) if isinstance(column, str) else column, digits) + F.lit(0.0)
