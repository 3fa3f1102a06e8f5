"""Breakpoints: one table per coefficient (equi-depth or equi-width), pooled, or of the normal distribution."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import core


def exploded(coeffs: DataFrame, column: str = "coeffs") -> DataFrame:
    return coeffs.select(F.posexplode(column).alias("pos", "x"))


def coef_histogram(coeffs: DataFrame, column: str = "coeffs") -> DataFrame:
    return exploded(coeffs, column).groupBy("pos", "x").agg(F.count(F.lit(1)).alias("cnt"))


def pcb_depth(coeffs: DataFrame, c: int, exact: bool = True, column: str = "coeffs", sample: float = 1.0, accuracy: int = 100_000) -> DataFrame:
    """pos, inner (c - 1 breakpoints), lo, hi: per position the order statistics of ranks floor(a * N / c).

    exact numbers the values of a position in order (one sort); otherwise a mergeable quantile sketch gives values of nearly
    those ranks in one pass without moving the data, which is what very large inputs want: bounds hold for any breakpoints.
    sample learns from a hash sample of the rows.
    """
    if sample < 1.0:
        coeffs = coeffs.filter(F.pmod(F.xxhash64("series_id", F.lit(17)), F.lit(1_000_000)) < int(sample * 1_000_000))
    rows = exploded(coeffs, column)
    ends = (F.min("x").alias("lo"), F.max("x").alias("hi"))
    if not exact:
        shares = F.array(*[F.lit(a / c) for a in range(1, c)])
        return rows.groupBy("pos").agg(F.percentile_approx("x", shares, accuracy).alias("inner"), *ends)
    by = W.partitionBy("pos")
    ranked = rows.select("pos", "x", (F.row_number().over(by.orderBy("x")) - 1).cast("bigint").alias("r"), F.count(F.lit(1)).over(by).alias("n"))
    wanted = F.array(*[F.floor(F.lit(a).cast("bigint") * F.col("n") / c).cast("bigint") for a in range(1, c)])
    # small inputs may give one rank to several breakpoints
    hits = F.filter(F.transform(wanted, lambda r, a: F.when(r == F.col("r"), F.struct(a.alias("a"), F.col("x").alias("x")))), lambda h: h.isNotNull())
    found = ranked.select("pos", "x", hits.alias("hits")).groupBy("pos").agg(F.flatten(F.collect_list(F.when(F.size("hits") > 0, F.col("hits")))).alias("hits"), *ends)
    return found.select("pos", F.transform(F.array_sort("hits"), lambda h: h["x"]).alias("inner"), "lo", "hi")


def pcb_width(coeffs: DataFrame, c: int, column: str = "coeffs") -> DataFrame:
    ends = exploded(coeffs, column).groupBy("pos").agg(F.min("x").alias("lo"), F.max("x").alias("hi"))
    inner = F.array(*[F.col("lo") + a * ((F.col("hi") - F.col("lo")) / c) for a in range(1, c)])
    return ends.select("pos", inner.alias("inner"), "lo", "hi")


def pooled_depth(coeffs: DataFrame, c: int, exact: bool = True, column: str = "coeffs") -> DataFrame:
    """One table from the values of all positions together."""
    flat = coeffs.select(F.lit(0).alias("series_id"), F.explode(column).alias("x")).select("series_id", F.array("x").alias("coeffs"))
    return pcb_depth(flat, c, exact)


def learned(breaks: DataFrame, w: int | None = None) -> dict:
    """The tables on the driver (w rows of c + 1 numbers), for functions to carry; a pooled table is repeated w times."""
    rows = breaks.orderBy("pos").collect()
    if w and len(rows) == 1:
        rows = rows * w
    return {"inner": [list(r["inner"]) for r in rows], "lo": [r["lo"] for r in rows], "hi": [r["hi"] for r in rows]}


def gaussian(c: int, w: int) -> dict:
    return {"inner": [core.gauss_breaks(c)] * w, "lo": [-np.inf] * w, "hi": [np.inf] * w}


def intervals(breaks: DataFrame) -> DataFrame:
    """pos, symbol, lo, hi: one row for each position and symbol."""
    lo = F.concat(F.array("lo"), "inner")
    hi = F.concat("inner", F.array("hi"))
    return breaks.select("pos", F.posexplode(F.arrays_zip(lo.alias("lo"), hi.alias("hi"))).alias("symbol", "e")).select("pos", "symbol", "e.lo", "e.hi")
