"""Words: symbols of coefficients, their packed keys, prefixes, and words of segment means.

A word is a string of one character per symbol, "A" standing for the lowest. Strings compare as symbols do, so the
words with one prefix are neighbours in order.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import core
from .reduce import reduce

BASE = 65


def spell(symbols: np.ndarray) -> list[str]:
    return ["".join(map(chr, row)) for row in (symbols + BASE).tolist()]


def symbols_of(word: str) -> list[int]:
    return [ord(ch) - BASE for ch in word]


def to_word(coeffs: DataFrame, breaks: dict, column: str = "coeffs", out: str = "word") -> DataFrame:
    inner = np.array(breaks["inner"], float)

    @F.pandas_udf("string")
    def run(values: pd.Series) -> pd.Series:
        return pd.Series(spell(core.symbols(np.stack(values.to_numpy())[:, : len(inner)], inner)) if len(values) else [], dtype=object)

    return coeffs.withColumn(out, run(column))


def to_word_expr(column: str, breaks: dict) -> Column:
    """The same by column expressions: the number of breakpoints at or below each value."""
    parts = []
    for i, inner in enumerate(breaks["inner"]):
        x = F.element_at(column, i + 1)
        number = sum([F.when(x >= b, 1).otherwise(0) for b in inner], F.lit(0))
        parts.append(F.substring(F.lit("".join(chr(BASE + s) for s in range(len(inner) + 1))), number + 1, F.lit(1)))
    return F.concat(*parts)


def symbols(column: str = "word") -> Column:
    return F.transform(F.split(column, ""), lambda ch: (F.ascii(ch) - BASE).cast("int"))


def bits(c: int) -> int:
    return max(1, (c - 1).bit_length())


def pack(column: str, c: int) -> Column:
    """The word as one integer, up to 63 bits; keys of one prefix are a contiguous range."""
    return F.aggregate(symbols(column), F.lit(0).cast("bigint"), lambda a, s: F.shiftleft(a, bits(c)) + s.cast("bigint"))


def prefix_range(prefix: str, w: int, c: int) -> tuple[int, int]:
    """First and last packed key of a prefix."""
    low = 0
    for s in symbols_of(prefix):
        low = (low << bits(c)) | s
    rest = bits(c) * (w - len(prefix))
    return low << rest, ((low + 1) << rest) - 1


def prefix(column: str, k: Column | int) -> Column:
    return F.substring(F.col(column), F.lit(1), k if isinstance(k, Column) else F.lit(k))


def sax_word(series: DataFrame, w: int, c: int, normalise: bool = True) -> DataFrame:
    """Segment means cut by breakpoints of the normal distribution."""
    return to_word(reduce(series, w, "paa", normalise, "paa"), {"inner": [core.gauss_breaks(c)] * w}, "paa", "word")


def promote(symbol: int, have: int, want: int) -> int:
    """A symbol of 2**have letters as one of 2**want: fewer letters are the leading bits."""
    return symbol >> (have - want) if want <= have else symbol << (want - have)
