"""Distances and lower bounds as column expressions."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import core


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def total(parts: Column) -> Column:
    return F.aggregate(parts, F.lit(0.0), lambda a, x: a + x)


def _weights(values: np.ndarray) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def d_true(x: Column | str, y: Column | str) -> Column:
    return F.sqrt(total(F.zip_with(_c(x), _c(y), lambda a, b: (a - b) * (a - b))))


def lb_dft(a: Column | str, b: Column | str, n: int, w: int, drop_dc: bool = True) -> Column:
    gaps = F.zip_with(_c(a), _c(b), lambda x, y: (x - y) * (x - y))
    return F.sqrt(total(F.zip_with(gaps, _weights(core.weights(n, w, drop_dc)), lambda g, f: g * f)))


def lb_even(a: Column | str, b: Column | str, weight: float) -> Column:
    """Bound of reductions whose squared differences all count the same: n / w for segment means, 1 for orthonormal bases."""
    return F.sqrt(F.lit(float(weight)) * total(F.zip_with(_c(a), _c(b), lambda x, y: (x - y) * (x - y))))


def symbol_gap(q: Column, lo: Column, hi: Column) -> Column:
    return F.greatest(F.lit(0.0), lo - q, q - hi)


def lb_word(word: Column | str, query: Column | str, breaks: dict, n: int, outer: str = "open", kind: str = "dft") -> Column:
    """Bound of a query's values to a word: each position's gap to the symbol's interval."""
    lo, hi = core.edges(breaks, outer)
    w = len(lo)
    weight = core.weights(n, w) if kind == "dft" else np.full(w, n / w)
    parts = []
    for i in range(w):
        s = F.ascii(F.substring(_c(word), i + 1, 1)) - 64
        q = F.element_at(_c(query), i + 1)
        low = F.element_at(F.array(*[F.lit(float(x)) for x in lo[i]]), s)
        high = F.element_at(F.array(*[F.lit(float(x)) for x in hi[i]]), s)
        gap = symbol_gap(q, low, high)
        parts.append(gap * gap * float(weight[i]))
    return F.sqrt(sum(parts[1:], parts[0]))


def lb_word_word(a: Column | str, b: Column | str, breaks: dict, n: int) -> Column:
    """Bound between two words: the gap between the intervals of their symbols."""
    lo, hi = core.edges(breaks)
    weight, parts = core.weights(n, len(lo)), []
    for i in range(len(lo)):
        s, t = (F.ascii(F.substring(_c(x), i + 1, 1)) - 64 for x in (a, b))
        lows, highs = (F.array(*[F.lit(float(x)) for x in e[i]]) for e in (lo, hi))
        gap = F.greatest(F.lit(0.0), F.element_at(lows, s) - F.element_at(highs, t), F.element_at(lows, t) - F.element_at(highs, s))
        parts.append(gap * gap * float(weight[i]))
    return F.sqrt(sum(parts[1:], parts[0]))


def mindist(lo: Column | str, hi: Column | str, query: Column | str, weight: np.ndarray) -> Column:
    box = F.zip_with(_c(lo), _c(hi), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
    gaps = F.zip_with(box, _c(query), lambda e, q: F.greatest(F.lit(0.0), e["a"] - q, q - e["b"]))
    return F.sqrt(total(F.zip_with(gaps, _weights(weight), lambda g, f: g * g * f)))


def violations(pairs: DataFrame, chain: list[str]) -> DataFrame:
    """Rows whose bounds aren't in order: each column of the chain may be at most the next."""
    bad = F.lit(False)
    for a, b in zip(chain[:-1], chain[1:]):
        bad = bad | (F.col(a) > F.col(b) * (1 + 1e-9) + 1e-9)
    return pairs.filter(bad)


def above(pairs: dict, chain: list[str]) -> np.ndarray:
    """The same for pairs as arrays: true where some bound of the chain is above the next."""
    bad = np.zeros(len(pairs[chain[0]]), bool)
    for a, b in zip(chain[:-1], chain[1:]):
        bad |= pairs[a] > pairs[b] * (1 + 1e-9) + 1e-9
    return bad
