"""The symbolic baseline: an index over words of segment means whose symbols grow bit by bit.

A node has a number of leading bits per segment (all start with log2 of the base cardinality); a full leaf gives one
segment one bit more and so has two children. A node's region is the product of its symbols' intervals.
"""

from __future__ import annotations

import dataclasses
import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import core, cuts
from ..functions import reduce as R
from ..params import Params
from .search import BestFirst
from .trie import Index, cut_index, staged, stored

BITS = 8  # up to 256 symbols
#: Words of a group that one task splits to its end.
TOGETHER = 20_000


@dataclasses.dataclass
class SaxIndex:
    nodes: list[dict]  # key, parent, is_leaf, bits, first (leading bits of each segment), n_series
    leaf_of: dict[int, str]
    n: int
    w: int

    def bound(self, keys: list[str], query: np.ndarray) -> list[float]:
        if not hasattr(self, "_box"):
            edge = np.array([-np.inf, *core.gauss_breaks(1 << BITS), np.inf])
            first, shift = np.array([r["first"] for r in self.nodes]), BITS - np.array([r["bits"] for r in self.nodes])
            self._box = {r["key"]: i for i, r in enumerate(self.nodes)}, edge[first << shift], edge[(first + 1) << shift]
        place, lo, hi = self._box
        at = [place[key] for key in keys]
        return core.mindist(lo[at], hi[at], query, self.n / self.w).tolist()


def build(words: np.ndarray, ids: np.ndarray, n: int, b: int = 4, th: int = 100, policy: str = "round_robin") -> SaxIndex:
    """From full words (N x w symbols of 256 letters), level by level over all series at once.

    round_robin gives bits in turn; balanced gives the bit to the segment whose next breakpoint is nearest the members' mean, if it
    is within three deviations. A leaf whose segments all have 8 bits stays as it is.
    """
    w, base = words.shape[1], int(math.log2(b))
    nodes, leaf_of = [], {}
    edge = np.array([-3.5, *core.gauss_breaks(1 << BITS), 3.5])
    middle = (edge[1:] + edge[:-1]) / 2
    first = words >> (BITS - base)
    roots: dict[tuple, list[int]] = {}
    for i, row in enumerate(map(tuple, first)):
        roots.setdefault(row, []).append(i)
    todo = [("", (base,) * w, start, members, 0) for start, members in roots.items()]
    while todo:
        parent, bits, start, members, turn = todo.pop()
        key = ".".join(f"{s}:{k}" for s, k in zip(start, bits))
        free = [s for s in range(w) if bits[s] < BITS]
        leaf = len(members) <= th or not free
        nodes.append({"key": key, "parent": parent, "is_leaf": leaf, "bits": bits, "first": start, "n_series": len(members)})
        if leaf:
            leaf_of.update((int(ids[i]), key) for i in members)
            continue
        if policy == "balanced":
            values = middle[words[members]]
            mean, sd = values.mean(axis=0), values.std(axis=0)
            gaps = []
            for s in free:
                cut = core.gauss_breaks(1 << (bits[s] + 1))[2 * start[s]]
                gaps.append((0 if abs(cut - mean[s]) <= 3 * sd[s] else 1, abs(cut - mean[s]), s))
            segment = min(gaps)[2]
        else:
            segment = next(s % w for s in range(turn, turn + w) if bits[s % w] < BITS)
        more = tuple(k + (s == segment) for s, k in enumerate(bits))
        side = (words[members, segment] >> (BITS - more[segment])) & 1
        for bit in (0, 1):
            part = [m for m, x in zip(members, side) if x == bit]
            if part:
                begin = tuple((v << 1 | bit) if s == segment else v for s, v in enumerate(start))
                todo.append((key, more, begin, part, segment + 1))
    return SaxIndex(nodes, leaf_of, n, w)


def from_series(series: DataFrame, n: int, w: int, b: int = 4, th: int = 100, policy: str = "round_robin") -> tuple[SaxIndex, np.ndarray, np.ndarray]:
    """The index with the normalised values and ids, for series that fit one machine (the comparison's sizes)."""
    got = series.select("series_id", "values").orderBy("series_id").toPandas()
    ids, x = got["series_id"].to_numpy(), core.znorm(np.stack(got["values"].to_numpy()).astype(float))
    inner = np.array([core.gauss_breaks(1 << BITS)] * w)
    return build(core.symbols(core.paa(x, w), inner).astype(int), ids, n, b, th, policy), ids, x


def searcher(index: SaxIndex, ids: np.ndarray, x: np.ndarray, k: int, **options):
    """Best-first searches with the words' bound, one query after the other: a function of a query's values that gives the k nearest.

    The home leaf is the query's own if it is stored, else the nearest. What doesn't depend on the query is made once.
    """
    members: dict[str, list[int]] = {}
    for row, s in enumerate(ids.tolist()):
        members.setdefault(index.leaf_of[s], []).append(row)
    tree = BestFirst([(r["key"], r["parent"], r["is_leaf"]) for r in index.nodes])
    leaves = [r["key"] for r in index.nodes if r["is_leaf"]]

    def counted(query):
        q = core.znorm(np.asarray(query, float)[None])[0]
        qp = core.paa(q[None], index.w)[0]

        def read(some):
            rows = [r for x_ in some for r in members[x_]]
            return list(zip(ids[rows].tolist(), core.distance(q, x[rows]).tolist()))

        home = min(zip(index.bound(leaves, qp), leaves))[1]
        return tree.search(k, lambda keys: index.bound(keys, qp), read, home, **options)

    return counted


def knn(index: SaxIndex, ids: np.ndarray, x: np.ndarray, query: np.ndarray, k: int, **options):
    return searcher(index, ids, x, k, **options)(query)


def _split(bits: list[int], turn: int, base: int, th: int):
    """The leaves of one group of words whose segments have so many bits, as an Arrow function."""

    def run(rows: pa.Table) -> pa.Table:
        symbols = np.stack(rows.column("symbols").to_numpy()).astype(np.int64)
        w, own, leaves, active, now = symbols.shape[1], list(bits), np.empty(len(symbols), object), np.arange(len(symbols)), turn
        while len(active):
            first, at, counts = np.unique(symbols[active] >> (BITS - np.array(own)), axis=0, return_inverse=True, return_counts=True)
            at, done = at.reshape(-1), (counts <= th) | (now == w * (BITS - base))
            names = np.array([".".join(f"{v}:{k}" for v, k in zip(row, own)) for row in first.tolist()], object)
            leaves[active[done[at]]] = names[at[done[at]]]
            active = active[~done[at]]
            own[now % w] += 1
            now += 1
        return rows.set_column(rows.column_names.index("leaf"), "leaf", pa.array(leaves, pa.string()))

    return run


def leaf_counts(words: DataFrame, w: int, b: int = 4, th: int = 100, together: int = TOGETHER) -> DataFrame:
    """The round-robin build as table operations, for any number of series: series_id, leaf (bits and leading bits).

    words: series_id, symbols (array of 0 to 255). A task splits a group of up to together words to its end; of larger ones, one round a
    bit, the next segment gets its next bit. What a round leaves is written, so no plan holds the rounds before.
    """
    base = int(math.log2(b))
    label = lambda bits: F.concat_ws(".", *[F.concat((F.shiftright(F.col("symbols")[s], BITS - bits[s])).cast("string"), F.lit(f":{bits[s]}")) for s in range(w)])
    active, bits, done = words, [base] * w, None
    for turn in range(w * (BITS - base) + 1):
        active = active.withColumn("leaf", label(bits))
        full = staged(active.groupBy("leaf").agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") > th))
        met, last = active.join(full, "leaf", "left"), turn == w * (BITS - base)
        small = met.filter(F.col("_n").isNull() | F.lit(last)).select(*words.columns, "leaf")
        if not last and full.head(1):
            some = met.filter(F.col("_n") <= together).select(*words.columns, "leaf")
            small = small.unionByName(some.groupBy("leaf").applyInArrow(_split(list(bits), turn, base, th), some.schema))
        small = staged(small)
        done = small if done is None else done.unionByName(small)
        if last or not full.filter(F.col("_n") > together).head(1):
            return done
        active = staged(met.filter(F.col("_n") > together).select(*words.columns))
        bits[turn % w] += 1
    return done


def table_index(series: DataFrame | cuts.Cut, n: int, w: int, b: int = 4, th: int = 100) -> Index:
    """The round-robin index as tables, for the set-oriented searches: leaves are the nodes, their boxes the regions of their symbols."""
    inner = np.array([core.gauss_breaks(1 << BITS)] * w)
    edge = np.array([-np.inf, *core.gauss_breaks(1 << BITS), np.inf])
    params = Params(n=n, w=w, th=th)

    @F.pandas_udf("array<int>")
    def spelt(means: pd.Series) -> pd.Series:
        return pd.Series(list(core.symbols(np.stack(means.to_numpy()), inner).astype(np.int32)) if len(means) else [], dtype=object)

    if isinstance(series, cuts.Cut):
        found = series.made(lambda x: cuts.matrix_column(core.symbols(core.paa(core.znorm(x), w), inner).astype(np.int32)), ("symbols",), "symbols array<int>")
        index = cut_index(series, leaf_counts(staged(found), w, b, th).select("series_id", "leaf"), {}, params, "paa")
        members = index.cut.pieces.select(F.explode("leaves").alias("leaf"))
    else:
        rows = R.reduce(series.select("series_id", "values"), w, "paa")
        placed = leaf_counts(staged(rows.withColumn("symbols", spelt("coeffs"))), w, b, th)
        members = stored(placed.select("series_id", "values", "coeffs", "leaf").repartition("leaf").sortWithinPartitions("leaf"), params)
        index = Index(members, None, {}, params, "paa")

    def regions(batches):
        for part in batches:
            first, bits = (np.array([[int(x.split(":")[i]) for x in leaf.split(".")] for leaf in part["leaf"]]).reshape(len(part), w) for i in (0, 1))
            yield part.assign(box_lo=list(edge[first << (BITS - bits)]), box_hi=list(edge[(first + 1) << (BITS - bits)]))

    counted = members.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_series")).mapInPandas(regions, "leaf string, n_series bigint, box_lo array<double>, box_hi array<double>")
    nodes = counted.select(F.col("leaf").alias("prefix"), F.lit("").alias("parent"), F.lit(1).alias("depth"), F.lit(True).alias("is_leaf"), "n_series", "box_lo", "box_hi", (F.col("n_series") > th).alias("overflow"))
    index.nodes = staged(nodes)
    return index
