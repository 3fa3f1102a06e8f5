"""Rectangle trees over Fourier coefficients: one-by-one R*-style insertion, and a packed bulk load."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import core, cuts, reduce
from ..params import Params
from .search import BestFirst
from .trie import Index, cut_index, staged, stored


class _Node:
    __slots__ = ("leaf", "items", "lo", "hi", "parent")

    def __init__(self, leaf: bool):
        self.leaf, self.items, self.parent = leaf, [], None
        self.lo = self.hi = None


class RStar:
    """Insertion by least overlap (above leaves) or least growth, forced reinsertion once a level, split by margins then overlap."""

    def __init__(self, dims: int, cap: int = 100, fill: float = 0.4, again: float = 0.3):
        self.cap, self.least, self.again, self.dims = cap, max(2, int(cap * fill)), max(1, int(cap * again)), dims
        self.root = _Node(True)
        self.reinsertions = 0

    @staticmethod
    def _box(node, item):
        return (item[1], item[1]) if node.leaf else (item.lo, item.hi)

    def _fit(self, node):
        boxes = [self._box(node, i) for i in node.items]
        node.lo, node.hi = np.min([b[0] for b in boxes], axis=0), np.max([b[1] for b in boxes], axis=0)

    def insert(self, series_id: int, point: np.ndarray) -> None:
        self._put((series_id, np.asarray(point, float)), set())

    def _choose(self, point):
        node = self.root
        while not node.leaf:
            lo, hi = np.array([c.lo for c in node.items]), np.array([c.hi for c in node.items])
            grown_lo, grown_hi = np.minimum(lo, point), np.maximum(hi, point)
            growth = (grown_hi - grown_lo).sum(axis=1) - (hi - lo).sum(axis=1)
            size = (hi - lo).sum(axis=1)
            if node.items[0].leaf:
                best, at = None, 0
                for i in np.argsort(growth, kind="stable")[:8]:
                    over = lambda a, b: np.log1p(np.clip(np.minimum(b, hi) - np.maximum(a, lo), 0, None)).sum(axis=1).sum()
                    key = (over(grown_lo[i], grown_hi[i]) - over(lo[i], hi[i]), growth[i], size[i])
                    if best is None or key < best:
                        best, at = key, int(i)
            else:
                at = int(np.lexsort((size, growth))[0])
            node = node.items[at]
        return node

    def _put(self, item, done):
        leaf = self._choose(item[1])
        leaf.items.append(item)
        node = leaf
        while node is not None:
            self._fit(node)
            if len(node.items) > self.cap:
                self._overflow(node, done)
                return
            node = node.parent

    def _overflow(self, node, done):
        level = self._height(node)
        if node is not self.root and node.leaf and level not in done:
            done.add(level)
            centre = (node.lo + node.hi) / 2
            order = np.argsort([-((i[1] - centre) ** 2).sum() for i in node.items], kind="stable")
            out = [node.items[i] for i in order[: self.again]]
            node.items = [node.items[i] for i in order[self.again :]]
            up = node
            while up is not None:
                self._fit(up)
                up = up.parent
            self.reinsertions += len(out)
            for item in reversed(out):
                self._put(item, done)
            return
        self._split(node, done)

    def _height(self, node):
        h = 0
        while not node.leaf:
            node, h = node.items[0], h + 1
        return h

    def _split(self, node, done):
        boxes = [self._box(node, i) for i in node.items]
        lo, hi = np.array([b[0] for b in boxes]), np.array([b[1] for b in boxes])
        n, cuts = len(boxes), range(self.least, len(boxes) - self.least + 1)
        best = None
        for d in range(self.dims):
            for key in (lo[:, d], hi[:, d]):
                order = np.argsort(key, kind="stable")
                a_lo, a_hi = np.minimum.accumulate(lo[order]), np.maximum.accumulate(hi[order])
                b_lo, b_hi = np.minimum.accumulate(lo[order][::-1])[::-1], np.maximum.accumulate(hi[order][::-1])[::-1]
                margin = sum((a_hi[c - 1] - a_lo[c - 1]).sum() + (b_hi[c] - b_lo[c]).sum() for c in cuts)
                if best is None or margin < best[0]:
                    shared = [np.clip(np.minimum(a_hi[c - 1], b_hi[c]) - np.maximum(a_lo[c - 1], b_lo[c]), 0, None).sum() for c in cuts]
                    best = (margin, order, cuts[int(np.argmin(shared))])
        _, order, cut = best
        other = _Node(node.leaf)
        items = [node.items[i] for i in order]
        node.items, other.items = items[:cut], items[cut:]
        for part in (node, other):
            if not part.leaf:
                for child in part.items:
                    child.parent = part
            self._fit(part)
        if node is self.root:
            self.root = _Node(False)
            self.root.items = [node, other]
            node.parent = other.parent = self.root
            self._fit(self.root)
            return
        other.parent = node.parent
        node.parent.items.append(other)
        up = node.parent
        while up is not None:
            self._fit(up)
            if len(up.items) > self.cap:
                self._split(up, done)
                return
            up = up.parent

    def table(self) -> tuple[list[tuple[str, str, bool]], dict, dict]:
        """Nodes for a best-first search, their boxes, and leaves' members (rows of ids)."""
        nodes, boxes, members, todo, n = [], {}, {}, [(self.root, "")], 0
        while todo:
            node, parent = todo.pop()
            n += 1
            key = f"r{n}"
            nodes.append((key, parent, node.leaf))
            boxes[key] = (node.lo, node.hi)
            if node.leaf:
                members[key] = [i[0] for i in node.items]
            else:
                todo.extend((c, key) for c in node.items)
        return nodes, boxes, members


def searcher(table, ids: np.ndarray, x: np.ndarray, coeffs: np.ndarray, k: int, n: int, **options):
    """Best-first searches of a rectangle tree, one query after the other; the home leaf is the one with the nearest box."""
    nodes, boxes, members = table
    w = coeffs.shape[1]
    weight, tree = core.weights(n, w), BestFirst(nodes)
    place = {key: i for i, key in enumerate(boxes)}
    lo, hi = (np.array([box[side] for box in boxes.values()]) for side in (0, 1))
    row = {s: i for i, s in enumerate(ids.tolist())}
    leaves, at = list(members), [place[key] for key in members]

    def counted(query):
        q = core.znorm(np.asarray(query, float)[None])
        qc = core.dft(q, w)[0]
        gap = lambda places: core.mindist(lo[places], hi[places], qc, weight).tolist()

        def read(some):
            rows = [row[s] for leaf in some for s in members[leaf]]
            return list(zip(ids[rows].tolist(), core.distance(q[0], x[rows]).tolist()))

        return tree.search(k, lambda keys: gap([place[key] for key in keys]), read, min(zip(gap(at), leaves))[1], **options)

    return counted


def knn(table, ids: np.ndarray, x: np.ndarray, coeffs: np.ndarray, query: np.ndarray, k: int, n: int, **options):
    return searcher(table, ids, x, coeffs, k, n, **options)(query)


#: Leading dimensions that packing cuts.
TILES = 3


def packed_leaves(coeffs: DataFrame, n_rows: int, w: int, cap: int = 100, p: float = 0.8, tiles: int = TILES, accuracy: int = 10_000) -> DataFrame:
    """Bulk load by sort-tile-recursive packing: coeffs (series_id, coeffs and any others) with leaf. Another tree than insertion makes; named apart.

    The leading dimensions are cut one after the other into slabs of nearly one size, inside the slabs so far. Cuts come from a
    mergeable quantile sketch of each slab, so no slab is sorted by one task.
    """
    pages = max(1, math.ceil(n_rows / (cap * p)))
    dims = min(tiles, w)
    slabs = max(1, math.ceil(pages ** (1 / dims)))
    out = coeffs.withColumn("leaf", F.lit(""))
    if slabs == 1:
        return out.withColumn("leaf", F.lit("0"))
    for d in range(dims):
        shares = F.array(*[F.lit(i / slabs) for i in range(1, slabs)])
        cuts = out.groupBy("leaf").agg(F.percentile_approx(F.col("coeffs")[d], shares, accuracy).alias("_cuts"))
        out = out.join(F.broadcast(cuts) if d == 0 else cuts, "leaf")
        at = F.col("coeffs")[d]  # a second argument of the lambda, even one with a default, would be the cut's place
        slab = F.lpad(F.size(F.filter("_cuts", lambda c: c < at)).cast("string"), 6, "0")  # noqa: B023
        out = out.withColumn("leaf", F.concat_ws(".", F.when(F.col("leaf") == "", None).otherwise(F.col("leaf")), slab)).drop("_cuts")
    return out


def table_index(series: DataFrame | cuts.Cut, n_rows: int, n: int, w: int, cap: int = 100) -> Index:
    """The packed tree as tables, for the set-oriented searches: leaves are the nodes, their boxes those of their members."""
    params = Params(n=n, w=w, th=cap)
    if isinstance(series, cuts.Cut):  # the coefficients that are tiled are enough to place a window
        tiled = staged(series.made(lambda x: cuts.matrix_column(core.dft(core.znorm(x), w)[:, :TILES])))
        index = cut_index(series, packed_leaves(tiled, n_rows, w, cap).select("series_id", "leaf"), {}, params)
        members = index.members("coeffs", "leaf")
    else:
        rows = staged(reduce.reduce(series.select("series_id", "values"), w))
        placed = packed_leaves(rows, n_rows, w, cap)
        members = stored(placed.select("series_id", "values", "coeffs", "leaf").repartition("leaf").sortWithinPartitions("leaf"), params)
        index = Index(members, None, {}, params)
    lo, hi = ([f(F.col("coeffs")[i]).alias(f"{name}{i}") for i in range(w)] for name, f in (("lo", F.min), ("hi", F.max)))
    nodes = members.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_series"), *lo, *hi)
    nodes = nodes.select(F.col("leaf").alias("prefix"), F.lit("").alias("parent"), F.lit(1).alias("depth"), F.lit(True).alias("is_leaf"), "n_series", F.array(*[f"lo{i}" for i in range(w)]).alias("box_lo"), F.array(*[f"hi{i}" for i in range(w)]).alias("box_hi"), (F.col("n_series") > cap).alias("overflow"))
    index.nodes = staged(nodes)
    return index


def packed_table(packed: DataFrame, w: int):
    """The packed tree for a best-first search: leaves, and one level per tiled dimension above them."""
    got = packed.select("series_id", "coeffs", "leaf").toPandas()
    points = np.stack(got["coeffs"].to_numpy())[:, :w]
    members, nodes, boxes = {}, [("", "", False)][:0], {}
    for leaf, rows in got.groupby("leaf").indices.items():
        members[leaf] = got["series_id"].to_numpy()[rows].tolist()
        parts = leaf.split(".")
        for depth in range(1, len(parts) + 1):
            key = ".".join(parts[:depth])
            lo, hi = points[rows].min(axis=0), points[rows].max(axis=0)
            if key in boxes:
                boxes[key] = (np.minimum(boxes[key][0], lo), np.maximum(boxes[key][1], hi))
            else:
                boxes[key] = (lo, hi)
                nodes.append((key, ".".join(parts[: depth - 1]), depth == len(parts)))
    return nodes, boxes, members
