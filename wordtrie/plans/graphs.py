"""Graphs as series: co-purchase graphs, orbits, degree distributions over orbits, twins."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .trie import staged


def copurchase_edges(lineitem: DataFrame, orders: DataFrame, customer: DataFrame) -> DataFrame:
    """graph_id, u, v (u < v): parts ordered together, a graph per customer nation and quarter of the order."""
    quarter = F.year("o_orderdate").cast("bigint") * 10 + F.quarter("o_orderdate").cast("bigint")
    named = orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", (F.col("c_nationkey").cast("bigint") * 100_000 + quarter).alias("graph_id"))
    rows = lineitem.select("l_orderkey", "l_partkey").join(named.filter("graph_id IS NOT NULL"), F.col("l_orderkey") == F.col("o_orderkey"))
    # an order's parts meet in one row, so neither they nor their pairs are joined
    parts = rows.groupBy("l_orderkey", "graph_id").agg(F.array_sort(F.collect_set("l_partkey")).alias("p")).filter(F.size("p") > 1)
    first = parts.select("graph_id", "p", F.posexplode("p").alias("at", "u"))
    return first.select("graph_id", "u", F.explode(F.slice("p", F.col("at") + 2, F.size("p"))).alias("v")).distinct()


def relabel(edges: DataFrame, seed: int = 1) -> DataFrame:
    """An isomorphic twin: nodes get new numbers by hash; the graph's number is negated."""
    new = lambda c: F.xxhash64(F.col(c), F.lit(seed))
    return edges.select((-F.col("graph_id")).alias("graph_id"), F.least(new("u"), new("v")).alias("u"), F.greatest(new("u"), new("v")).alias("v"))


def degrees(edges: DataFrame) -> DataFrame:
    ends = edges.select("graph_id", F.explode(F.array("u", "v")).alias("node"))
    return ends.groupBy("graph_id", "node").agg(F.count(F.lit(1)).alias("degree"))


def triangles(edges: DataFrame) -> DataFrame:
    """graph_id, a, b, c (a < b < c). Every triangle is found once, from its smallest node."""
    ab = edges.select("graph_id", F.col("u").alias("a"), F.col("v").alias("b"))
    ac = edges.select("graph_id", F.col("u").alias("a"), F.col("v").alias("c"))
    bc = edges.select("graph_id", F.col("u").alias("b"), F.col("v").alias("c"))
    return ab.join(ac, ["graph_id", "a"]).filter("b < c").join(bc, ["graph_id", "b", "c"]).select("graph_id", "a", "b", "c")


#: Edges up to which one task counts a graph; larger graphs are counted by joins. Paths and triangles that a task looks at together.
GRAPH, TOGETHER = 5_000_000, 2_000_000
#: Edges that a task packs together before they are sent to their graphs.
PACKED = 1_000_000
COUNTED = "graph_id bigint, node bigint, orbit int, k bigint"


def packed(edges: DataFrame) -> DataFrame:
    """graph_id, part: many edges of a graph as the bytes of their ends, so a shuffle has neither rows nor empty bytes for each."""

    def rows_of(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        g, u, v = (np.concatenate([b.column(c).to_numpy() for b in held]) for c in ("graph_id", "u", "v"))
        order = np.lexsort((v, u, g))
        g, ends = g[order], np.stack([u[order], v[order]])
        cuts = np.flatnonzero(np.r_[True, g[1:] != g[:-1], True])
        short = len(g) and np.abs(ends).max() < 1 << 31
        parts = [(b"i" if short else b"q") + ends[:, a:b].astype(np.int32 if short else np.int64).tobytes() for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist())]
        return pa.RecordBatch.from_arrays([pa.array(g[cuts[:-1]], pa.int64()), pa.array(parts, pa.binary())], names=["graph_id", "part"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = []
        for batch in batches:
            held += [batch] if batch.num_rows else []
            if sum(b.num_rows for b in held) >= PACKED:
                yield rows_of(held)
                held = []
        if held:
            yield rows_of(held)

    return edges.select("graph_id", "u", "v").mapInArrow(run, "graph_id bigint, part binary")


def unpacked(parts: list[bytes]) -> np.ndarray:
    """Both ends of the edges in parts."""
    return np.concatenate([np.frombuffer(p, {b"i": np.int32, b"q": np.int64}[p[:1]], offset=1).astype(np.int64).reshape(2, -1) for p in parts], axis=1)


def spread(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each place as often as its count says, and 0, 1, 2 ... within it."""
    of = np.repeat(np.arange(len(counts)), counts)
    return of, np.arange(len(of)) - np.repeat(np.cumsum(counts) - counts, counts)


def runs(counts: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of places whose counts make TOGETHER at most, or one place."""
    ends, a = np.cumsum(counts), 0
    while a < len(counts):
        b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + TOGETHER, "right")))
        yield a, b
        a = b


class Graph:
    """One graph in a task. Nodes are numbered by degree, so an edge goes from its lower node to the higher and few leave any node."""

    def __init__(self, u: np.ndarray, v: np.ndarray):
        names, at = np.unique(np.concatenate([u, v]), return_inverse=True)
        self.m = m = len(names)
        order = np.argsort(np.bincount(at, minlength=m), kind="stable")
        rank = np.empty(m, np.int64)
        rank[order] = np.arange(m)
        self.names, ends = names[order], rank[at].reshape(2, -1)
        self.key = np.sort(ends.min(axis=0) * m + ends.max(axis=0))
        self.x, self.y = self.key // m, self.key % m
        self.until = np.searchsorted(self.x, np.arange(m), "right")  # behind the edges that leave a node
        self.d = self.per_node(self.x) + self.per_node(self.y)
        self.te = np.zeros(len(self.key), np.int64)
        for found in self.triangles():
            self.te += sum(np.bincount(e, minlength=len(self.te)) for e in found)
        self.t = self.over_edges(self.te, self.te) // 2
        self.reach = self.over_edges(self.d[self.y] - 1, self.d[self.x] - 1)

    def per_node(self, nodes: np.ndarray) -> np.ndarray:
        return np.bincount(nodes, minlength=self.m)

    def over_edges(self, lower: np.ndarray, higher: np.ndarray) -> np.ndarray:
        """Sums over each node's edges of what they count for their lower and for their higher node."""
        out = np.zeros(self.m, np.int64)
        np.add.at(out, self.x, lower)
        np.add.at(out, self.y, higher)
        return out

    def edge(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The edges from x to y, -1 where there is none."""
        want = x * self.m + y
        at = np.minimum(np.searchsorted(self.key, want), len(self.key) - 1)
        return np.where(self.key[at] == want, at, -1)

    def triangles(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Edges xy, xz and yz of triangles x < y < z; those over one edge xy come together."""
        more = self.until[self.x] - np.arange(len(self.x)) - 1
        for a, b in runs(more):
            of, step = spread(more[a:b])
            xy = of + a
            xz = xy + 1 + step
            yz = self.edge(self.y[xy], self.y[xz])
            keep = yz >= 0
            yield xy[keep], xz[keep], yz[keep]

    def complete(self) -> np.ndarray:
        """How many complete graphlets of four each node is in: two triangles over one edge xy whose third nodes are joined."""
        out = np.zeros(self.m, np.int64)
        for xy, xz, _ in self.triangles():
            more = np.searchsorted(xy, xy, "right") - np.arange(len(xy)) - 1
            for a, b in runs(more):
                of, step = spread(more[a:b])
                one, two = of + a, of + a + 1 + step
                z, last = self.y[xz[one]], self.y[xz[two]]
                keep = self.edge(z, last) >= 0
                for nodes in (self.x[xy[one]], self.y[xy[one]], z, last):
                    out += self.per_node(nodes[keep])
        return out

    def cycles(self) -> np.ndarray:
        """How many cycles of four (induced or not) each node is on. Two paths a-b-c below their highest node a make one."""
        arcs = np.sort(np.concatenate([self.key, self.y * self.m + self.x]))
        begin = np.searchsorted(arcs, np.arange(self.m) * self.m)
        order = np.lexsort((self.x, self.y))
        top, middle = self.y[order], self.x[order]
        count = np.searchsorted(arcs, middle * self.m + top) - begin[middle]  # neighbours of the middle below the top
        each, out = np.bincount(top, weights=count, minlength=self.m).astype(np.int64), np.zeros(self.m, np.int64)
        first = np.searchsorted(top, np.arange(self.m + 1))
        for a, b in runs(each):
            some = slice(first[a], first[b])
            of, step = spread(count[some])
            high, mid = top[some][of], middle[some][of]
            end = arcs[begin[mid] + step] % self.m
            _, at, n = np.unique(high * self.m + end, return_inverse=True, return_counts=True)
            others = n[at] - 1
            for nodes, times in ((high, 1), (end, 1), (mid, 2)):
                np.add.at(out, nodes, times * others)
        return out // 2

    def three(self) -> list[np.ndarray]:
        """Orbits 0 to 3."""
        return [self.d, self.reach - 2 * self.t, self.d * (self.d - 1) // 2 - self.t, self.t]

    def four(self) -> list[np.ndarray]:
        """Orbits 4 to 14."""
        d, t, te, reach, x, y = self.d, self.t, self.te, self.reach, self.x, self.y
        across = np.zeros(self.m, np.int64)
        for xy, xz, yz in self.triangles():
            for nodes, far in ((x[xy], yz), (y[xy], xz), (y[xz], xy)):
                np.add.at(across, nodes, te[far] - 1)
        both = lambda of: self.over_edges(of(y), of(x))
        sums = {
            "d": d, "t": t, "reach": reach, "o14": self.complete(), "cyc": self.cycles(), "across": across, "chord": both(lambda far: te * (te - 1) // 2),
            "tail": both(lambda far: t[far] - te), "leaf": both(lambda far: (d[far] - 1) * (d[far] - 2) // 2), "base": both(lambda far: te * (d[far] - 2)), "onward": both(lambda far: reach[far]),
        }
        found = induced(sums.__getitem__, lambda a: a // 6)
        return [found[i] for i in range(4, 15)]


def counted(edges: DataFrame, kernel: str, first: int, joined) -> DataFrame:
    """graph_id, node, orbit, k: a task counts a graph by the kernel, from orbit first on; graphs above GRAPH edges are counted by joins."""
    large = [r["graph_id"] for r in edges.groupBy("graph_id").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > GRAPH).collect()]

    def run(rows: pa.Table) -> pa.Table:
        g = Graph(*unpacked(rows.column("part").to_pylist()))
        ks = getattr(g, kernel)()
        graph = np.full(g.m * len(ks), rows.column("graph_id")[0].as_py(), np.int64)
        orbit = np.tile(np.arange(first, first + len(ks), dtype=np.int32), g.m)
        return pa.table([graph, np.repeat(g.names, len(ks)), orbit, np.stack(ks, axis=1).ravel()], names=["graph_id", "node", "orbit", "k"])

    small = packed(edges.filter(~F.col("graph_id").isin(large)) if large else edges).groupBy("graph_id").applyInArrow(run, COUNTED)
    return small.unionByName(joined(edges.filter(F.col("graph_id").isin(large))).select(*small.columns)) if large else small


def orbits(edges: DataFrame) -> DataFrame:
    """graph_id, node, orbit, k for the orbits of graphlets of two and three nodes (0: degree, 1 and 2: end and middle of an open
    path, 3: triangle); a node that touches an orbit zero times has k = 0. edges are distinct, with u < v."""
    return counted(edges, "three", 0, joined_orbits)


def joined_orbits(edges: DataFrame) -> DataFrame:
    """orbits by joins, for graphs too large for a task."""
    degree = degrees(edges)
    three = triangles(edges).select("graph_id", F.explode(F.array("a", "b", "c")).alias("node")).groupBy("graph_id", "node").agg(F.count(F.lit(1)).alias("t"))
    both = edges.select("graph_id", F.col("u").alias("node"), F.col("v").alias("other")).union(edges.select("graph_id", F.col("v").alias("node"), F.col("u").alias("other")))
    other = degree.select("graph_id", F.col("node").alias("other"), F.col("degree").alias("d"))
    reach = both.join(other, ["graph_id", "other"]).groupBy("graph_id", "node").agg(F.sum(F.col("d") - 1).alias("reach"))
    rows = degree.join(three, ["graph_id", "node"], "left").join(reach, ["graph_id", "node"]).withColumn("t", F.coalesce("t", F.lit(0)))
    ks = F.array(F.col("degree"), F.col("reach") - 2 * F.col("t"), (F.col("degree") * (F.col("degree") - 1) / 2).cast("bigint") - F.col("t"), F.col("t"))
    return rows.select("graph_id", "node", F.posexplode(ks).alias("orbit", "k"))


def ways(arcs: DataFrame) -> DataFrame:
    """graph_id, a, b, c: paths of two edges whose end a has the highest degree of the three (ties: number). Any two from a to c
    make a cycle, and every cycle is found once, so hubs are no middles of paths between all pairs of their neighbours."""
    below = lambda deg, name: (F.col(deg) < F.col("da")) | ((F.col(deg) == F.col("da")) & (F.col(name) < F.col("a")))
    down = arcs.select("graph_id", F.col("x").alias("a"), F.col("y").alias("b"), F.col("dx").alias("da"), F.col("dy").alias("db")).filter(below("db", "b")).drop("db")
    on = arcs.select("graph_id", F.col("x").alias("b"), F.col("y").alias("c"), F.col("dy").alias("dc"))
    return down.join(on, ["graph_id", "b"]).filter(below("dc", "c")).select("graph_id", "a", "b", "c")


def four_cycles_and_more(edges: DataFrame) -> DataFrame:
    """graph_id, node, orbit, k for graphlets of four nodes: 4 and 5 (ends and middles of a path), 6 and 7 (leaves and centre of a
    star), 8 (cycle), 9, 10, 11 (pendant, base and hub of a triangle with a tail), 12 and 13 (chord-free and chord nodes of a
    diamond), 14 (complete). Subgraphs are counted; induced counts follow by inclusion and exclusion."""
    return counted(edges, "four", 4, joined_four)


def induced(of, sixth) -> dict:
    """Orbits 4 to 14 from counts of subgraphs that needn't be induced; of gives a count by its name, as a column or as numbers."""
    r = {}
    r[14] = of("o14")
    r[13] = of("chord") - 3 * r[14]  # the node is an end of the chord
    r[12] = of("across") - 3 * r[14]
    r[11] = of("t") * (of("d") - 2) - 2 * r[13] - 3 * r[14]
    r[10] = of("base") - 2 * r[13] - 2 * r[12] - 6 * r[14]
    r[9] = of("tail") - 2 * r[12] - 3 * r[14]
    r[8] = of("cyc") - r[12] - r[13] - 3 * r[14]
    r[7] = sixth(of("d") * (of("d") - 1) * (of("d") - 2)) - r[11] - r[13] - r[14]
    r[6] = of("leaf") - r[9] - r[10] - 2 * r[12] - r[13] - 3 * r[14]
    # open walks of three edges that start at the node (its last node may be the first again: triangles)
    walks = of("onward") - of("d") * (of("d") - 1) - 2 * of("t")
    r[4] = walks - 2 * r[8] - r[10] - 2 * r[9] - 4 * r[12] - 2 * r[13] - 6 * r[14]
    # walks of three edges with the node second
    inside = (of("d") - 1) * of("reach") - 2 * of("t")
    r[5] = inside - 2 * r[8] - r[10] - 2 * r[11] - 2 * r[12] - 4 * r[13] - 6 * r[14]
    return r


def joined_four(edges: DataFrame) -> DataFrame:
    """four_cycles_and_more by joins, for graphs too large for a task."""
    both = edges.select("graph_id", F.explode(F.array(F.struct(F.col("u").alias("x"), F.col("v").alias("y")), F.struct(F.col("v").alias("x"), F.col("u").alias("y")))).alias("e")).select("graph_id", "e.*")
    d = staged(degrees(edges).withColumnRenamed("degree", "d"))
    end = lambda name: d.select("graph_id", F.col("node").alias(name), F.col("d").alias(f"d{name}"))
    arcs = staged(both.join(end("x"), ["graph_id", "x"]).join(end("y"), ["graph_id", "y"]).select("graph_id", "x", "y", "dx", "dy"))
    tri = staged(triangles(edges))
    t = tri.select("graph_id", F.explode(F.array("a", "b", "c")).alias("node")).groupBy("graph_id", "node").agg(F.count(F.lit(1)).alias("t"))
    reach = arcs.groupBy("graph_id", F.col("x").alias("node")).agg(F.sum(F.col("dy") - 1).alias("reach"))
    node = staged(d.join(reach, ["graph_id", "node"]).join(t, ["graph_id", "node"], "left").withColumn("t", F.coalesce("t", F.lit(0))))
    # triangles over each edge, both ways round
    pair = tri.select("graph_id", F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("b").alias("y")), F.struct(F.col("a").alias("x"), F.col("c").alias("y")), F.struct(F.col("b").alias("x"), F.col("c").alias("y")))).alias("e")).select("graph_id", "e.*")
    pair = pair.union(pair.select("graph_id", F.col("y").alias("x"), F.col("x").alias("y"))).groupBy("graph_id", "x", "y").agg(F.count(F.lit(1)).alias("te"))
    pair = staged(pair)
    far = node.select("graph_id", F.col("node").alias("y"), F.col("t").alias("ty"), F.col("reach").alias("ry"))
    link = arcs.join(pair, ["graph_id", "x", "y"], "left").withColumn("te", F.coalesce("te", F.lit(0))).join(far, ["graph_id", "y"])
    # complete graphlets: triangles with one more common neighbour
    abd = tri.select("graph_id", "a", "b", F.col("c").alias("e"))
    k4 = tri.join(abd, ["graph_id", "a", "b"]).filter("c < e").join(edges.select("graph_id", F.col("u").alias("c"), F.col("v").alias("e")), ["graph_id", "c", "e"])
    k4 = k4.select("graph_id", F.explode(F.array("a", "b", "c", "e")).alias("node")).groupBy("graph_id", "node").agg(F.count(F.lit(1)).alias("o14"))
    # cycles (not induced): a and c are on m - 1 cycles with each way between them, counted twice, and the way's middle on m - 1
    both_ways = ways(arcs).withColumn("m", F.count(F.lit(1)).over(W.partitionBy("graph_id", "a", "c")) - 1).filter("m > 0")
    shares = F.array(F.struct(F.col("a").alias("node"), F.col("m").alias("half")), F.struct(F.col("c").alias("node"), F.col("m").alias("half")), F.struct(F.col("b").alias("node"), (2 * F.col("m")).alias("half")))
    cyc = both_ways.select("graph_id", F.explode(shares).alias("e")).groupBy("graph_id", "e.node").agg((F.sum("e.half") / 2).cast("bigint").alias("cyc"))
    # sums over a node's edges and triangles
    edge = link.groupBy("graph_id", F.col("x").alias("node")).agg(
        F.sum(F.col("te") * (F.col("te") - 1) / 2).cast("bigint").alias("chord"),  # pairs of triangles on the same edge of the node
        F.sum(F.col("ty") - F.col("te")).alias("tail"),  # triangles of a neighbour that don't hold the node
        F.sum((F.col("dy") - 1) * (F.col("dy") - 2) / 2).cast("bigint").alias("leaf"),  # stars around neighbours
        F.sum(F.col("te") * (F.col("dy") - 2)).alias("base"),  # triangles with a tail at the neighbour
        F.sum("ry").alias("onward"),  # walks of three edges from the node, also those that turn back at the neighbour
    )
    sides = tri.select("graph_id", F.explode(F.array(F.struct(F.col("a").alias("node"), F.col("b").alias("x"), F.col("c").alias("y")), F.struct(F.col("b").alias("node"), F.col("a").alias("x"), F.col("c").alias("y")), F.struct(F.col("c").alias("node"), F.col("a").alias("x"), F.col("b").alias("y")))).alias("e")).select("graph_id", "e.*")
    opposite = sides.join(pair, ["graph_id", "x", "y"]).groupBy("graph_id", "node").agg(F.sum(F.col("te") - 1).alias("across"))
    rows = node
    for part in (k4, cyc, edge, opposite):
        rows = rows.join(part, ["graph_id", "node"], "left")
    rows = rows.fillna(0)
    r = induced(F.col, lambda a: (a / 6).cast("bigint"))
    out = rows.select("graph_id", "node", F.array(*[r[i].cast("bigint") for i in range(4, 15)]).alias("ks"))
    return out.select("graph_id", "node", F.posexplode("ks").alias("at", "k")).select("graph_id", "node", (F.col("at") + 4).alias("orbit"), "k")


def gdd(counts: DataFrame) -> DataFrame:
    """graph_id, orbit, k, n_nodes, value: nodes per (orbit, k >= 1), scaled by 1 / k and then to sum 1."""
    n = counts.filter("k >= 1").groupBy("graph_id", "orbit", "k").agg(F.count(F.lit(1)).alias("n_nodes"))
    total = n.groupBy("graph_id", "orbit").agg(F.sum(F.col("n_nodes") / F.col("k")).alias("s"))
    return n.join(total, ["graph_id", "orbit"]).select("graph_id", "orbit", "k", "n_nodes", (F.col("n_nodes") / F.col("k") / F.col("s")).alias("value"))


def d_gdd(one: DataFrame, two: DataFrame) -> DataFrame:
    """a, b, distance: Euclidean distance of the distributions of one orbit, for every pair of a graph of one and a graph of two.

    |x - y|^2 = |x|^2 + |y|^2 - 2 x.y, and only common k contribute to the product, so graphs meet by an equal join on k; pairs
    without a common k have what their norms give. The result is all pairs, so one should be few graphs; k-NN of many is the index's work.
    """
    norm = lambda df, name: df.groupBy(F.col("graph_id").alias(name)).agg(F.sum(F.col("value") * F.col("value")).alias(f"n{name}"))
    dot = one.select(F.col("graph_id").alias("a"), "k", F.col("value").alias("x")).join(two.select(F.col("graph_id").alias("b"), "k", F.col("value").alias("y")), "k").groupBy("a", "b").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    pairs = norm(one, "a").join(norm(two, "b")).join(dot, ["a", "b"], "left")
    return pairs.select("a", "b", F.sqrt(F.greatest(F.lit(0.0), F.col("na") + F.col("nb") - 2 * F.coalesce("dot", F.lit(0.0)))).alias("distance"))


def vectors(dist: DataFrame, orbit: int, least_k: int = 1) -> DataFrame:
    """series_id, values of one orbit, for the index: as long as the largest k that is there (least_k at least); none is left out."""
    rows = dist.filter(F.col("orbit") == orbit)
    size = max(least_k, rows.agg(F.max("k")).first()[0] or 0)
    rows = rows.groupBy("graph_id").agg(F.map_from_entries(F.collect_list(F.struct("k", "value"))).alias("m"))
    return rows.select(F.col("graph_id").alias("series_id"), F.transform(F.sequence(F.lit(1).cast("bigint"), F.lit(size).cast("bigint")), lambda k: F.coalesce(F.try_element_at("m", k), F.lit(0.0))).alias("values"))
