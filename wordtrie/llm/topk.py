"""Exact top-k by inner product with the threshold algorithm over sorted per-dimension lists.

Queries go past the candidates in blocks: a block of queries has a fixed size and is broadcast, and every task reads its
candidates once, with no shuffle, in blocks of their own. In a candidate block each dimension's values form a sorted list, which a query
reads from the end that suits its sign. A round reads all lists of a query to one depth and scores whatever it meets for the first
time; the query is done with the block when the sum of the values at that depth, weighted by the query, is below its k-th
best score (no unseen candidate can reach it; ties need "below", not "at most") or when nothing is unseen. Rounds are
made for all queries together, and a task's k best go on to its next block, so a block may stop a query before its first
read. Only the k best of each task are shuffled.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import scratch, staged

#: Candidates whose lists are sorted together, queries that are broadcast at a time, and queries whose rounds are made together.
CANDIDATES, QUERIES, TOGETHER = 8_192, 16_384, 64
#: Depth of the first round; each next one is so many times deeper.
FIRST, DEEPER = 16, 4


def quantised(vectors: DataFrame, scale: int = 64) -> DataFrame:
    """vec_id and floor(scale * x) of each component; vectors that are null or hold a null, infinite or NaN component are left out."""
    whole = F.col("embedding").isNotNull() & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x.cast("double")) & (F.abs(x.cast("double")) < float("inf")))
    return vectors.filter(F.coalesce(whole, F.lit(False))).select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * scale).cast("bigint")).alias("v"))


class SortedLists:
    """The candidates of one block, with a sorted list of each dimension."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        self.ids, self.vectors = ids, vectors
        #: positions by ascending value, one row a dimension
        self.lists = np.argsort(vectors, axis=0, kind="stable").T.copy()
        self.largest = int(np.abs(vectors).max(initial=0))
        self._as: dict[type, np.ndarray] = {}
        self._ends: dict[int, np.ndarray] = {}

    def met(self, queries: np.ndarray, depth: int) -> np.ndarray:
        """Which candidates stand among the first depth of a list that a query reads: a product of signs and lists' ends."""
        n, dims = self.vectors.shape
        if depth == n:
            return np.ones((len(queries), n), bool)
        if depth not in self._ends:
            ends = np.zeros((2 * dims, n), np.float32)
            for j, own in enumerate(self.lists):
                ends[j, own[n - depth :]] = 1
                ends[dims + j, own[:depth]] = 1
            self._ends[depth] = ends
        return np.concatenate([queries > 0, queries < 0], axis=1).astype(np.float32) @ self._ends[depth] > 0

    def scores(self, queries: np.ndarray, rows: np.ndarray) -> np.ndarray:
        """Inner products as integers. Floats hold all partial sums exactly while they are small; beyond that integers do it."""
        bound = self.largest * int(np.abs(queries).max(initial=0)) * max(1, self.vectors.shape[1])
        kind = np.float32 if bound < 2**24 else np.float64 if bound < 2**53 else np.int64
        if kind not in self._as:
            self._as[kind] = self.vectors.astype(kind)
        held = self._as[kind] if len(rows) == len(self.ids) else self._as[kind][rows]
        return (queries.astype(kind) @ held.T).astype(np.int64)


class Best:
    """The k best of each query so far, by score, then by id. stops and reads count blocks left early and candidates scored."""

    def __init__(self, own: np.ndarray, queries: np.ndarray, k: int):
        self.own, self.queries, self.k = own, queries, k
        self.ids, self.scores = np.zeros((len(own), k), np.int64), np.zeros((len(own), k), np.int64)
        self.held = np.zeros(len(own), np.int64)
        self.stops, self.reads, self.blocks = (np.zeros(len(own), np.int64) for _ in range(3))

    def add(self, rows: np.ndarray, ids: np.ndarray, scores: np.ndarray) -> None:
        """Candidates of some queries (rows of queries, in order, repeated as often as they have candidates)."""
        if not len(rows):
            return
        which = np.unique(rows)
        held = self.held[which]
        old = np.repeat(which, held), np.concatenate([self.ids[q, :n] for q, n in zip(which, held)]), np.concatenate([self.scores[q, :n] for q, n in zip(which, held)])
        rows, ids, scores = (np.concatenate(pair) for pair in zip(old, (rows, ids, scores)))
        order = np.lexsort((ids, -scores, rows))
        rows, ids, scores = rows[order], ids[order], scores[order]
        first = np.searchsorted(rows, which)
        place = np.arange(len(rows)) - np.repeat(first, np.diff(np.append(first, len(rows))))
        keep = place < self.k
        rows, place = rows[keep], place[keep]
        self.ids[rows, place], self.scores[rows, place] = ids[keep], scores[keep]
        self.held[which] = np.minimum(self.k, np.diff(np.append(first, len(order))))

    def meet(self, block: SortedLists) -> None:
        for at in range(0, len(self.own), TOGETHER):
            self._rounds(block, np.arange(at, min(at + TOGETHER, len(self.own))))

    def _rounds(self, block: SortedLists, live: np.ndarray) -> None:
        n, dims = block.vectors.shape
        self.blocks[live] += 1
        unseen = np.ones((len(live), n), bool)
        base = live[0]
        before, depth = 0, min(FIRST, n)
        while True:
            full = self.held[live] == self.k
            # what an unseen candidate can reach: at depth 0 the lists' first values count
            edge = max(before - 1, 0)
            low, high = (block.vectors[block.lists[:, x], np.arange(dims)] for x in (edge, n - 1 - edge))
            queries = self.queries[live]
            reach = np.where(queries > 0, queries * high, queries * low).sum(axis=1) if dims else np.zeros(len(live), np.int64)
            stop = full & (reach < self.scores[live, self.k - 1])
            self.stops[live[stop]] += 1
            live, queries = live[~stop], queries[~stop]
            if not len(live):
                return
            fresh = block.met(queries, depth) & unseen[live - base]
            unseen[live - base] &= ~fresh
            self._score(block, live, queries, fresh)
            live = live[unseen[live - base].any(axis=1)]
            if not len(live):
                return
            before, depth = depth, min(depth * DEEPER, n)

    def _score(self, block: SortedLists, live: np.ndarray, queries: np.ndarray, fresh: np.ndarray) -> None:
        self.reads[live] += fresh.sum(axis=1)
        fresh &= block.ids[None, :] != self.own[live][:, None]
        met = np.flatnonzero(fresh.any(axis=0))
        scores, fresh = block.scores(queries, met), fresh[:, met]
        least = np.where(self.held[live] == self.k, self.scores[live, self.k - 1], np.iinfo(np.int64).min)
        some = np.flatnonzero(self.held[live] < self.k)
        if len(met) > self.k and len(some):  # no more than a round's own k best, and their ties, can stay
            own = np.where(fresh[some], scores[some], np.iinfo(np.int64).min)
            least[some] = np.partition(own, len(met) - self.k, axis=1)[:, len(met) - self.k]
        row, column = np.nonzero(fresh & (scores >= least[:, None]))
        self.add(live[row], block.ids[met[column]], scores[row, column])


def _arrays(rows) -> tuple[np.ndarray, list[np.ndarray]]:
    """Ids and vectors of an Arrow table or batch with vec_id and v."""
    column = rows.column("v")
    column = pa.concat_arrays(column.chunks) if isinstance(column, pa.ChunkedArray) and column.num_chunks else column
    if not len(column):
        return np.zeros(0, np.int64), []
    flat, ends = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
    return rows.column("vec_id").to_numpy(), [flat[a:b] for a, b in zip(ends[:-1], ends[1:])]


def _by_length(ids: np.ndarray, vectors: list[np.ndarray]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    lengths = np.array([len(v) for v in vectors], np.int64)
    return {int(n): (ids[at], np.stack([vectors[i] for i in at]).astype(np.int64)) for n in np.unique(lengths) for at in [np.flatnonzero(lengths == n)]}


def _passed(shared, k: int, report: bool):
    def run(batches):
        best = {n: Best(own, queries, k) for n, (own, queries) in shared.value.items()}

        def meet(held):
            rows = pa.Table.from_batches(held)
            for n, (ids, vectors) in _by_length(*_arrays(rows)).items():
                if n in best:
                    best[n].meet(SortedLists(ids, vectors))

        held, size = [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, CANDIDATES):
                part = batch.slice(at, CANDIDATES)
                if size + part.num_rows > CANDIDATES:
                    meet(held)
                    held, size = [], 0
                held, size = [*held, part], size + part.num_rows
        if held:
            meet(held)
        for b in best.values():
            if report:
                columns = [b.own, b.blocks, b.stops, b.reads]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["query_id", "blocks", "stops", "reads"])
                continue
            for at in range(0, len(b.own), 1024):
                keep = np.arange(k)[None, :] < b.held[at : at + 1024, None]
                columns = [np.repeat(b.own[at : at + 1024], b.held[at : at + 1024]), b.ids[at : at + 1024][keep], b.scores[at : at + 1024][keep]]
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["query_id", "vec_id", "score"])

    return run


def _searched(vectors: DataFrame, queries: DataFrame, k: int, scale: int, report: bool) -> DataFrame:
    spark = vectors.sparkSession
    schema = "query_id bigint, blocks bigint, stops bigint, reads bigint" if report else "query_id bigint, vec_id bigint, score bigint"
    table = staged(quantised(vectors, scale).filter("vec_id IS NOT NULL"))
    asked = quantised(queries, scale).filter("vec_id IS NOT NULL")
    n = asked.count()
    parts = -(-n // QUERIES) or 1
    asked = staged(asked.withColumn("b", F.pmod(F.xxhash64("vec_id", "v", F.lit(1)), F.lit(parts))))
    passes = scratch(spark)
    for b in range(parts):
        block = asked.filter(F.col("b") == b).select("vec_id", "v").toArrow()
        found = table.mapInArrow(_passed(spark.sparkContext.broadcast(_by_length(*_arrays(block))), k, report), schema)
        if parts == 1:
            return found
        found.write.parquet(f"{passes}/pass={b}")
    return spark.read.schema(schema).parquet(passes)


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, scale: int = 64) -> DataFrame:
    """query_id, rank, vec_id, score: the k candidates of vectors with the highest integer inner products.

    Both have vec_id and embedding. A candidate with the query's vec_id is its own row and left out. Ties go to the smaller
    vec_id; rows that repeat a vec_id each take part, as do repeated queries; a null vec_id takes no part, as vectors without a
    whole set of finite components do. Only vectors of the query's length are its candidates. With fewer than k
    candidates all are returned; an empty table gives no rows. Other columns are ignored. Scores must fit in 64 bits.
    """
    best = _searched(vectors, queries, k, scale, False)
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


def reads(vectors: DataFrame, queries: DataFrame, k: int = 20, scale: int = 64) -> DataFrame:
    """query_id, blocks, stops, reads: blocks of candidates that a query met, those the threshold stopped, and candidates scored."""
    found = _searched(vectors, queries, k, scale, True)
    return found.groupBy("query_id").agg(*[F.sum(c).alias(c) for c in ("blocks", "stops", "reads")])
