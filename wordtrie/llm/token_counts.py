"""Token counts by a two-tier lookup on the map side: no pre-token is shuffled to be counted.

A first pass over all documents finds the frequent pre-tokens: each task keeps a summary of fixed size (frequent items by
Misra and Gries: what falls out takes its count off all others), and only summaries are added up. What holds at least one
in TABLE_ENTRIES of all pre-tokens, which can't be more than TABLE_ENTRIES, is broadcast with its token count.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pieces_of, staged, text_bytes
from .pretokens import Pretokens, characters, spelling, spelt, split, worker

VOCABULARY = "byte_bpe_50k.json"
#: Pre-tokens of a task's summary, and the most entries of the broadcast table. Both only save work; counts don't depend on them.
SUMMARY, TABLE_ENTRIES = 1 << 14, 1 << 17


class Summary:
    """The frequent pre-tokens of a stream: all with more than 1 / size of it are held, and no count is too high but for shared hashes."""

    def __init__(self, size: int = SUMMARY):
        self.size = size
        self.keys, self.counts, self.pieces = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, object)

    def add(self, points: np.ndarray, start: np.ndarray) -> None:
        if not len(start):
            return
        own, first, n = np.unique(spelling(points, start).hash, return_index=True, return_counts=True)
        at = np.searchsorted(self.keys, own)
        old = (self.keys[np.minimum(at, len(self.keys) - 1)] == own) if len(self.keys) else np.zeros(len(own), bool)
        self.counts[at[old]] += n[old]
        new = np.array(spelt(points, start, first[~old]), object)
        self.keys = np.insert(self.keys, at[~old], own[~old])
        self.counts = np.insert(self.counts, at[~old], n[~old])
        self.pieces = np.insert(self.pieces, at[~old], new)
        if len(self.keys) > 4 * self.size:
            self.cut()

    def cut(self) -> None:
        if len(self.keys) > self.size:
            less = np.partition(self.counts, -self.size - 1)[-self.size - 1]
            stay = self.counts > less
            self.keys, self.counts, self.pieces = self.keys[stay], self.counts[stay] - less, self.pieces[stay]


def _summaries(batches):
    summary = Summary()
    for batch in batches:
        for rows in pieces_of(batch):
            points, ends = characters(rows.column("text"))
            summary.add(points, split(points, ends))
    summary.cut()
    yield pa.RecordBatch.from_arrays([pa.array(summary.pieces, pa.string()), pa.array(summary.counts)], names=["piece", "n"])


def _encoded(name: str):
    def run(batches):
        for batch in batches:
            tool = worker(name)
            counts = [len(tool.tokens(p)) for p in batch.column("piece").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("piece"), pa.array(counts, pa.int32())], names=["piece", "count"])

    return run


def frequent_pretokens(docs: DataFrame, name: str = VOCABULARY, entries: int = TABLE_ENTRIES) -> tuple[list[str], list[int]]:
    """The pre-tokens that make at least 1 / entries of what the tasks' summaries of all documents hold, and their token counts."""
    found = staged(docs.select("text").mapInArrow(_summaries, "piece string, n bigint").groupBy("piece").agg(F.sum("n").alias("n")))
    total = found.agg(F.sum("n")).first()[0] or 0
    best = found.filter(F.col("n") * entries >= total).select("piece")
    got = best.mapInArrow(_encoded(name), "piece string, count int").toArrow()
    return got["piece"].to_pylist(), got["count"].to_pylist()


def count_tokens(docs: DataFrame, name: str = VOCABULARY, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row of docs (doc_id, text).

    A null text counts as empty: 0 bytes, 0 tokens. Rows are independent of each other, so repeated rows, null doc_ids
    and very long texts need no special care; other columns are ignored and an empty table gives no rows. A pre-token is looked up
    in a direct-mapped table that starts with the broadcast frequent ones, then in the worker's cache, and only then
    encoded by the library.
    """
    docs = docs.select("doc_id", "text")
    frequent = docs.sparkSession.sparkContext.broadcast(frequent_pretokens(docs, name))
    mark = frequent._jbroadcast.id()

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                texts = rows.column("text")
                tables: Pretokens = worker(name)
                tables.know(frequent.value, mark)
                counts = tables.counts(texts)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(np.diff(text_bytes(texts)[1])), pa.array(counts.astype(np.int64)), pa.array(counts > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return docs.mapInArrow(run, "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean")
