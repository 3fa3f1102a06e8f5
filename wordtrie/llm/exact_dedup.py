"""Exact de-duplication with counting quotient filters.

Each task builds counting quotient filters of its texts' 64-bit fingerprints. A filter keeps the whole fingerprint
(the quotient as a slot's address, the remainder in the slot), so filters merge without loss: their remainders are
already sorted and merging is a merge of sorted lists. Filters are cut at fixed quotients into blocks, the blocks of
one quotient range meet in one task and merge there, and fingerprints whose merged count is above one send their
rows on to verification of the bytes, by SHA-256 and length; all other rows are unique without another look.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACES, attach, groups_of, one_row_kept, signed, staged

#: Slots' flags: a run's last slot, and whether the slot is used.
RUN_END, USED = np.uint8(1), np.uint8(2)
#: Fingerprints that a task gathers before it emits its filter.
GATHER = 1 << 20


class CountingQuotientFilter:
    """A counting quotient filter over fingerprints of quotient_bits + remainder_bits bits.

    occupied[q] tells that quotient q has a run; the run's slots are sorted by remainder, lie at or after slot q and
    keep the order of the quotients (linear probing), and RUN_END marks the last. Every distinct fingerprint has one
    slot; a count above one is kept, less one, in an extension of that slot.
    """

    def __init__(self, quotient_bits: int, remainder_bits: int):
        if not 0 < quotient_bits < 40 or not 0 < remainder_bits <= 64 - quotient_bits:
            raise ValueError("a fingerprint has at most 64 bits")
        self.q, self.r = quotient_bits, remainder_bits
        self.occupied = np.zeros(1 << quotient_bits, bool)
        self.slots = np.zeros(0, np.uint64)
        self.flags = np.zeros(0, np.uint8)
        self.extended = np.zeros(0, np.int64)
        self.extra = np.zeros(0, np.int64)

    @classmethod
    def of(cls, fingerprints: np.ndarray, counts: np.ndarray | None = None, bits: int = 64, load: float = 0.75) -> CountingQuotientFilter:
        """From fingerprints in any order, each with a count (default 1)."""
        counts = np.ones(len(fingerprints), np.int64) if counts is None else counts
        order = np.argsort(fingerprints, kind="stable")
        fingerprints, counts = fingerprints[order], counts[order]
        first = np.flatnonzero(np.r_[True, fingerprints[1:] != fingerprints[:-1]]) if len(fingerprints) else np.zeros(0, np.int64)
        counts = np.add.reduceat(counts, first) if len(first) else counts
        return cls.of_sorted(fingerprints[first], counts, bits, load)

    @classmethod
    def of_sorted(cls, distinct: np.ndarray, counts: np.ndarray, bits: int = 64, load: float = 0.75) -> CountingQuotientFilter:
        q = min(max(1, math.ceil(math.log2(max(2, len(distinct) / load)))), bits - 1)
        self = cls(q, bits - q)
        quotients = (distinct >> np.uint64(self.r)).astype(np.int64)
        # linear probing in sorted order: each entry takes its own slot or the one after its predecessor's
        order = np.arange(len(distinct))
        at = np.maximum.accumulate(quotients - order) + order if len(distinct) else order
        self.slots = np.zeros(max(1 << q, int(at[-1]) + 1 if len(at) else 0), np.uint64)
        self.flags = np.zeros(len(self.slots), np.uint8)
        self.slots[at] = distinct & np.uint64((1 << self.r) - 1)
        self.flags[at] = USED
        self.occupied[quotients] = True
        if len(at):
            self.flags[at[np.r_[quotients[1:] != quotients[:-1], True]]] |= RUN_END
        self.extended, self.extra = at[counts > 1], counts[counts > 1] - 1
        return self

    def items(self) -> tuple[np.ndarray, np.ndarray]:
        """The sorted fingerprints and their counts."""
        used = np.flatnonzero(self.flags & USED)
        ends = (self.flags[used] & RUN_END).astype(np.int64)
        run = np.cumsum(ends) - ends
        quotients = np.flatnonzero(self.occupied)[run].astype(np.uint64) if len(used) else np.zeros(0, np.uint64)
        counts = np.ones(len(used), np.int64)
        counts[np.searchsorted(used, self.extended)] += self.extra
        return (quotients << np.uint64(self.r)) | self.slots[used], counts

    def count(self, fingerprint: int) -> int:
        quotient, remainder = fingerprint >> self.r, fingerprint & ((1 << self.r) - 1)
        if not self.occupied[quotient]:
            return 0
        runs_before = int(self.occupied[:quotient].sum())
        ends = np.flatnonzero(self.flags & RUN_END)
        begin = int(ends[runs_before - 1]) + 1 if runs_before else 0
        for slot in range(begin, int(ends[runs_before]) + 1):
            if self.flags[slot] & USED and int(self.slots[slot]) == remainder:
                at = np.searchsorted(self.extended, slot)
                return 1 + (int(self.extra[at]) if at < len(self.extended) and self.extended[at] == slot else 0)
        return 0

    @classmethod
    def merged(cls, filters: list[CountingQuotientFilter]) -> CountingQuotientFilter:
        """One filter with the counts of all: nothing is lost, whatever the sizes of the filters.

        Each filter's remainders are read in order, and the sorted lists are merged two by two.
        """
        parts = [f.items() for f in filters]
        while len(parts) > 1:
            parts = [_merged(*parts[i : i + 2]) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
        return cls.of_sorted(*parts[0], filters[0].q + filters[0].r)

    def to_bytes(self) -> bytes:
        """The used slots only: empty slots follow from the quotients."""
        used = np.flatnonzero(self.flags & USED)
        head = np.array([self.q, self.r, len(used), len(self.extended), len(self.slots)], np.int64)
        runs = np.packbits((self.flags[used] & RUN_END).astype(bool))
        ext = np.searchsorted(used, self.extended).astype(np.int64)
        gaps = np.flatnonzero(self.occupied).astype(np.uint32)
        return b"".join(x.tobytes() for x in (head, np.array([len(gaps)], np.int64), gaps, self.slots[used], ext, self.extra, runs))

    @classmethod
    def from_bytes(cls, data: bytes) -> CountingQuotientFilter:
        q, r, n, m, _, g = np.frombuffer(data, np.int64, 6)
        at = 48
        gaps = np.frombuffer(data, np.uint32, g, at).astype(np.int64)
        at += 4 * g
        slots = np.frombuffer(data, np.uint64, n, at)
        ext = np.frombuffer(data, np.int64, m, at + 8 * n)
        extra = np.frombuffer(data, np.int64, m, at + 8 * n + 8 * m)
        ends = np.unpackbits(np.frombuffer(data, np.uint8, -1, at + 8 * n + 16 * m), count=n).astype(np.int64)
        counts = np.ones(n, np.int64)
        counts[ext] += extra
        quotients = gaps[np.cumsum(ends) - ends].astype(np.uint64) if n else np.zeros(0, np.uint64)
        return cls.of_sorted((quotients << np.uint64(r)) | slots, counts, int(q + r))


def _merged(one: tuple[np.ndarray, np.ndarray], two: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two sorted lists of distinct fingerprints with counts made one."""
    (keys, counts), (others, more) = (one, two) if len(one[0]) >= len(two[0]) else (two, one)
    if not len(others):
        return keys, counts
    at = np.searchsorted(keys, others)
    both = keys[np.minimum(at, len(keys) - 1)] == others
    counts = counts.copy()
    counts[at[both]] += more[both]
    return np.insert(keys, at[~both], others[~both]), np.insert(counts, at[~both], more[~both])


def _texts(batches):
    """Of each row: the fingerprint, digest and length of its text without white space, and the bytes' number."""
    for batch in batches:
        prints, digests, sizes = [], [], []
        for text in batch.column("text"):
            data = text.as_buffer()
            data = (data.to_pybytes() if data is not None else b"").translate(None, SPACES)
            prints.append(xxhash.xxh64_intdigest(data))
            digests.append(hashlib.sha256(data).digest())
            sizes.append(len(data))
        columns = [batch.column("doc_id"), batch.column("n_chars"), batch.column("text_key"), pa.array(signed(np.array(prints, np.uint64))), pa.array(digests, pa.binary()), pa.array(sizes, pa.int64())]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_chars", "text_key", "print", "digest", "size"])


def _filters(blocks: int):
    def build(prints: list[np.ndarray]):
        values = np.sort(np.concatenate(prints))
        block = ((values >> np.uint64(32)) * np.uint64(blocks)) >> np.uint64(32)
        cuts = np.flatnonzero(np.r_[True, block[1:] != block[:-1], True])
        for a, b in zip(cuts[:-1], cuts[1:]):
            yield int(block[a]), CountingQuotientFilter.of(values[a:b]).to_bytes()

    def run(batches):
        held, n = [], 0
        for batch in batches:
            held.append(batch.column("print").to_numpy().view(np.uint64))
            n += batch.num_rows
            if n >= GATHER:
                yield _rows(build(held))
                held, n = [], 0
        if n:
            yield _rows(build(held))

    def _rows(pairs):
        pairs = list(pairs)
        return pa.RecordBatch.from_arrays([pa.array([p[0] for p in pairs], pa.int64()), pa.array([p[1] for p in pairs], pa.binary())], names=["block", "filter"])

    return run


def _repeated(batches):
    """Merge the filters of each block; the fingerprints counted above one, with their counts."""
    for rows in groups_of(batches, "block"):
        blocks = rows.column("block").to_numpy()
        cuts = np.flatnonzero(np.r_[True, blocks[1:] != blocks[:-1], True])
        data = rows.column("filter")
        for a, b in zip(cuts[:-1], cuts[1:]):
            whole = CountingQuotientFilter.merged([CountingQuotientFilter.from_bytes(data[int(i)].as_py()) for i in range(a, b)])
            prints, counts = whole.items()
            more = counts > 1
            yield pa.RecordBatch.from_arrays([pa.array(signed(prints[more])), pa.array(counts[more])], names=["print", "n_rows"])


def exact_duplicates(docs: DataFrame, per_block: int = 1 << 17, with_key: bool = False) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row for each row of docs (doc_id, text).

    Texts are equal when they are identical without the characters [\\x20\\x09-\\x0D]; a null text counts as empty, and
    all empty texts are equal. Of a group the row with the most code points in its original text stays, then the
    smallest doc_id (a null doc_id comes last). Rows that repeat a doc_id each count, and where the doc_id that
    stays is repeated in its group, all its rows in that tie are marked kept. An empty table gives an empty
    result; other columns are ignored. Fingerprints decide only what needs no further look: groups are made from the
    SHA-256 digest and length of all normalised bytes, which every row has since it is part of the result; what the filters spare is moving and grouping the rows that are unique. with_key adds text_key, the original text's xxhash64, by which rows
    that repeat a doc_id can be told apart.
    """
    spark = docs.sparkSession
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    texts = texts.withColumn("n_chars", F.length("text").cast("bigint")).withColumn("text_key", F.xxhash64("text"))
    rows = staged(texts.mapInArrow(_texts, "doc_id bigint, n_chars bigint, text_key bigint, print bigint, digest binary, size bigint"))
    blocks = max(1, rows.count() // per_block)
    filters = rows.select("print").mapInArrow(_filters(blocks), "block bigint, filter binary")
    repeated = filters.repartition("block").sortWithinPartitions("block").mapInArrow(_repeated, "print bigint, n_rows bigint")
    repeated = staged(repeated)
    routed = attach(rows, repeated.withColumn("again", F.lit(True)).select("print", "again"), ["print"], heavy=repeated)
    members = staged(routed.filter("again").select("doc_id", "n_chars", "text_key", "digest", "size"))
    best = F.max(F.struct(F.col("n_chars"), F.col("doc_id").isNotNull(), -F.col("doc_id")))
    groups = members.groupBy("digest", "size").agg(F.count(F.lit(1)).alias("group_size"), best.alias("best"))
    groups = staged(groups.select("digest", "size", "group_size", F.col("best.n_chars").alias("keep_chars"), (-F.col("best.col3")).alias("keep_id")))
    heavy = groups.select("digest", "size", F.col("group_size").alias("n_rows"))
    placed = attach(members, groups, ["digest", "size"], heavy=heavy)
    columns = ["doc_id", "keep_id", "group_size", "kept", "text_sha256"] + ["text_key"] * with_key
    same = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("n_chars") == F.col("keep_chars"))
    placed = placed.select("doc_id", "keep_id", "group_size", same.alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"), "text_key")
    single = routed.filter(F.col("again").isNull())
    single = single.select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("bigint").alias("group_size"), F.lit(True).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"), "text_key")
    return placed.select(columns).unionByName(single.select(columns))


def without_duplicates(docs: DataFrame) -> DataFrame:
    """The rows of docs, with all their columns, that stay: exactly one of each group, even where rows repeat both doc_id and text."""
    return one_row_kept(docs, exact_duplicates(docs, with_key=True).filter("kept"), "text_sha256")
