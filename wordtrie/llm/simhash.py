"""SimHash near-duplicates by multi-index hashing.

Fingerprints that occur more than once are one node. Two fingerprints at most RADIUS = 2 bits apart have a half of 32
bits that differs in one bit at most. So each node enters the table of each half by that half's value, and probes
the tables with the Hamming ball of radius one around its own half: with its own value and with the values that have
one more bit set (the other direction is the other node's probe). What meets in a bucket is verified on all 64
bits. A bucket that holds a large share of all nodes is dealt further, by thirds of the other half: that differs in RADIUS bits
at most, so of three parts one is the same. A bucket gives no list of pairs but a forest that joins the same nodes; components then come from rounds of
large-star and small-star contraction on tables in the shared folder.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import attach, groups_of, one_row_kept, pieces_of, signed, staged

RADIUS, SHINGLE, SEED = 2, 3, 42
#: Members of a bucket up to which all its pairs are compared at once; larger ones enumerate balls of the other half.
PAIRWISE = 256
#: Nodes of a bucket from which it is dealt further: LARGE, or 1/BUCKETS of all nodes if that is more, so at most 2 * BUCKETS are.
LARGE, BUCKETS = 20_000, 1_000
LOW = np.uint64(0xFFFFFFFF)
#: Of a half: where its thirds begin, and their masks.
THIRDS = ((0, 0x7FF), (11, 0x7FF), (22, 0x3FF))


def majority(hashes: np.ndarray) -> int:
    """Bits set in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        ones += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view(np.uint64)[0])


def shingle_hashes(data: bytes, shingle: int) -> np.ndarray:
    """Of each shingle of a text, in order; none of a text without words."""
    data = b" ".join(data.lower().split())
    if not data:
        return np.zeros(0, np.uint64)
    spaces = np.flatnonzero(np.frombuffer(data, np.uint8) == 32)
    ends = np.append(spaces, len(data))
    starts = np.append(0, spaces + 1)
    n = max(1, len(ends) - shingle + 1)
    ends = ends[shingle - 1 :] if len(ends) >= shingle else ends[-1:]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(data[a:b], SEED) for a, b in zip(starts[:n].tolist(), ends.tolist())), np.uint64, n)


def _fingerprints(shingle: int):
    def of(data: bytes) -> int:
        hashes = shingle_hashes(data, shingle)
        return majority(hashes) if len(hashes) else 0

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                found = []
                for text in rows.column("text"):
                    data = text.as_buffer()
                    found.append(of(data.to_pybytes()) if data is not None else 0)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("text_key"), pa.array(signed(np.array(found, np.uint64)))], names=["doc_id", "text_key", "print"])

    return run


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, text_key (the text's xxhash64) and the 64-bit fingerprint (as a signed integer) of each text."""
    texts = docs.select("doc_id", "text", F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_key"))
    return texts.mapInArrow(_fingerprints(shingle), "doc_id bigint, text_key bigint, print bigint")


def _probes(large: np.ndarray):
    """A row in its own bucket for each half (probe false), and one for each bucket with one more bit set.

    Buckets in large (sorted) give way to three, one for each third of the other half.
    """

    def run(batches):
        for batch in batches:
            prints = batch.column("print").to_numpy().view(np.uint64)
            for half in (0, 1):
                value = (prints >> np.uint64(32)) if half else prints & LOW
                keys, who, probe = [value], [prints], [np.zeros(len(prints), bool)]
                for bit in range(32):
                    clear = (value >> np.uint64(bit)) & np.uint64(1) == 0
                    keys.append(value[clear] | np.uint64(1 << bit))
                    who.append(prints[clear])
                    probe.append(np.ones(int(clear.sum()), bool))
                bucket = np.concatenate(keys) | np.uint64(half << 32)
                yield _bucketed(bucket, np.concatenate(who), np.concatenate(probe), half, large)

    return run


def _bucketed(bucket: np.ndarray, who: np.ndarray, probe: np.ndarray, half: int, large: np.ndarray) -> pa.RecordBatch:
    if len(large):
        hot = np.isin(bucket, large)
        other = who & LOW if half else who >> np.uint64(32)
        parts = [bucket[~hot], *(bucket[hot] | np.uint64((part + 1) << 33) | (other[hot] >> np.uint64(at) & np.uint64(mask)) << np.uint64(35) for part, (at, mask) in enumerate(THIRDS))]
        bucket = np.concatenate(parts)
        who, probe = (np.concatenate([x[~hot], x[hot], x[hot], x[hot]]) for x in (who, probe))
    return pa.RecordBatch.from_arrays([pa.array(signed(bucket)), pa.array(signed(who)), pa.array(probe)], names=["bucket", "print", "probe"])


class _Forest:
    def __init__(self):
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        up = self.up
        while (y := up.setdefault(x, x)) != x:
            up[x] = up[y] = up.setdefault(y, y)
            x = up[x]
        return x

    def join(self, x: int, y: int) -> bool:
        x, y = self.root(x), self.root(y)
        if x != y:
            self.up[max(x, y)] = min(x, y)
        return x != y


def _linked(half: int, table: np.ndarray, probes: np.ndarray):
    """Pairs of a bucket within RADIUS: table members among themselves, and probes with table members.

    All share the bucket's half but for one bit of the probes', so the other half may differ by RADIUS among the
    table's, by RADIUS - 1 between a probe and the table's.
    """
    if len(table) * (len(table) + len(probes)) <= PAIRWISE * PAIRWISE:
        both = np.concatenate([table, probes])
        a, b = np.nonzero(np.bitwise_count(table[:, None] ^ both[None, :]) <= RADIUS)
        keep = b > a
        yield from zip(table[a[keep]].tolist(), both[b[keep]].tolist())
        return
    bits = [1 << i for i in (range(32) if half else range(32, 64))]
    mask = np.uint64(sum(bits))
    flips = np.array([0, *bits, *(x | y for x, y in itertools.combinations(bits, 2))], np.uint64)
    table = np.sort(table)
    at_home = (probes & mask) | (table[0] & ~mask)
    for flip in flips[:33]:
        yield from _met(table, at_home ^ flip, probes)
    for flip in flips[1:]:
        yield from _met(table, table ^ flip, table)


def _met(table: np.ndarray, wanted: np.ndarray, who: np.ndarray):
    at = np.minimum(np.searchsorted(table, wanted), len(table) - 1)
    hit = table[at] == wanted
    yield from zip(who[hit].tolist(), table[at[hit]].tolist())


def _forests(batches):
    for rows in groups_of(batches, "bucket"):
        bucket = rows.column("bucket").to_numpy()
        prints = rows.column("print").to_numpy().view(np.uint64)
        probe = rows.column("probe").to_numpy(zero_copy_only=False) if rows.num_rows else np.zeros(0, bool)
        cuts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1], True])
        members = np.add.reduceat(~probe, cuts[:-1])
        a, b = [], []
        for i in np.flatnonzero((members > 0) & (np.diff(cuts) > 1)):
            part, kind = prints[cuts[i] : cuts[i + 1]], probe[cuts[i] : cuts[i + 1]]
            forest = _Forest()
            for x, y in _linked(int(bucket[cuts[i]]) >> 32 & 1, part[~kind], part[kind]):
                if forest.join(x, y):
                    a.append(x)
                    b.append(y)
        yield pa.RecordBatch.from_arrays([pa.array(signed(np.array(a, np.uint64))), pa.array(signed(np.array(b, np.uint64)))], names=["a", "b"])


def links(prints: DataFrame) -> DataFrame:
    """a, b: distinct fingerprints within RADIUS bits; not all pairs, but enough to join the same components."""
    low, high = F.col("print").bitwiseAND(F.lit(0xFFFFFFFF)), F.shiftrightunsigned("print", 32).bitwiseOR(F.lit(1 << 32))
    sizes = prints.select(F.explode(F.array(low, high)).alias("bucket")).groupBy("bucket").agg(F.count(F.lit(1)).alias("n"))
    most = max(LARGE, prints.count() // BUCKETS)
    large = np.array(sorted(r["bucket"] for r in sizes.filter(F.col("n") > most).collect()), np.uint64)
    probes = prints.select("print").mapInArrow(_probes(large), "bucket bigint, print bigint, probe boolean")
    return probes.repartition("bucket").sortWithinPartitions("bucket").mapInArrow(_forests, "a bigint, b bigint").distinct()


def components(edges: DataFrame) -> DataFrame:
    """node, component (its smallest node) for the nodes of edges (a, b), by alternating star contractions.

    A round joins every node's larger neighbours to its smallest (large star), then every node and its smaller
    neighbours to the smallest of them (small star); it ends when a round changes nothing. Each round's edges are
    written to the shared folder; only two numbers a round come to the driver.
    """
    edges = staged(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    before = None if edges.head(1) else (0, None)
    while True:
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = attach(both, least, ["a"]).filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        joined = attach(large, down, ["a"])
        small = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").union(down.select("a", F.col("m").alias("b"))).distinct()
        edges = staged(small)
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(now) == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
        before = tuple(now)


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, with_key: bool = False) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id: one row for each row of docs (doc_id, text).

    Texts are lower-cased in A-Z, words are what stands between the characters [\\x20\\x09-\\x0D], shingles are runs of words joined by a space, repeats
    included; fewer words make one shingle, and a text without words (null, too) has fingerprint zero. component_id is
    the smallest doc_id that links of at most RADIUS bits reach; null doc_ids take part and count as larger than
    all, a component without any other having a null component_id. Rows that repeat keep their rows. An empty table gives no rows; other columns are ignored.
    """
    rows = staged(fingerprints(docs, shingle))
    nodes = staged(rows.groupBy("print").agg(F.count(F.lit(1)).alias("n_rows"), F.min("doc_id").alias("least")))
    found = components(links(nodes))
    placed = nodes.join(found, nodes["print"] == found["node"], "left").select("print", "least", F.coalesce("component", "print").alias("component"))
    placed = staged(placed)
    lowest = placed.groupBy("component").agg(F.min("least").alias("component_id"))
    named = staged(attach(placed.select("print", "component"), lowest, ["component"]).select("print", "component_id", "component"))
    out = attach(rows, named, ["print"], heavy=nodes.select("print", "n_rows"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("print")), 16, "0").alias("fingerprint"), "component_id", *["text_key", "component"] * with_key)


def without_near_duplicates(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """The rows of docs, with all their columns, that stay: of each component one with its smallest doc_id."""
    found = near_duplicates(docs, shingle, with_key=True)
    return one_row_kept(docs, found.filter(F.col("doc_id").eqNullSafe(F.col("component_id"))), "component")
