"""Near-duplicates by SimHash and by the similarity of shingle sets; the sets themselves decide.

Texts with one set of shingles are one node. First come the links of SimHash by multi-index hashing (simhash.py, its shingles and radius):
fingerprints within two bits propose pairs of nodes, and those whose sets are similar enough are links. Similar texts are mostly
further apart than two bits, so min-hash bands propose the others. A node has BANDS keys, each made of ROWS min-hashes; nodes that share a
key meet in its bucket. A bucket's nodes are first compared with its smallest one, so that a group of copies gives as many
pairs as it has members. Buckets whose nodes aren't in one component then get a lead, the node whose shingles are the most usual among these
nodes, which is compared with all of the bucket. Two facts keep the others from meeting all:

* If x and y are alike, but y and the lead aren't, and the lead is no larger than x, then x and y share a shingle that the lead
  hasn't. (Else x and y have no more in common than y and the lead, which then were alike as well.)
* Sets that are alike share one among the first n - ceil(LEAST * n) + 1 of their n members, in any common order; of the smaller one, or of
  both if they are equal, n - ceil(n * 2 LEAST / (1 + LEAST)) + 1 members will do.

So with an order that has the lead's shingles last, and the others by their counts in a sketch of all these nodes' shingles, first
members that the lead hasn't must meet, and of these none that the sketch has once; those that the lead has must meet only
where a node is smaller than the lead. A group of copies of one text, too different to be alike in pairs, has what it shares
in its lead. Nodes that are far from the lead may be another such group: they go on to a next level with a lead of their own. What
meets is compared where it meets, in the bucket's task, which has the sets: once, and only while no link has joined the two,
unless the parities of the two sets tell that they are too different: each shingle flips one of PARITY
bits, so sets have at least as many shingles apart as they have bits apart. So a bucket gives links, fewer than its nodes, and
no pairs. A bucket whose sets are too large for a task is dealt over blocks, and each two blocks are compared.
So every pair that shares a bucket is compared, or is in one component already, or is known to be too different. A comparison counts
all shingles of both texts. Two nodes of similarity s share a bucket with probability 1 - (1 - s**ROWS)**BANDS (0.99993 for 0.8).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import attach, groups_of, limits, one_row_kept, pieces_of, ranges, signed, staged
from .simhash import SHINGLE as PRINTED
from .simhash import components, majority, shingle_hashes
from .simhash import links as simhash_links

#: Words of a shingle, and the least similarity of copies as a fraction.
SHINGLE, LEAST = 5, (4, 5)
BANDS, ROWS = 24, 5
#: Shingles whose min-hashes are made at once.
CHUNK = 1 << 12
#: Counters of the sketch (a power of two): fewer of them let more pairs meet and lose none.
COUNTERS = 1 << 20
#: Bits of a set's parities (a power of two, 64 at least): fewer of them let more pairs be compared and lose none.
PARITY = 512
#: Leads that a bucket's nodes are given one after the other. At the last level all that is left meets, so no pair is lost.
LEVELS = 4
#: Shingles of a bucket's nodes (32 MB) from which on the nodes are dealt over blocks, and each two blocks are a task's group.
BLOCK = 1 << 22
_random = np.random.default_rng(42)
FLIPS, FACTORS = _random.integers(0, 1 << 64, (2, BANDS * ROWS, 1), np.uint64)
FACTORS |= np.uint64(1)


def shingle_set(data: bytes, shingle: int = SHINGLE) -> np.ndarray:
    """The sorted distinct hashes of a text's shingles."""
    return np.unique(shingle_hashes(data, shingle))


def alike(n_a, n_b, common):
    """Whether sets of n_a and n_b members, common of them shared, have at least the similarity LEAST."""
    return LEAST[1] * common >= LEAST[0] * (n_a + n_b - common)


def band_keys(members: np.ndarray) -> np.ndarray:
    least = np.full(BANDS * ROWS, ~np.uint64(0))
    for at in range(0, len(members), CHUNK):
        np.minimum(least, ((members[at : at + CHUNK] ^ FLIPS) * FACTORS).min(axis=1), out=least)
    return np.array([xxhash.xxh64_intdigest(row.tobytes(), band) for band, row in enumerate(least.reshape(BANDS, ROWS))], np.uint64)


def _described(shingle: int):
    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                nodes, sizes, keys, prints = [], [], [], []
                for text in rows.column("text"):
                    data = text.as_buffer()
                    data = data.to_pybytes() if data is not None else b""
                    members, printed = shingle_set(data, shingle), shingle_hashes(data, PRINTED)
                    prints.append(majority(printed) if len(printed) else 0)
                    nodes.append(xxhash.xxh3_64_intdigest(members.tobytes()))
                    sizes.append(len(members))
                    keys.append(signed(band_keys(members)) if len(members) else [])
                columns = [rows.column("doc_id"), rows.column("text_key"), pa.array(signed(np.array(nodes, np.uint64))), pa.array(sizes, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(signed(np.array(prints, np.uint64)))], names=["doc_id", "text_key", "node", "size", "keys", "print"])

    return run


def _shared(batches):
    """The members of buckets with several nodes, each beside the smallest, which comes first."""
    for rows in groups_of(batches, "bucket"):
        bucket = rows.column("bucket").to_numpy()
        first = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        counts = np.diff(np.r_[first, len(bucket)])
        keep = np.repeat(counts > 1, counts)
        lead = np.repeat(first, counts)
        columns = [rows.column(c).to_numpy() for c in ("bucket", "node", "size")]
        columns += [columns[1][lead], columns[2][lead]]
        yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in columns], names=["bucket", "node", "size", "lead", "lead_size"])


def _sets(shingle: int):
    def run(batches):
        for batch in batches:
            sets = [shingle_set(text.as_buffer().to_pybytes(), shingle).tobytes() for text in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(sets, pa.binary())], names=["node", "members"])

    return run


def _members(value) -> np.ndarray:
    return np.frombuffer(value.as_buffer(), np.uint64)


def _counter(members: np.ndarray) -> np.ndarray:
    return (members & np.uint64(COUNTERS - 1)).astype(np.int64)


def _sketched(batches):
    """How many nodes have a shingle of each counter, for the counters that a task has met."""
    counts = np.zeros(COUNTERS, np.int64)
    for batch in batches:
        for value in batch.column("members"):
            np.add.at(counts, _counter(_members(value)), 1)
    met = np.flatnonzero(counts)
    yield pa.RecordBatch.from_arrays([pa.array(met), pa.array(counts[met])], names=["counter", "n"])


def _typical(counts):
    """How usual a node's members are: the mean of their counts."""

    def run(batches):
        for batch in batches:
            found = [float(counts.value[_counter(_members(value))].mean()) for value in batch.column("members")]
            yield pa.RecordBatch.from_arrays([batch.column("node"), pa.array(found, pa.float64())], names=["node", "usual"])

    return run


def first_members(members: np.ndarray, lead: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A set's first members that another set may have; which of them the lead has, and which are first enough for the smaller set."""
    own, n = counts[_counter(members)], len(members)
    held = np.isin(members, lead, assume_unique=True)
    less, more = LEAST[0], LEAST[1]
    first = np.lexsort((members, own, held))[: n + 1 + -less * n // more]
    early = np.arange(len(first)) < n + 1 + -2 * less * n // (less + more)
    kept = own[first] > 1
    return members[first[kept]], held[first[kept]], early[kept]


def parities(members: np.ndarray) -> np.ndarray:
    """Whether an even or an odd number of members falls on each of PARITY bits, as 64-bit words; bits that the sketch's counters don't use."""
    odd = np.bincount((members >> np.uint64(40) & np.uint64(PARITY - 1)).astype(np.int64), minlength=PARITY) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.uint64)


def most_shared(n_a, n_b, apart):
    """The most members that sets of n_a and n_b members share when apart bits of their parities differ."""
    return (n_a + n_b - apart) // 2


def _beside_lead(counts):
    """Of each node and its lead: how many members both have, the node's parities, and its first members as three lists.

    Members that the lead has count only in buckets with smaller nodes than the lead.
    """

    def run(batches):
        for batch in batches:
            common, odd, firsts, helds, earlies = [], [], [], [], []
            for one, two, smaller in zip(batch.column("members"), batch.column("lead_members"), batch.column("smaller").to_pylist()):
                node, lead = _members(one), _members(two)
                common.append(shared_members(node, lead))
                odd.append(parities(node).tobytes())
                first, held, early = first_members(node, lead, counts.value)
                keep = slice(None) if smaller else ~held
                firsts.append(signed(first[keep]))
                helds.append(held[keep])
                earlies.append(early[keep])
            kept = ["bucket", "node", "size", "lead", "lead_size", "component", "blocks"]
            flags = [pa.array(x, pa.list_(pa.bool_())) for x in (helds, earlies)]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(common, pa.int64()), pa.array(odd, pa.binary()), pa.array(firsts, pa.list_(pa.int64())), *flags], names=[*kept, "common", "odd", "firsts", "held", "early"])

    return run


def words_of(column: pa.ChunkedArray) -> np.ndarray:
    """A column of parities as rows of 64-bit words."""
    parts = [np.frombuffer(c.buffers()[2], np.uint64)[c.offset * PARITY // 64 :][: len(c) * PARITY // 64] for c in column.chunks if len(c)]
    return np.concatenate([np.zeros(0, np.uint64), *parts]).reshape(-1, PARITY // 64)


def _across(batches):
    """Links between a group's nodes that are in different components, beside those with the lead: no more than join what is alike.

    What a link has joined, or the lead, isn't compared again, so a group gives fewer links than it has nodes. Two nodes that go on
    aren't compared, nor are two of one block where a group has two blocks.
    """
    names = ("meeting", "node", "size", "lead", "lead_size", "component", "common", "onward", "block", "other")
    for rows in groups_of(batches, "meeting"):
        group, node, size, lead, lead_size, component, common, onward, block, other = (rows.column(c).to_numpy(zero_copy_only=False) for c in names)
        odd, sets = words_of(rows.column("odd")), rows.column("members")
        lengths = pc.list_value_length(rows.column("firsts")).to_numpy()
        firsts, held, early = (pc.list_flatten(rows.column(c)).to_numpy() for c in ("firsts", "held", "early"))
        entries = limits(lengths)
        near = alike(size, lead_size, common)
        cuts = np.flatnonzero(np.r_[True, group[1:] != group[:-1], True])
        links: list[tuple[int, int]] = []
        for begin, end in zip(cuts[:-1], cuts[1:]):
            labels = _joined(component[begin:end], lead[begin:end], near[begin:end])
            if (labels == labels[0]).all():
                continue
            part = slice(entries[begin], entries[end])
            owner = np.repeat(np.arange(end - begin), lengths[begin:end])
            order = np.argsort(firsts[part], kind="stable")
            values = firsts[part][order]
            place = np.empty(len(order), np.int64)
            place[order] = np.arange(len(order))
            until = np.searchsorted(values, firsts[part], "right")
            beyond = node[begin:end] != lead[begin:end]
            for i in np.flatnonzero(beyond):
                x, mine = begin + i, np.arange(entries[begin + i], entries[begin + i + 1]) - entries[begin]
                after = until[mine] - place[mine] - 1
                met = order[ranges(place[mine] + 1, after)]
                mine = np.repeat(mine, after)
                rest = (labels[owner[met]] != labels[i]) & beyond[owner[met]]
                met, mine = met[rest], mine[rest]
                y = begin + owner[met]
                small, large = np.minimum(size[x], size[y]), np.maximum(size[x], size[y])
                soon, soon_x = early[part][met], early[part][mine]
                enough = np.where(size[y] < size[x], soon, np.where(size[y] > size[x], soon_x, soon & soon_x))
                may = enough & (~held[part][met] | (small < lead_size[y])) & ~(onward[y] & onward[x]) & alike(small, large, small) & ((block[y] != block[x]) | (other[x] == block[x]))
                y = np.unique(y[may])
                apart = np.bitwise_count(odd[x] ^ odd[y]).sum(axis=1, dtype=np.int64)
                close = alike(size[x], size[y], most_shared(size[x], size[y], apart))
                y, members = y[close][np.argsort(apart[close], kind="stable")], _members(sets[x])
                for j in y.tolist():
                    if labels[j - begin] != labels[i] and alike(size[x], size[j], shared_members(members, _members(sets[j]))):
                        links.append((node[x], node[j]))
                        labels[labels == labels[j - begin]] = labels[i]
        pair = np.array(links, np.int64).reshape(-1, 2)
        pair = np.unique(np.stack([pair.min(axis=1), pair.max(axis=1)], axis=1), axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], names=["a", "b"])


def _joined(component: np.ndarray, lead: np.ndarray, near: np.ndarray) -> np.ndarray:
    """A label for each node of a group: one label for a component, and for all components that have a node near one lead."""
    labels = np.unique(component, return_inverse=True)[1]
    for one in np.unique(lead[near]):
        found = labels[near & (lead == one)]
        labels[np.isin(labels, found)] = found[0]
    return labels


def shared_members(a: np.ndarray, b: np.ndarray) -> int:
    if len(a) > len(b):
        a, b = b, a
    return int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum()) if len(a) else 0


def _compared(batches):
    for batch in batches:
        keep, one, two = [], batch.column("one"), batch.column("two")
        for at in range(batch.num_rows):
            a, b = _members(one[at]), _members(two[at])
            if alike(len(a), len(b), shared_members(a, b)):
                keep.append(at)
        yield batch.select(["a", "b"]).take(pa.array(keep, pa.int64()))


def verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sets (node, members) are similar enough."""
    one = attach(pairs, sets.select(F.col("node").alias("a"), F.col("members").alias("one")), ["a"])
    both = attach(one, sets.select(F.col("node").alias("b"), F.col("members").alias("two")), ["b"])
    return both.select("a", "b", "one", "two").mapInArrow(_compared, "a bigint, b bigint")


def _meetings(spread: DataFrame, sets: DataFrame) -> DataFrame:
    """a, b: pairs that share a bucket, but were in different components, and are alike: enough of them to join all that such pairs join.

    spread: bucket, node, size, lead, lead_size, component.
    """
    spark, links, counts = spread.sparkSession, spread.sparkSession.createDataFrame([], "a bigint, b bigint"), None
    for level in range(1, LEVELS + 1):
        sizes = spread.groupBy("bucket").agg(F.count(F.lit(1)).alias("n_rows"), (F.min("component") != F.max("component")).alias("parted"), F.ceil(F.sum("size") / BLOCK).alias("blocks"))
        sizes = staged(sizes.filter("parted"))
        if not sizes.head(1):
            break
        parted = attach(spread.select("bucket", "node", "size", "component"), sizes.select("bucket", "parted", "blocks"), ["bucket"], heavy=sizes.select("bucket", "n_rows"))
        parted = staged(parted.filter("parted").drop("parted"))
        if counts is None:
            own = staged(sets.join(parted.select("node").distinct(), "node", "left_semi"))
            got = own.mapInArrow(_sketched, "counter bigint, n bigint").groupBy("counter").agg(F.sum("n").alias("n")).toArrow()
            counted = np.zeros(COUNTERS, np.int64)
            counted[got["counter"].to_numpy()] = got["n"].to_numpy()
            counts = spark.sparkContext.broadcast(counted)
            usual = staged(own.mapInArrow(_typical(counts), "node bigint, usual double"))
        scored = staged(attach(parted, usual, ["node"]))
        leads = scored.groupBy("bucket").agg(F.max(F.struct("usual", "size", "node")).alias("lead"), F.min("size").alias("least"))
        leads = leads.select("bucket", F.col("lead.node").alias("lead"), F.col("lead.size").alias("lead_size"), (F.col("least") < F.col("lead.size")).alias("smaller"))
        led = attach(scored.drop("usual"), staged(leads), ["bucket"], heavy=sizes.select("bucket", "n_rows"))
        both = attach(attach(led, own, ["node"]), own.select(F.col("node").alias("lead"), F.col("members").alias("lead_members")), ["lead"])
        schema = "bucket bigint, node bigint, size bigint, lead bigint, lead_size bigint, component bigint, blocks bigint, common bigint, odd binary, firsts array<bigint>, held array<boolean>, early array<boolean>"
        beside = staged(both.select("bucket", "node", "size", "lead", "lead_size", "component", "blocks", "smaller", "members", "lead_members").mapInArrow(_beside_lead(counts), schema))
        near = beside.filter((F.col("node") != F.col("lead")) & alike(F.col("size"), F.col("lead_size"), F.col("common")))
        links = links.union(near.select(F.col("lead").alias("a"), F.col("node").alias("b")))
        far = (3 * F.col("common") < F.col("size") + F.col("lead_size") - F.col("common")) if level < LEVELS else F.lit(False)
        met = beside.withColumn("onward", far).withColumn("block", F.pmod(F.xxhash64("node"), "blocks")).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1)))
        met = met.withColumn("meeting", F.xxhash64("bucket", F.least("block", "other"), F.greatest("block", "other"))).drop("bucket", "blocks").join(own, "node")
        links = links.union(staged(met.repartition("meeting").sortWithinPartitions("meeting", "node").mapInArrow(_across, "a bigint, b bigint").distinct()))
        if level < LEVELS:
            spread = staged(beside.filter(far).select("bucket", "node", "size", "component"))
    return links.distinct()


def within_two_bits(rows: DataFrame) -> DataFrame:
    """a, b: pairs of nodes by SimHash, from rows of node and print: enough to join all nodes that fingerprints within its radius join.

    Nodes of one fingerprint are paired with the least of them, which stands for the fingerprint.
    """
    both = staged(rows.groupBy("print", "node").agg(F.count(F.lit(1)).alias("n")))
    prints = staged(both.groupBy("print").agg(F.min("node").alias("first"), F.count(F.lit(1)).alias("n_rows")))
    one = attach(both.select("print", "node"), prints.select("print", "first"), ["print"], heavy=prints.select("print", "n_rows"))
    found, first = simhash_links(prints), prints.select("print", "first")
    for side in ("a", "b"):
        found = attach(found, first.select(F.col("print").alias(side), F.col("first").alias(f"first_{side}")), [side])
    pairs = one.select(F.col("first").alias("a"), F.col("node").alias("b")).union(found.select("first_a", "first_b")).filter("a <> b")
    return pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def similar(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, text_key (the text's xxhash64), component_id, component: one row for each row of docs (doc_id, text).

    Words are those of simhash.near_duplicates; fewer than shingle words make one shingle, and all texts without words are
    copies of each other. component_id is the smallest doc_id that chains of similar texts reach, null doc_ids
    counting as larger than all.
    """
    keyed = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    keyed = keyed.withColumn("text_key", F.xxhash64("text"))
    rows = staged(keyed.mapInArrow(_described(shingle), "doc_id bigint, text_key bigint, node bigint, size bigint, keys array<bigint>, print bigint"))
    nodes = staged(rows.groupBy("node").agg(F.count(F.lit(1)).alias("n_rows"), F.min("doc_id").alias("least"), F.min("text_key").alias("text_key"), F.max("size").alias("size"), F.min("keys").alias("keys")))
    met = nodes.select("node", "size", F.explode("keys").alias("bucket")).repartition("bucket").sortWithinPartitions("bucket", "size", "node")
    shared = staged(met.mapInArrow(_shared, "bucket bigint, node bigint, size bigint, lead bigint, lead_size bigint"))
    printed = staged(within_two_bits(rows.select("node", "print")))
    met = shared.select("node").union(printed.select("a")).union(printed.select("b")).distinct()
    wanted = nodes.select("node", "text_key").join(met, "node", "left_semi")
    texts = keyed.select("text_key", "text").join(wanted, "text_key").dropDuplicates(["node"])
    sets = staged(texts.mapInArrow(_sets(shingle), "node bigint, members binary"))
    small, large = F.least("size", "lead_size"), F.greatest("size", "lead_size")
    stars = shared.filter(F.col("node") != F.col("lead")).filter(alike(small, large, small)).select(F.col("lead").alias("a"), F.col("node").alias("b"))
    stars = staged(stars.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).union(printed).distinct())
    links = staged(verified(stars, sets))
    found = components(links)
    spread = staged(attach(shared, found, ["node"]).withColumn("component", F.coalesce("component", "node")))
    more = staged(_meetings(spread, sets))
    if more.head(1):
        found = components(links.union(more))
    placed = staged(nodes.join(found, "node", "left").select("node", "least", F.coalesce("component", "node").alias("component")))
    lowest = placed.groupBy("component").agg(F.min("least").alias("component_id"))
    named = staged(attach(placed.select("node", "component"), lowest, ["component"]).select("node", "component_id", "component"))
    return attach(rows.select("doc_id", "text_key", "node"), named, ["node"], heavy=nodes.select("node", "n_rows")).select("doc_id", "text_key", "component_id", "component")


def without_similar(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """The rows of docs, with all their columns, that stay: of each component one with its smallest doc_id."""
    kept = similar(docs, shingle).filter(F.col("doc_id").eqNullSafe(F.col("component_id")))
    return one_row_kept(docs, kept, "component")
