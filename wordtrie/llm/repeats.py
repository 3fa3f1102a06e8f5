"""Passages that repeat anywhere in a corpus: the plan that suffix-array and suffix-tree de-duplication share.

A window is W consecutive symbols (bytes, or words) of one text; a window repeats if it also starts somewhere else.
Sorting all suffixes would move many times the corpus, so suffixes are sorted where they are needed:

1. Every window points to an anchor inside it, the start of the k-gram with the smallest hash among those it holds. What the choice sees is the
   window alone, so equal windows have their anchors at the same offset. Consecutive windows with one anchor make a segment, about 2 / (W - k + 2) of them
   a symbol. A segment's key is a hash of its k-gram, which only brings segments together; its print, a 128-bit BLAKE2b digest of all
   its symbols' bytes, stands for its content.
2. Keys are counted, pre-aggregated. A key seen once repeats nothing. A key whose segments all have one print repeats all
   of their windows. Only other keys need a look at the symbols.
   A key that is held by more than LARGE different segments is not brought together either: its segments are cut by the
   anchors' offsets in the windows, the part that all windows of such a range share (longer than the k-gram) joins
   the key, and the parts are counted anew. At ranges of one offset a key is a whole window, so this ends.
3. For the others, one segment of each print sends its symbols to the task of its key. There the suffixes that begin at the
   anchors are ordered (by the kernel that the operator names), symbol by symbol and apart for each k-gram that a key may stand for, which gives the tree of their common prefixes; with the
   common lengths to the left of the anchors it gives how far the windows that a segment shares with another
   reach to either side. All such windows hold the anchor, so together they cover one interval.
4. Intervals go back to all segments of a print, are collected per text, and the text is cut.

Texts are known by doc_id and a hash of the text, so rows that repeat a doc_id, or have none, are told apart.
"""

from __future__ import annotations

import bisect
import dataclasses
import hashlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, attach, groups_of, limits, mixed, pieces_of, ranges, signed, staged, text_bytes

_salt = np.random.default_rng(23).integers(1, 1 << 63, 256, np.uint64) | np.uint64(1)
_blank = np.zeros(256, bool)
_blank[list(b" \t\n\x0b\x0c\r")] = True
PLACE = np.uint64((1 << 30) - 1)
#: Different segments of one key that a task takes, and into how many ranges of offsets those of a larger key are cut.
LARGE, RANGES = 20_000, 16
SEGMENT = "rid_a bigint, rid_b bigint, first int, last int, at int, key bigint, print bigint, more bigint"
CONTENT = ["key", "print", "more"]


@dataclasses.dataclass
class Read:
    """The symbols of texts end to end: a hash of each (equal for equal symbols), the limits of the texts in symbols, and their bytes.

    Words' bytes stand joined by one space; begin tells where each word's begin, and one place more.
    """

    hashes: np.ndarray
    ends: np.ndarray
    data: bytes
    begin: np.ndarray | None = None

    def cut(self, first: np.ndarray, last: np.ndarray) -> list[bytes]:
        """The bytes of the symbols from first to before last, for each pair."""
        if self.begin is not None:
            first, last = self.begin[first], self.begin[last] - 1
        data = self.data
        return [data[a:b] for a, b in zip(first.tolist(), last.tolist())]

    def prints(self, first: np.ndarray, last: np.ndarray) -> list[pa.Array]:
        digest = b"".join(hashlib.blake2b(x, digest_size=16).digest() for x in self.cut(first, last))
        return [pa.array(x) for x in np.frombuffer(digest, np.int64).reshape(-1, 2).T.copy()]


@dataclasses.dataclass(frozen=True)
class Symbols:
    """What texts are made of: bytes, or words."""

    words: bool
    window: int
    gram: int

    @property
    def size(self) -> int:
        """Bytes of a symbol where symbols are compared."""
        return 4 if self.words else 1

    def read(self, texts: pa.Array) -> Read:
        flat, ends = text_bytes(texts)
        if not self.words:
            return Read(_salt[flat], ends, flat.tobytes())
        begin, end = word_limits(flat, ends)
        hashes = Rolling(_salt[flat]).of(begin, end) | np.uint64(1)
        sizes = end - begin
        data = np.insert(flat[~_blank[flat]], np.cumsum(sizes), 32).tobytes()
        return Read(hashes, np.searchsorted(begin, ends), data, limits(sizes + 1))

    def spelt(self, members: list[bytes]) -> list[bytes]:
        """Members in symbols of one size: words get numbers, which among these members are equal for equal words only."""
        if not self.words:
            return members
        numbers: dict[bytes, int] = {}
        return [np.array([numbers.setdefault(w, len(numbers) + 1) for w in m.split(b" ")], ">u4").tobytes() for m in members]


def word_limits(flat: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of texts that lie end to end begin and end."""
    if not len(flat):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    inside = ~_blank[flat]
    edge = np.zeros(len(flat) + 1, bool)
    edge[ends] = True
    begin = np.flatnonzero(inside & (edge[:-1] | np.r_[True, ~inside[:-1]]))
    end = np.flatnonzero(inside & (edge[1:] | np.r_[~inside[1:], True])) + 1
    return begin, end


def _least(values: np.ndarray, width: int) -> np.ndarray:
    """The least of each width consecutive values."""
    n = len(values) - width + 1
    blocks = np.full(-(-len(values) // width) * width, np.iinfo(values.dtype).max, values.dtype)
    blocks[: len(values)] = values
    blocks = blocks.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).ravel()
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def segments(symbols: Symbols, texts: pa.Array):
    """Text, first window, last window, anchor (all from the text's start), key and print (two parts) of each segment."""
    w = symbols.window
    read = symbols.read(texts)
    ends = read.ends
    room = np.diff(ends) - w + 1
    some = np.flatnonzero(room > 0)
    if not len(some):
        empty = np.zeros(0, np.int64)
        return empty, empty, empty, empty, np.zeros(0, np.uint64), []
    grams = Rolling(read.hashes).grams(symbols.gram)
    packed = (grams & ~PLACE) | np.arange(len(grams), dtype=np.uint64)
    anchor = (_least(packed, w - symbols.gram + 1) & PLACE).astype(np.int64)
    windows = ranges(ends[:-1][some], room[some])
    anchor = anchor[windows]
    new = np.flatnonzero(np.r_[True, (anchor[1:] != anchor[:-1]) | (windows[1:] != windows[:-1] + 1)])
    first, last, at = windows[new], windows[np.r_[new[1:] - 1, len(windows) - 1]], anchor[new]
    text = np.searchsorted(ends, first, "right") - 1
    begin = ends[text]
    return text, first - begin, last - begin, at - begin, grams[at], read.prints(first, last + w)


def _segments(symbols: Symbols):
    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                text, first, last, at, key, prints = segments(symbols, rows.column("text"))
                if not len(text):
                    continue
                rid = [rows.column(c).take(pa.array(text)) for c in ("rid_a", "rid_b")]
                places = [pa.array(x.astype(np.int32)) for x in (first, last, at)]
                yield pa.RecordBatch.from_arrays([*rid, *places, pa.array(signed(key)), *prints], names=["rid_a", "rid_b", "first", "last", "at", *CONTENT])

    return run


def _fetch(symbols: Symbols):
    """The symbols' bytes of the chosen segments of each text."""

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                read = symbols.read(rows.column("text"))
                chosen = rows.column("chosen")
                flat, per = chosen.flatten(), np.diff(chosen.offsets.to_numpy())
                first, last, at = (flat.field(c).to_numpy() for c in ("first", "last", "at"))
                begin = np.repeat(read.ends[:-1], per)
                cut = read.cut(begin + first, begin + last + symbols.window)
                yield pa.RecordBatch.from_arrays([*(flat.field(c) for c in CONTENT), flat.field("many"), pa.array((at - first).astype(np.int32)), pa.array(cut, pa.binary())], names=[*CONTENT, "many", "left", "symbols"])

    return run


class Reach:
    """How far the windows reach that a member of a key's group shares with another member.

    merge(depth, a, b) tells that suffixes of group a and of group b have depth symbols in common. Members of a group
    lie in order of what is to the left of their anchors, so the longest common left part with a group is that of a
    neighbour; the smaller group looks up its members in the larger and is then sorted in. That only neighbours learn of each other loses
    nothing: whatever lies between shares more with both.
    """

    def __init__(self, symbols: Symbols, lefts: list[bytes]):
        self.window, self.bits = symbols.window, 8 * symbols.size
        self.lengths = [len(x) // symbols.size for x in lefts]
        room = max(map(len, lefts))
        self.width = 8 * room
        self.numbers = [int.from_bytes(x.ljust(room, b"\0"), "big") for x in lefts]
        order = sorted(range(len(lefts)), key=lambda i: (self.numbers[i], self.lengths[i]))
        self.rank = [0] * len(lefts)
        for r, i in enumerate(order):
            self.rank[i] = r
        self.order = order
        self.best_left, self.best_right = [-1] * len(lefts), [-1] * len(lefts)

    def left(self, i: int, j: int) -> int:
        same = (self.width - (self.numbers[i] ^ self.numbers[j]).bit_length()) // self.bits
        return min(same, self.lengths[i], self.lengths[j])

    def merge(self, depth: int, a: list[int], b: list[int]) -> list[int]:
        """a, b: ranks in order; the ranks of both in order."""
        if len(a) < len(b):
            a, b = b, a
        least = self.window - depth
        for rank in b:
            i, at = self.order[rank], bisect.bisect(a, rank)
            for near in a[max(0, at - 1) : at + 1]:
                j = self.order[near]
                left = self.left(i, j)
                if left >= least:
                    for x in (i, j):
                        if left > self.best_left[x]:
                            self.best_left[x] = left
                        if depth > self.best_right[x]:
                            self.best_right[x] = depth
        if len(b) < 8:
            for rank in b:
                bisect.insort(a, rank)
            return a
        a.extend(b)
        a.sort()
        return a


def _reaches(symbols: Symbols, kernel: Callable[[Symbols, list[bytes], Reach], None]):
    """From groups of segments with one key: the interval (from the anchor) that repeats, for each print that has one."""

    def run(batches):
        size = symbols.size
        for rows in groups_of(batches, "key"):
            keys, prints, more, many, lefts = (rows.column(c).to_numpy(zero_copy_only=False) for c in (*CONTENT, "many", "left"))
            data = rows.column("symbols").to_pylist()
            cuts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1], True]).tolist()
            out: list[tuple[int, int, int, int, int]] = []
            for a, b in zip(cuts[:-1], cuts[1:]):
                at = list({(prints[i], more[i]): i for i in range(a, b)}.values())  # repeated rows send theirs more than once
                spelt = dict(zip(at, symbols.spelt([data[i] for i in at])))
                grams: dict[bytes, list[int]] = {}
                for i in at:
                    grams.setdefault(spelt[i][size * lefts[i] : size * (lefts[i] + symbols.gram)], []).append(i)
                for same in grams.values():
                    if len(same) > 1 and not all(many[i] for i in same):
                        reach = Reach(symbols, [spelt[i][: size * lefts[i]][::-1] for i in same])
                        kernel(symbols, [spelt[i][size * lefts[i] :] for i in same], reach)
                    for x, i in enumerate(same):
                        if many[i]:
                            out.append((keys[i], prints[i], more[i], -lefts[i], len(spelt[i]) // size - lefts[i]))
                        elif len(same) > 1 and reach.best_right[x] >= 0:
                            out.append((keys[i], prints[i], more[i], -reach.best_left[x], reach.best_right[x]))
            columns = list(zip(*out)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, [pa.int64()] * 3 + [pa.int32()] * 2)], names=[*CONTENT, "lo", "hi"])

    return run


def _cut_by_offset(symbols: Symbols, width: int):
    """Segments cut at multiples of width of their anchors' offsets in the windows, with longer keys."""

    def run(batches):
        w = symbols.window
        for batch in batches:
            for rows in pieces_of(batch):
                read = symbols.read(rows.column("text"))
                ends = read.ends
                chosen = rows.column("chosen")
                flat, per = chosen.flatten(), np.diff(chosen.offsets.to_numpy())
                first, last, at = (flat.field(c).to_numpy().astype(np.int64) for c in ("first", "last", "at"))
                least, most = (at - last) // width, (at - first) // width
                n = most - least + 1
                one = np.repeat(np.arange(len(at)), n)
                part = ranges(least, n)
                text = np.repeat(np.arange(rows.num_rows), per)[one]
                first, last, at, begin = np.maximum(first[one], at[one] - (part + 1) * width + 1), np.minimum(last[one], at[one] - part * width), at[one], ends[:-1][text]
                rolling = Rolling(read.hashes)
                shared = rolling.of(begin + at - part * width, begin + at - (part + 1) * width + 1 + w)
                key = mixed(shared + part.astype(np.uint64)) ^ flat.field("key").to_numpy().view(np.uint64)[one]
                rid = [rows.column(c).take(pa.array(text)) for c in ("rid_a", "rid_b")]
                places = [pa.array(x.astype(np.int32)) for x in (first, last, at)]
                prints = read.prints(begin + first, begin + last + w)
                yield pa.RecordBatch.from_arrays([*rid, *places, pa.array(signed(key)), *prints], names=["rid_a", "rid_b", "first", "last", "at", *CONTENT])

    return run


def _with_chosen(docs: DataFrame, rows: DataFrame, columns: list[str]) -> DataFrame:
    """The texts that rows are about, each with its rows as the list chosen (at most some per symbol of the text)."""
    chosen = rows.groupBy("rid_a", "rid_b").agg(F.collect_list(F.struct(*columns)).alias("chosen"))
    return docs.join(chosen.hint("shuffle_hash"), ["rid_a", "rid_b"]).select("rid_a", "rid_b", "text", "chosen")


def covered(docs: DataFrame, symbols: Symbols, kernel, large: int = LARGE) -> DataFrame:
    """rid_a, rid_b, spans: the intervals (in symbols) of each text that repeat, one row for each text that has some."""
    docs = docs.select("rid_a", "rid_b", "text")
    found, width, spans = docs.mapInArrow(_segments(symbols), SEGMENT), symbols.window - symbols.gram + 1, []
    while True:
        found = staged(found)
        keys = found.groupBy("key").agg(F.count(F.lit(1)).alias("n_rows"), ((F.min("print") != F.max("print")) | (F.min("more") != F.max("more"))).alias("mixed"))
        keys = staged(keys.filter("n_rows > 1"))
        repeated = staged(attach(found, keys.select("key", "mixed"), ["key"], heavy=keys.select("key", "n_rows")).filter("mixed IS NOT NULL"))
        spans.append(repeated.filter("NOT mixed").select("rid_a", "rid_b", F.col("first").alias("lo"), (F.col("last") + symbols.window).alias("hi")))
        some = repeated.filter("mixed").drop("mixed")
        prints = some.groupBy(*CONTENT).agg(F.count(F.lit(1)).alias("n_rows"), F.min(F.struct("rid_a", "rid_b", "first", "last", "at")).alias("one"))
        prints = staged(prints.select(*CONTENT, "n_rows", "one.*"))
        huge = staged(prints.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.sum("n_rows").alias("n_rows")).filter(F.col("n") > large))
        rest = None
        if huge.head(1) and width > 1:
            flag = huge.select("key", F.lit(True).alias("huge"))
            prints = staged(attach(prints, flag, ["key"], heavy=huge.select("key", F.col("n").alias("n_rows"))))
            some = staged(attach(some, flag, ["key"], heavy=huge.select("key", "n_rows")))
            rest, some, prints = some.filter("huge"), some.filter("huge IS NULL").drop("huge"), prints.filter("huge IS NULL").drop("huge")
        texts = _with_chosen(docs, prints.withColumn("many", F.col("n_rows") > 1), [*CONTENT, "many", "first", "last", "at"])
        sent = texts.select("text", "chosen").mapInArrow(_fetch(symbols), "key bigint, print bigint, more bigint, many boolean, left int, symbols binary")
        reaches = staged(sent.repartition("key").sortWithinPartitions("key").mapInArrow(_reaches(symbols, kernel), "key bigint, print bigint, more bigint, lo int, hi int"))
        partly = attach(some, reaches, CONTENT, heavy=prints.select(*CONTENT, "n_rows")).filter("lo IS NOT NULL")
        spans.append(partly.select("rid_a", "rid_b", (F.col("at") + F.col("lo")).alias("lo"), (F.col("at") + F.col("hi")).alias("hi")))
        if rest is None:
            break
        width = -(-width // RANGES)
        found = _with_chosen(docs, rest, ["key", "first", "last", "at"]).mapInArrow(_cut_by_offset(symbols, width), SEGMENT)
    every = spans[0]
    for part in spans[1:]:
        every = every.unionByName(part)
    return every.groupBy("rid_a", "rid_b").agg(F.collect_list(F.struct("lo", "hi")).alias("spans"))


def joined_spans(lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Overlapping and touching intervals made one."""
    if not len(lo):
        return lo, hi
    order = np.argsort(lo, kind="stable")
    lo, hi = lo[order], np.maximum.accumulate(hi[order])
    new = np.r_[True, lo[1:] > hi[:-1]]
    return lo[new], hi[np.r_[np.flatnonzero(new)[1:] - 1, len(hi) - 1]]


def with_rid(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return docs.select("doc_id", text.alias("text"), F.coalesce("doc_id", F.lit(-1)).alias("rid_a"), F.xxhash64(text).alias("rid_b"))


def cut(docs: DataFrame, symbols: Symbols, kernel, emit: Callable[[pa.RecordBatch, Callable], pa.RecordBatch], schema: str, large: int = LARGE) -> DataFrame:
    """Find what repeats in docs and let emit make rows of each slice of texts; it gets the spans of row i by spans(i)."""
    keyed = with_rid(docs)
    spans = covered(keyed, symbols, kernel, large)
    texts = keyed.join(spans.hint("shuffle_hash"), ["rid_a", "rid_b"], "left").select("doc_id", "text", "spans")

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                lists = rows.column("spans")
                at = lists.offsets.to_numpy()
                lo, hi = (lists.values.field(c).to_numpy(zero_copy_only=False) for c in ("lo", "hi"))
                yield emit(rows, lambda i: joined_spans(lo[at[i] : at[i + 1]].astype(np.int64), hi[at[i] : at[i + 1]].astype(np.int64)))

    return texts.mapInArrow(run, schema)

