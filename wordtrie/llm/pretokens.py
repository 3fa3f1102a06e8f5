"""Byte-level BPE over whole batches: pre-tokens by array operations, their tokens from tables and caches.

The split is that of the byte-level pre-tokenizer: contractions, runs of letters, of digits or of other signs with one
space before them, and white space. Characters are classified once and runs are found by comparing neighbours. A pre-token of
at most 16 Latin characters is two integers that spell it. Known pre-tokens are numbered; a hash leads to a slot with a number, and
the integers, or all characters of longer ones, are compared with the number's before it counts. The others are encoded once each by the
tokenizers library, and kept.
"""

from __future__ import annotations

import dataclasses
import functools
import itertools
import sys

import numpy as np
import pyarrow as pa

from .common import Growing, Rolling, limits, mixed, ranges, single_threaded, text_bytes, vocabulary

LETTER, NUMBER, SPACE, OTHER = 1, 2, 3, 0
#: Pre-tokens from which a worker starts over before the next slice of texts, and the bits of its direct-mapped table's slots.
KEPT, SLOT_BITS = 1_000_000, 20
#: Characters that two integers of 64 bits spell.
SHORT = 16
_MASKS = np.array([[(1 << 8 * min(n, 8)) - 1, (1 << 8 * max(0, n - 8)) - 1] for n in range(SHORT + 1)], np.uint64)


@functools.cache
def classes() -> np.ndarray:
    import regex

    out = np.zeros(0x110000, np.uint8)
    signs = "".join(map(chr, (*range(0xD800), *range(0xE000, 0x110000))))
    for kind, pattern in ((LETTER, r"\p{L}"), (NUMBER, r"\p{N}"), (SPACE, r"\s")):
        found = "".join(regex.findall(pattern + "+", signs))
        out[np.frombuffer(found.encode("utf-32-le"), np.uint32)] = kind
    return out


@functools.cache
def salts() -> np.ndarray:
    return np.random.default_rng(11).integers(1, 1 << 63, 0x110000, np.uint64) | np.uint64(1)


def characters(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The code points of all texts end to end, and the n + 1 limits of the texts."""
    flat, ends = text_bytes(texts)
    points = np.frombuffer(flat.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    if len(points) == len(flat):
        return points, ends
    first = limits((flat & 0xC0) != 0x80)
    return points, first[ends]


def split(points: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """The starts of all pre-tokens, each text being split alone."""
    n = len(points)
    if not n:
        return np.zeros(0, np.int64)
    kind = classes()[points]
    begins = np.zeros(n + 1, bool)
    begins[ends] = True
    change = begins.copy()
    change[1:n] |= kind[1:] != kind[:-1]
    change[n] = True
    runs = np.flatnonzero(change)
    start, end = runs[:-1], runs[1:]
    what = kind[start]
    blank = what == SPACE
    # white space before something else in its text gives away its last character: a space joins what follows
    gives = blank & ~begins[end]
    last = end[gives] - 1
    is_space = points[last] == 32
    mark = change[:n].copy()
    mark[last] = True
    mark[last[is_space] + 1] = False
    # a lone apostrophe that nothing precedes in its pre-token opens a contraction
    quote = start[(what == OTHER) & (end - start == 1)]
    quote = quote[(points[quote] == 39) & mark[quote] & (quote + 1 < n)]
    quote = quote[~begins[quote + 1]]
    if len(quote):
        one = points[quote + 1]
        two = np.where((quote + 2 < n) & ~begins[np.minimum(quote + 2, n)], points[np.minimum(quote + 2, n - 1)], 0)
        short = np.isin(one, [ord(c) for c in "stmd"])
        long = ((one == ord("r")) & (two == ord("e"))) | ((one == ord("v")) & (two == ord("e"))) | ((one == ord("l")) & (two == ord("l")))
        for at, size in ((quote[short], 2), (quote[long], 3)):
            mark[at + 1] = False
            after = at + size
            after = after[after < n]
            mark[after] |= kind[after] == LETTER
    return np.flatnonzero(mark)


@dataclasses.dataclass
class Spelling:
    """Pre-tokens as two integers and their length (exact), or, if they are long or not Latin, a minus length and no integers.

    The hash leads to both kinds; different pre-tokens may share one, so it decides nothing alone.
    """

    low: np.ndarray
    high: np.ndarray
    size: np.ndarray
    hash: np.ndarray

    def of(self, which: np.ndarray) -> Spelling:
        return Spelling(self.low[which], self.high[which], self.size[which], self.hash[which])


def spelling(points: np.ndarray, start: np.ndarray) -> Spelling:
    size = np.diff(start, append=len(points))
    latin = np.zeros(len(points) + SHORT, np.uint8)
    np.copyto(latin[: len(points)], points, casting="unsafe")
    both = np.lib.stride_tricks.sliding_window_view(latin, SHORT)[start].view(np.uint64)
    both &= _MASKS[np.minimum(size, SHORT)]
    short = size <= SHORT
    if len(other := np.flatnonzero(points > 255)):
        short[np.searchsorted(start, other, "right") - 1] = False
    low, high = both[:, 0].copy(), both[:, 1].copy()
    found = mixed(low + mixed(high + size.astype(np.uint64)))
    if len(long := np.flatnonzero(~short)):
        low[long] = high[long] = 0
        ends = limits(size[long])
        found[long] = Rolling(salts()[points[ranges(start[long], size[long])]]).of(ends[:-1], ends[1:])
        size[long] *= -1
    return Spelling(low, high, size, found)


def spelt(points: np.ndarray, start: np.ndarray, which: np.ndarray) -> list[str]:
    data, end = points.tobytes(), np.append(start[1:], len(points))
    return [data[4 * a : 4 * b].decode("utf-32-le") for a, b in zip(start[which].tolist(), end[which].tolist())]


class Pretokens:
    """Numbers of pre-tokens, known or found, and for each number its token count or ids."""

    def __init__(self, name: str, with_ids: bool = False):
        single_threaded()
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(vocabulary(name))
        self.model, self.with_ids = self.whole.model, with_ids
        special = [str(t.content) for t in self.whole.get_added_tokens_decoder().values()]
        self.special = [s.encode() for s in special]
        byte_signs = [*range(33, 127), *range(161, 173), *range(174, 256)]
        rest = [b for b in range(256) if b not in byte_signs]
        self.signs = {b: chr(b) for b in byte_signs} | {b: chr(256 + i) for i, b in enumerate(rest)}
        self.latin = {b: self.signs[b] for b in range(256)}
        self._forget()

    def _forget(self) -> None:
        """Start over with an empty cache: memory stays bounded, results are the same."""
        self.numbers: dict[str, int] = {}
        self.slots = np.full(1 << SLOT_BITS, -1, np.int32)
        #: characters of all numbers end to end, and where each one's end; so for ids; or the token counts
        self.characters, self.ends = Growing(np.uint32), Growing(np.int64, 0)
        self.pool, self.id_ends, self.sizes = Growing(np.uint32), Growing(np.int64, 0), Growing(np.int64)
        self.low, self.high, self.lengths = Growing(np.uint64), Growing(np.uint64), Growing(np.int64)
        self.placed = None

    def tokens(self, piece: str) -> list:
        signs = piece.replace(" ", self.latin[32]) if piece.isascii() and piece.isprintable() else piece.encode().decode("latin-1").translate(self.latin)
        return self.model.tokenize(signs)

    def _numbered(self, pieces: list[str], counts: list[int] | None = None) -> np.ndarray:
        """The numbers of pre-tokens, new ones being encoded (or with the counts given) and kept, all together."""
        numbers, new = self.numbers, []
        out = np.empty(len(pieces), np.int32)
        for i, piece in enumerate(pieces):
            number = numbers.get(piece)
            if number is None:
                number = numbers[piece] = len(numbers)
                new.append(i)
            out[i] = number
        if not new:
            return out
        own = [pieces[i] for i in new]
        points = np.frombuffer("".join(own).encode("utf-32-le"), np.uint32)
        ends = limits(np.array([len(p) for p in own], np.int64))
        spelt_ = spelling(points, ends[:-1])
        self.ends.add(self.characters.used + ends[1:])
        self.characters.add(points)
        self.low.add(spelt_.low)
        self.high.add(spelt_.high)
        self.lengths.add(spelt_.size)
        if not self.with_ids:
            self.sizes.add([len(self.tokens(p)) for p in own] if counts is None else [counts[i] for i in new])
            return out
        ids = [[t.id for t in self.tokens(p)] for p in own]
        self.id_ends.add(self.pool.used + np.cumsum([len(x) for x in ids]))
        self.pool.add(np.fromiter(itertools.chain.from_iterable(ids), np.uint32))
        return out

    def know(self, frequent: tuple[list[str], list[int]], mark) -> None:
        """Place pre-tokens whose counts are known, unless those marked so are placed already."""
        if self.placed == mark or self.with_ids:
            return
        pieces, counts = frequent
        numbers = self._numbered(pieces, counts)
        if pieces:
            points = np.frombuffer("".join(pieces).encode("utf-32-le"), np.uint32)
            self.slots[self._slots(spelling(points, limits(np.array([len(p) for p in pieces]))[:-1]).hash)] = numbers
        self.placed = mark

    @staticmethod
    def _slots(keys: np.ndarray) -> np.ndarray:
        return (keys >> np.uint64(64 - SLOT_BITS)).astype(np.int64)

    def _same(self, points: np.ndarray, start: np.ndarray, own: Spelling, numbers: np.ndarray) -> np.ndarray:
        """Whether pre-tokens have the characters of the numbers (none: -1)."""
        ok = (numbers >= 0) & (self.lengths.room[numbers] == own.size)
        ok &= (self.low.room[numbers] == own.low) & (self.high.room[numbers] == own.high)
        at = np.flatnonzero(ok & (own.size < 0))
        if len(at):
            size = -own.size[at]
            differ = points[ranges(start[at], size)] != self.characters.room[ranges(self.ends.room[numbers[at]], size)]
            ok[at[np.add.reduceat(differ, limits(size)[:-1], dtype=np.int64) > 0]] = False
        return ok

    def look_up(self, points: np.ndarray, start: np.ndarray) -> np.ndarray:
        """The number of each pre-token."""
        if not len(start):
            return np.zeros(0, np.int32)
        if len(self.numbers) > KEPT:
            self._forget()
        own = spelling(points, start)
        slot = self._slots(own.hash)
        out = self.slots[slot]
        miss = np.flatnonzero(~self._same(points, start, own, out))
        if len(miss):
            _, first, back = np.unique(own.hash[miss], return_index=True, return_inverse=True)
            one = miss[first]
            found = self._numbered(spelt(points, start, one))
            self.slots[slot[one]] = found
            out[miss] = found[back]
            # pre-tokens with the hash of another one
            odd = miss[~self._same(points, start[miss], own.of(miss), out[miss])]
            out[odd] = self._numbered(spelt(points, start, odd))
        return out

    def odd(self, texts: pa.Array) -> np.ndarray:
        """Which texts hold one of the vocabulary's special strings: the library encodes those whole."""
        flat, ends = text_bytes(texts)
        data, out = flat.tobytes(), np.zeros(len(texts), bool)
        for mark in self.special:
            at = data.find(mark)
            while at >= 0:
                i = int(np.searchsorted(ends, at, "right")) - 1
                out[i] |= at + len(mark) <= ends[i + 1]
                at = data.find(mark, at + 1)
        return out

    def counts(self, texts: pa.Array) -> np.ndarray:
        points, ends = characters(texts)
        start = split(points, ends)
        numbers = self.look_up(points, start)
        total = limits(self.sizes.room[numbers])
        out = np.diff(total[np.searchsorted(start, ends)])
        for i in np.flatnonzero(self.odd(texts)):
            out[i] = len(self.whole.encode(texts[int(i)].as_py(), add_special_tokens=False).ids)
        return out

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids end to end, and the number of each text's."""
        points, ends = characters(texts)
        start = split(points, ends)
        at = self.look_up(points, start)
        begin = self.id_ends.room[at]
        sizes = self.id_ends.room[at + 1] - begin
        flat = self.pool.room[ranges(begin, sizes)]
        total = limits(sizes)[np.searchsorted(start, ends)]
        counts = np.diff(total)
        odd = np.flatnonzero(self.odd(texts))
        if len(odd):
            parts = np.split(flat, total[1:-1])
            for i in odd:
                parts[i] = np.array(self.whole.encode(texts[int(i)].as_py(), add_special_tokens=False).ids, np.uint32)
                counts[i] = len(parts[i])
            flat = np.concatenate(parts)
        return flat, counts


_workers: dict[tuple, Pretokens] = {}


def worker(name: str, with_ids: bool = False) -> Pretokens:
    """This process's own tables: Python workers are reused, so they serve later tasks as well."""
    if (name, with_ids) not in _workers:
        _workers[name, with_ids] = Pretokens(name, with_ids)
    return _workers[name, with_ids]


assert sys.byteorder == "little"
