"""SentencePiece encoding by forward filtering and backward sampling, and lossless decoding.

A text's lattice has all vocabulary pieces that match somewhere in it. Pieces don't cross from a word into the next, so
the lattice falls into units (spaces and the word after them, however many; a line break stands alone) that are sampled
independently. Forward filtering gives each position of a unit the total weight of its prefixes; backward sampling
draws the last piece in proportion to the weight of what it leaves, and so on down to the start. Units of up to SHORT characters are filtered
once and kept, and sampling runs over all those of a batch at once; a longer one is filtered in logarithms, BLOCK characters at a
time, keeps one number a character, and finds its edges again on the way back. Uniform numbers come from a hash of the row's key and
the unit's and the step's numbers, so a row's segmentation doesn't depend on how rows are dealt.

Piece weights are (2 + rank) ** -sharpness, the vocabulary's merge order standing for frequency; a byte piece
(only where no single character piece matches) has the least weight. Texts are taken as they are: a space is the sign U+2581, and
a U+2581 in the text itself is spelt in bytes, so decoding gives back every text exactly.
"""

from __future__ import annotations

import itertools
import math
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Growing, limits, pieces_of, ranges, single_threaded, vocabulary

VOCABULARY, SHARPNESS, SEED = "piece_bpe_32k.model", 0.3, 1
#: States (positions of units) that a worker keeps before it starts over; characters of a unit that is filtered with
#: others (products of so many weights stay within floats), and of a block of a longer one.
KEPT, SHORT, BLOCK = 1 << 19, 200, 1 << 14
MARK = "▁"


class Vocabulary:
    """Pieces, their weights, and a trie of them whose edges are one sorted array (node << 21 | character)."""

    def __init__(self, name: str = VOCABULARY, sharpness: float = SHARPNESS):
        single_threaded()
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=vocabulary(name))
        pieces, self.bytes_, self.ids, plain = [], {}, {}, []
        for i in range(model.get_piece_size()):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.bytes_[int(piece[3:5], 16)] = i
                pieces.append(bytes([int(piece[3:5], 16)]))
            elif model.is_control(i) or model.is_unknown(i):
                pieces.append(b"")
            else:
                plain.append((-model.get_score(i), i, piece))
                pieces.append(piece.replace(MARK, " ").encode())
        self.pieces = np.array(pieces, object)
        #: by id; the last (id -1) is that of a character in bytes
        self.weights = np.zeros(len(pieces) + 1)
        for rank, (_, i, piece) in enumerate(sorted(plain)):
            self.ids[piece] = i
            self.weights[i] = (2.0 + rank) ** -sharpness
        self.weights[-1] = (2.0 + len(plain)) ** -sharpness
        self.longest = max(map(len, self.ids))
        #: Factor per character that keeps the products of a unit's weights within range; it cancels in all shares.
        self.scale = self.weights[-1] ** -0.5
        nodes, ends = {"": 0}, [-1]
        for piece in self.ids:
            for k in range(1, len(piece) + 1):
                if piece[:k] not in nodes:
                    nodes[piece[:k]] = len(nodes)
                    ends.append(self.ids.get(piece[:k], -1))
        self.node_id = np.array(ends, np.int64)
        edges = sorted((nodes[p[:-1]] << 21 | ord(p[-1]), n) for p, n in nodes.items() if p)
        self.keys, self.next = np.array([e[0] for e in edges], np.int64), np.array([e[1] for e in edges], np.int64)
        self.first = np.zeros(0x110000, np.int32)  # the nodes of single characters
        for p, n in nodes.items():
            if len(p) == 1:
                self.first[ord(p)] = n

    def decode(self, ids) -> str:
        return b"".join(self.pieces[i] for i in ids).decode()

    def matches(self, points: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, end and id of every piece in a run of characters; stop is where each character's unit ends.

        A character that is no piece itself gets an edge of its own, with id -1.
        """
        at = np.arange(len(points))
        node = self.first[points].astype(np.int64)
        alone = at[self.node_id[node] < 0]
        starts, ends, ids = [alone], [alone + 1], [np.full(len(alone), -1, np.int64)]
        length = 1
        at, node = at[node > 0], node[node > 0]
        while len(at):
            found = self.node_id[node]
            hit = found >= 0
            starts.append(at[hit])
            ends.append(at[hit] + length)
            ids.append(found[hit])
            more = at + length < stop[at]
            at, node = at[more], node[more]
            key = node << 21 | points[at + length].astype(np.int64)
            place = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            hit = self.keys[place] == key
            at, node = at[hit], self.next[place[hit]]
            length += 1
        return np.concatenate(starts), np.concatenate(ends), np.concatenate(ids)


_UNITS = re.compile(r"\n| +[^ \n]*|[^ \n]+")


class Sampler:
    """Filtered units of this worker as flat arrays, and sampling of many at once.

    A state is a position of a unit after its start. Its edges are the pieces that end there, with cumulative shares of
    the state's forward weight, and lead to the state at the piece's start (-1: the unit's start).
    """

    def __init__(self, name: str = VOCABULARY, sharpness: float = SHARPNESS):
        self.vocabulary = Vocabulary(name, sharpness)
        self.forget()

    def forget(self) -> None:
        self.known: dict[str, int] = {}
        self.begin = Growing(np.int32)  # first edge of each state
        self.share, self.piece, self.to = Growing(np.float32), Growing(np.int32), Growing(np.int32)
        self.spelt: list[list[int]] = []

    def _learn(self, units: list[str]) -> np.ndarray:
        """Forward filtering of new units, all together: the state of each one's end."""
        v = self.vocabulary
        text = "".join(units)
        points = _points(text)
        ends = limits(np.array([len(u) for u in units], np.int64))
        own = np.repeat(np.arange(len(units)), np.diff(ends))
        start, end, ids = v.matches(points, ends[1:][own])
        order = np.argsort(end, kind="stable")
        start, end, ids = start[order], end[order], ids[order]
        unit_start = ends[:-1][own[start]]
        weight = v.weights[ids] * v.scale ** (end - start)
        after = end - unit_start
        by_place = np.argsort(after, kind="stable")
        cuts = np.searchsorted(after[by_place], np.arange(1, int(after.max()) + 2))
        forward, share = np.ones(len(points) + 1), np.empty(len(end))
        for a, b in zip(cuts[:-1], cuts[1:]):
            e = by_place[a:b]
            part = weight[e] * np.where(start[e] == unit_start[e], 1.0, forward[start[e]])
            group = np.flatnonzero(np.r_[True, end[e][1:] != end[e][:-1]])
            total = np.add.reduceat(part, group)
            forward[end[e][group]] = total
            share[e] = part / np.repeat(total, np.diff(np.r_[group, len(e)]))
        run = np.cumsum(share)
        first = np.flatnonzero(np.r_[True, end[1:] != end[:-1]])
        last = np.r_[first[1:], len(end)] - 1
        run -= np.repeat(np.r_[0.0, run[last[:-1]]], last - first + 1)
        run[last] = 1.0
        states, edges = self.begin.used, self.share.used
        odd = np.flatnonzero(ids < 0)
        for j in odd.tolist():
            ids[j] = -1 - len(self.spelt)
            self.spelt.append([v.bytes_[x] for x in text[start[j]].encode()])
        self.begin.add(edges + first)
        self.share.add(run)
        self.piece.add(ids)
        self.to.add(np.where(start == unit_start, -1, states + start - 1))
        return states + ends[1:] - 1

    def sample(self, texts: list[str], keys: np.ndarray, seed: int):
        """Ids of all texts end to end, and the number of each text's."""
        if self.begin.used + len(self.spelt) > KEPT:
            self.forget()
        lists = [_UNITS.findall(t) for t in texts]
        counts = np.array([len(u) for u in lists], np.int64)
        flat = list(itertools.chain.from_iterable(lists))
        known = self.known
        long = [j for j, u in enumerate(flat) if len(u) > SHORT]
        state = [known.get(u, -1) for u in flat]
        new = list(dict.fromkeys(u for u, s in zip(flat, state) if s < 0 and len(u) <= SHORT))
        if new:
            known.update(zip(new, self._learn(new).tolist()))
            state = [known.get(u, -1) if s < 0 else s for u, s in zip(flat, state)]
        state = np.array(state, np.int64)
        begin, share, piece, to = (x.room for x in (self.begin, self.share, self.piece, self.to))
        number = ranges(np.zeros(len(counts), np.int64), counts).astype(np.uint64)
        salt = np.repeat(keys, counts) ^ (number * np.uint64(0x9E3779B97F4A7C15))
        alive = np.arange(len(state)) if not long else np.flatnonzero(state >= 0)
        state = state[alive]
        who, what = [], []
        step = 0
        while len(alive):
            u = _uniform(salt[alive] + np.uint64((seed << 20) + step))
            at = begin[state].astype(np.int64)
            ahead = np.flatnonzero(share[at] <= u)
            while len(ahead):
                at[ahead] += 1
                ahead = ahead[share[at[ahead]] <= u[ahead]]
            who.append(alive)
            what.append(piece[at])
            state = to[at].astype(np.int64)
            alive, state = alive[state >= 0], state[state >= 0]
            step += 1
        return self._written(who, what, counts, {j: self._long(flat[j], int(salt[j]), seed) for j in long})

    def _long(self, unit: str, salt: int, seed: int) -> np.ndarray:
        """The pieces of one long unit in order; a spelt character's as in the tables."""
        v, points, n = self.vocabulary, _points(unit), len(unit)
        with np.errstate(divide="ignore"):
            logs = np.log(v.weights)  # pieces that match have weights
        forward = np.zeros(n + 1)

        def edges(begin: int, end: int):
            """Start, end and id of the pieces that end in a block, by their ends."""
            first = max(0, begin - v.longest)
            start, stop, ids = v.matches(points[first:end], np.full(end - first, end - first))
            keep = np.flatnonzero(stop + first > begin)
            keep = keep[np.argsort(stop[keep], kind="stable")]
            return start[keep] + first, stop[keep] + first, ids[keep]

        for begin in range(0, n, BLOCK):
            start, stop, ids = edges(begin, min(n, begin + BLOCK))
            weight = logs[ids].tolist()
            held = [*forward[max(0, begin - v.longest) : begin + 1].tolist()]
            base, at = begin + 1 - len(held), 0
            start, stop = start.tolist(), stop.tolist()
            while at < len(stop):
                here, parts = stop[at], []
                while at < len(stop) and stop[at] == here:
                    parts.append(held[start[at] - base] + weight[at])
                    at += 1
                most = max(parts)
                held.append(most + math.log(sum(math.exp(x - most) for x in parts)))
            forward[begin + 1 : min(n, begin + BLOCK) + 1] = held[begin + 1 - base :]
        out, here, step = [], n, 0
        while here:
            begin = (here - 1) // BLOCK * BLOCK
            start, stop, ids = edges(begin, here)
            first = np.searchsorted(stop, np.arange(begin, here + 2)).tolist()
            share = np.exp(forward[start] + logs[ids] - forward[stop]).tolist()
            begins, ids, block = start.tolist(), ids.tolist(), here - begin
            draw = _uniform(np.uint64(salt) + np.uint64(seed << 20) + np.arange(step, step + block, dtype=np.uint64)).tolist()
            used = 0
            while here > begin:
                low, high = first[here - begin], first[here - begin + 1]
                u, at = draw[used] * sum(share[low:high]), low
                while at < high - 1 and share[at] <= u:
                    u -= share[at]
                    at += 1
                one = ids[at]
                if one < 0:
                    one = -1 - len(self.spelt)
                    self.spelt.append([v.bytes_[x] for x in unit[begins[at]].encode()])
                out.append(one)
                here, used = begins[at], used + 1
            step += used
        return np.array(out[::-1], np.int64)

    def _written(self, who, what, counts, whole):
        """Pieces were drawn from each unit's end to its start: put them in order, and bytes for spelt characters.

        whole: pieces of the units that were drawn alone.
        """
        if not who and not whole:
            return np.zeros(0, np.int32), np.zeros(len(counts), np.int64)
        per = np.zeros(int(counts.sum()), np.int64)
        for step, w in enumerate(who):
            per[w] = step + 1
        for j, own in whole.items():
            per[j] = len(own)
        ends = limits(per)
        out = np.empty(int(ends[-1]), np.int64)
        for step, (w, p) in enumerate(zip(who, what)):
            out[ends[w + 1] - 1 - step] = p
        for j, own in whole.items():
            out[ends[j] : ends[j + 1]] = own
        sizes = np.ones(len(out), np.int64)
        odd = np.flatnonzero(out < 0)
        sizes[odd] = [len(self.spelt[-int(i) - 1]) for i in out[odd]]
        first = limits(sizes)
        flat = np.empty(int(first[-1]), np.int32)
        flat[first[:-1]] = out
        for j in odd:
            spelt = self.spelt[-int(out[j]) - 1]
            flat[first[j] : first[j] + len(spelt)] = spelt
        at = first[ends[limits(counts)]]
        return flat, np.diff(at)


def _points(text: str) -> np.ndarray:
    """Code points of a text as pieces have them; no piece has a NUL, so the text's own mark is spelt in bytes."""
    return np.frombuffer(text.replace(MARK, "\0").replace(" ", MARK).encode("utf-32-le"), np.uint32)


def _uniform(x: np.ndarray) -> np.ndarray:
    """Numbers in [0, 1) from 64-bit values: the splitmix64 finaliser."""
    x = x + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(38)).astype(np.float64) / float(1 << 26)


_samplers: dict[tuple, Sampler] = {}


def sampler(name: str, sharpness: float) -> Sampler:
    if (name, sharpness) not in _samplers:
        _samplers[name, sharpness] = Sampler(name, sharpness)
    return _samplers[name, sharpness]


SCHEMA = {"doc_id": "bigint", "pieces": "array<int>", "n_pieces": "bigint", "pieces_crc32": "bigint", "lossless": "boolean"}


def encode(docs: DataFrame, columns=("doc_id", "pieces"), name: str = VOCABULARY, sharpness: float = SHARPNESS, seed: int = SEED) -> DataFrame:
    """One row for each row of docs (doc_id, text), with the columns asked for: pieces (ids of a sampled segmentation), n_pieces,
    pieces_crc32 (of the ids as little-endian unsigned 32-bit integers) and lossless (decoding gives the text back).

    The draw is seeded by doc_id (null counts as one key), so runs agree, and rows that repeat a doc_id and text agree.
    A null text counts as empty and has no pieces; other columns are ignored; an empty table gives no rows.
    """

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch, step=1 << 19):
                texts = [t or "" for t in rows.column("text").to_pylist()]
                tool = sampler(name, sharpness)
                flat, counts = tool.sample(texts, rows.column("key").to_numpy().view(np.uint64), seed)
                ends = limits(counts)
                out = {"doc_id": rows.column("doc_id"), "n_pieces": pa.array(counts, pa.int64())}
                if "pieces" in columns:
                    out["pieces"] = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int32()))
                places = list(zip(ends[:-1].tolist(), ends[1:].tolist()))
                if "pieces_crc32" in columns:
                    data = memoryview(flat.astype("<u4").tobytes())
                    out["pieces_crc32"] = pa.array([zlib.crc32(data[4 * a : 4 * b]) for a, b in places], pa.int64())
                if "lossless" in columns:
                    spelt = tool.vocabulary.pieces[flat].tolist()
                    out["lossless"] = pa.array([b"".join(spelt[a:b]) == t.encode() for t, (a, b) in zip(texts, places)], pa.bool_())
                yield pa.RecordBatch.from_pydict({c: out[c] for c in columns})

    keyed = docs.select("doc_id", "text", F.xxhash64("doc_id").alias("key"))
    return keyed.mapInArrow(run, ", ".join(f"{c} {SCHEMA[c]}" for c in columns))


def decode(encoded: DataFrame, name: str = VOCABULARY, sharpness: float = SHARPNESS) -> DataFrame:
    """doc_id and text from doc_id and pieces; null pieces give an empty text."""

    def run(batches):
        words = sampler(name, sharpness).vocabulary
        for batch in batches:
            texts = [words.decode(p or ()) for p in batch.column("pieces").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.mapInArrow(run, "doc_id bigint, text string")
