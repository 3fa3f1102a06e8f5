"""Suffix-array de-duplication: deep-shallow sorting of the suffixes at anchors (see repeats)."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_bytes
from .repeats import LARGE, Reach, Symbols, cut

WINDOW, GRAM = 400, 101
#: Bytes beyond the depth that suffixes are known to share which multikey quicksort compares, by so many at a time;
#: suffixes that are still tied have a long common prefix and go into a blind trie.
SHALLOW, STEP = 24, 8


def common_prefix(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    return n - ((int.from_bytes(a[:n], "big") ^ int.from_bytes(b[:n], "big")).bit_length() + 7) // 8


class BlindTrie:
    """Only branching depths and first bytes are kept; an insertion descends blindly and compares one string."""

    def __init__(self, strings: list[bytes]):
        self.strings, self.root = strings, None

    @staticmethod
    def _byte(s: bytes, depth: int) -> int:
        return s[depth] if depth < len(s) else -1

    def insert(self, i: int) -> None:
        s = self.strings[i]
        if self.root is None:
            self.root = [i]
            return
        node = self.root
        while isinstance(node, tuple):
            children = node[1]
            node = children.get(self._byte(s, node[0])) or next(iter(children.values()))
        other = self.strings[node[0]]
        depth = common_prefix(s, other)
        if depth == len(s) == len(other):
            node.append(i)
            return
        above, node = None, self.root
        while isinstance(node, tuple) and node[0] < depth:
            above, node = node, node[1][self._byte(s, node[0])]
        if isinstance(node, tuple) and node[0] == depth:
            node[1][self._byte(s, depth)] = [i]
            return
        fork = (depth, {self._byte(other, depth): node, self._byte(s, depth): [i]})
        if above is None:
            self.root = fork
        else:
            above[1][self._byte(s, above[0])] = fork

    def ordered(self) -> list[int]:
        out, todo = [], [self.root]
        while todo:
            node = todo.pop()
            if isinstance(node, tuple):
                todo.extend(node[1][c] for c in sorted(node[1], reverse=True))
            elif node:
                out.extend(node)
        return out


def deep_shallow(strings: list[bytes], known: int = 0, shallow: int = SHALLOW) -> list[int]:
    """Order of strings of which the first known bytes are the same: multikey quicksort, then blind tries."""
    out: list[int] = []
    todo = [(list(range(len(strings))), known)]
    while todo:
        items, depth = todo.pop()
        if len(items) < 2:
            out.extend(items)
        elif depth >= known + shallow:
            trie = BlindTrie(strings)
            for i in items:
                trie.insert(i)
            out.extend(trie.ordered())
        else:
            keys = {i: strings[i][depth : depth + STEP] for i in items}
            pivot = keys[items[len(items) // 2]]
            less, same, more = [], [], []
            for i in items:
                (same if keys[i] == pivot else less if keys[i] < pivot else more).append(i)
            todo.append((more, depth))
            if len(pivot) < STEP:
                todo.append((same, known + shallow))  # they end here and are equal
            else:
                todo.append((same, depth + STEP))
            todo.append((less, depth))
    return out


def suffix_array(symbols: Symbols, strings: list[bytes], reach: Reach) -> None:
    """Sort the suffixes, then merge neighbours from the longest common prefix down: the tree that the array stands for."""
    order = deep_shallow(strings, symbols.gram)
    heights = [common_prefix(strings[a], strings[b]) for a, b in zip(order[:-1], order[1:])]
    # a group of neighbours is kept at its first place; last tells its last place, first the first place of a last one
    group = {x: [reach.rank[i]] for x, i in enumerate(order)}
    first = list(range(len(order)))
    last = list(range(len(order)))
    for gap in sorted(range(len(heights)), key=lambda g: -heights[g]):
        a, b = first[gap], gap + 1
        group[a] = reach.merge(heights[gap], group[a], group.pop(b))
        end = last[b]
        last[a], first[end] = end, a


def remove_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, texts: bool = True, large: int = LARGE) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (the remaining bytes) for each row of docs (doc_id, text).

    Removes every byte that lies in a string of window bytes that also starts anywhere else, in the same text or in
    another; strings never cross texts and are judged on the input. A null text counts as empty; texts shorter than window keep all; rows that
    repeat a text remove each other whole if it has window bytes; a null doc_id is kept as it is. Other columns are
    ignored, and an empty table gives no rows. The remaining bytes may split a character, so kept is binary; texts tells whether to return it; keys with more
    than large different segments are split.
    """

    def emit(rows: pa.RecordBatch, spans) -> pa.RecordBatch:
        flat, ends = text_bytes(rows.column("text"))
        data, removed, runs, kept = flat.tobytes(), [], [], []
        for i in range(rows.num_rows):
            lo, hi = spans(i)
            begin, end = int(ends[i]), int(ends[i + 1])
            edges = [begin, *(begin + np.stack([lo, hi], axis=1).ravel()).tolist(), end]
            kept.append(b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2])))
            removed.append(int((hi - lo).sum()))
            runs.append(len(lo))
        digests = [hashlib.sha256(k).hexdigest() for k in kept]
        columns = {"doc_id": rows.column("doc_id"), "n_bytes": pa.array(np.diff(ends)), "n_removed": pa.array(removed, pa.int64()), "n_spans": pa.array(runs, pa.int64()), "kept_sha256": pa.array(digests, pa.string())}
        return pa.RecordBatch.from_pydict(columns | ({"kept": pa.array(kept, pa.binary())} if texts else {}))

    schema = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string" + ", kept binary" * texts
    return cut(docs, Symbols(False, window, gram), suffix_array, emit, schema, large)
