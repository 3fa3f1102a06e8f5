"""Substring de-duplication: suffix trees over word suffixes, partitioned by variable-length prefixes (see repeats).

The suffixes of one prefix (a k-gram of words) form a group, which is a subtree of the corpus' suffix tree. A group
that is larger than a memory-sized part is split by longer prefixes, word by word, until its parts fit; the split points
themselves are the top nodes of the subtree. Each part's tree is built from its suffixes, and internal nodes, being
words that several suffixes share, give the repeats: a node's depth is how far they reach to the right.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_bytes
from .repeats import LARGE, Reach, Symbols, cut

WINDOW, GRAM = 35, 10
#: Suffixes in a memory-sized part.
PART = 4_096


def _branches(strings: list[bytes], members: list[int], depth: int, size: int) -> tuple[int, list[list[int]]]:
    """Follow the members' common words from depth on; where they part, and the members of each branch."""
    while True:
        at = size * depth
        parts: dict[bytes, list[int]] = {}
        for i in members:
            parts.setdefault(strings[i][at : at + size], []).append(i)
        if len(parts) > 1 or b"" in parts:
            return depth, list(parts.values())
        depth += 1


def suffix_subtree(strings: list[bytes], members: list[int], depth: int, size: int, reach: Reach) -> list[int]:
    """Build the tree of the members top down and fold it bottom up; the members' left ranks in order."""
    todo: list[tuple] = [("grow", members, depth)]
    done: list[list[int]] = []
    while todo:
        what, *rest = todo.pop()
        if what == "grow":
            group, at = rest
            if len(group) == 1:
                done.append([reach.rank[group[0]]])
                continue
            at, parts = _branches(strings, group, at, size)
            if len(parts) == 1:  # all end here: equal suffixes
                parts = [[i] for i in parts[0]]
            todo.append(("fold", at, len(parts)))
            todo.extend(("grow", part, at) for part in parts)
        else:
            at, n = rest
            folded = done.pop()
            for _ in range(n - 1):
                folded = reach.merge(at, folded, done.pop())
            done.append(folded)
    return done[0]


def suffix_tree(symbols: Symbols, strings: list[bytes], reach: Reach) -> None:
    """Split the group by longer prefixes until parts are memory-sized, build their subtrees, and fold the top nodes."""
    size = symbols.size
    plan: list[tuple] = [("split", list(range(len(strings))), symbols.gram)]
    done: list[list[int]] = []
    while plan:
        what, *rest = plan.pop()
        if what == "fold":
            at, n = rest
            folded = done.pop()
            for _ in range(n - 1):
                folded = reach.merge(at, folded, done.pop())
            done.append(folded)
            continue
        group, depth = rest
        if len(group) <= PART:
            done.append(suffix_subtree(strings, group, depth, size, reach))
            continue
        at, parts = _branches(strings, group, depth, size)
        if len(parts) == 1:
            done.append(suffix_subtree(strings, group, at, size, reach))
            continue
        plan.append(("fold", at, len(parts)))
        plan.extend(("split", part, at) for part in parts)


def remove_repeats(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, texts: bool = True, large: int = LARGE) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, kept (the remaining words, joined by a space) for each row of docs (doc_id, text).

    Words are what stands between the characters [\\x20\\x09-\\x0D], unchanged. Removes every word that lies in a
    window of window words whose sequence also starts anywhere else, in the same text or in another; windows never cross
    texts and are judged on the input. A null or blank text has no words; texts shorter than window keep all; rows that
    repeat a text remove each other whole if it has window words; a null doc_id is kept as it is. Other columns are ignored, and an
    empty table gives no rows. texts tells whether to return kept; keys with more than large different segments are split.
    """

    def emit(rows: pa.RecordBatch, spans) -> pa.RecordBatch:
        flat, ends = text_bytes(rows.column("text"))
        data, words, removed, kept = flat.tobytes(), [], [], []
        for i in range(rows.num_rows):
            lo, hi = spans(i)
            own = data[int(ends[i]) : int(ends[i + 1])].split()
            words.append(len(own))
            removed.append(int((hi - lo).sum()))
            for a, b in zip(lo[::-1].tolist(), hi[::-1].tolist()):
                del own[a:b]
            kept.append(b" ".join(own))
        digests = [hashlib.sha256(k).hexdigest() for k in kept]
        columns = {"doc_id": rows.column("doc_id"), "n_words": pa.array(words, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array(digests, pa.string())}
        return pa.RecordBatch.from_pydict(columns | ({"kept": pa.array([k.decode() for k in kept], pa.string())} if texts else {}))

    schema = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string" + ", kept string" * texts
    return cut(docs, Symbols(True, window, gram), suffix_tree, emit, schema, large)
