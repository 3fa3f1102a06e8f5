"""Which search to use, and which word fits (choices are made from counts and a few sampled queries)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import words
from .search import pages_closed_form
from .trie import Index


def choose_word(c: int, most_bits: int = 63) -> int:
    """The longest word whose packed key is one integer."""
    return most_bits // words.bits(c)


def read_share(index: Index, sample: DataFrame, k: int) -> float:
    """The share of leaves that a best-first search reads, by sampled queries."""
    leaves = index.leaves.count()
    mean = pages_closed_form(index, sample, k).agg(F.avg("pages")).first()[0] or 0.0
    return mean / max(1, leaves)


def choose_path(index: Index, queries: DataFrame, k: int, sample: DataFrame | None = None, limit: float = 0.3, driver_nodes: int = 200_000) -> str:
    """"scan" where an index would read over 30 % of its leaves, "best_first" for one query and few nodes, else "set"."""
    if read_share(index, sample if sample is not None else queries.limit(5), k) > limit:
        return "scan"
    if queries.limit(2).count() == 1 and index.nodes.count() <= driver_nodes:
        return "best_first"
    return "set"
