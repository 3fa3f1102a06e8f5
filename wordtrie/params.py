"""All parameters in one place, with the values that the experiments vary."""

from __future__ import annotations

import dataclasses


@dataclasses.dataclass(frozen=True)
class Params:
    n: int = 64  # length of a series
    w: int = 20  # real values kept of its spectrum, and symbols of its word
    c: int = 8  # symbols of the alphabet, and fan-out of the trie
    th: int = 100  # series in a leaf
    binning: str = "depth"  # or "width"
    outer: str = "open"  # outer edges of the alphabet: "open" is always safe, "observed" only if all rows were learned from
    exact: bool | None = None  # order statistics for breakpoints, or a mergeable sketch; None: exact up to EXACT_ROWS series
    k: int = 10
    nearest: int = 16  # leaves read beside the home leaf before the bound is fixed
    normalise: bool = True

    def __post_init__(self):
        if not (2 <= self.c <= 256 and self.w >= 1 and self.th >= 1 and self.n >= 2):
            raise ValueError(f"out of range: {self}")
        if self.w > self.n - (1 if self.normalise else 0):
            raise ValueError(f"a series of {self.n} values has no {self.w} independent coefficients")


#: Exact order statistics sort each coefficient's values in one task; beyond so many series a sketch is learned instead.
#: Any breakpoints keep bounds valid, so answers don't depend on this.
EXACT_ROWS = 2_000_000

#: The fixture that the driver's queries use: embeddings as series.
SMALL = Params(n=64, w=16, c=8, th=20, k=10)
WALK = Params(n=256, w=20, c=8, th=100, k=10)
#: Relative and absolute slack of every pruning test, against rounding of bounds.
SLACK = 1e-9


def padded(cap):
    """A bound above this may be pruned."""
    return cap * (1 + SLACK) + SLACK
