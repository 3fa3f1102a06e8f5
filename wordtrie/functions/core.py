"""NumPy kernels: rows of a matrix are series. Used by Arrow functions, by driver-side searches and by tests."""

from __future__ import annotations

import functools
from statistics import NormalDist

import numpy as np

FLAT = 1e-12


def znorm(x: np.ndarray) -> np.ndarray:
    """Mean 0 and population deviation 1; a constant series becomes all zero."""
    x = x - x.mean(axis=1, keepdims=True)
    sd = x.std(axis=1, keepdims=True)
    return np.where(sd < FLAT, 0.0, x / np.where(sd < FLAT, 1.0, sd))


def dft(x: np.ndarray, w: int, drop_dc: bool = True) -> np.ndarray:
    """The first w real values of the unitary spectrum: re, im, re, im ... from frequency 1 on (or DC first).

    The imaginary parts at frequency 0 and, for even n, n / 2 are always zero and not counted.
    """
    n = x.shape[1]
    most = n - 1 if drop_dc else n
    if not 1 <= w <= most:
        raise ValueError(f"w must be from 1 to {most} for n = {n}")
    spectrum = np.fft.rfft(x, axis=1) / np.sqrt(n)
    out = np.empty((len(x), 2 * (spectrum.shape[1] - 1)))
    out[:, 0::2], out[:, 1::2] = spectrum.real[:, 1:], spectrum.imag[:, 1:]
    if not drop_dc:
        out = np.concatenate([spectrum.real[:, :1], out], axis=1)
    return out[:, :w]


def weights(n: int, w: int, drop_dc: bool = True) -> np.ndarray:
    """How often each value counts in squared distances: 2 for its conjugate twin, 1 for DC and for frequency n / 2."""
    at = np.arange(w) + (0 if drop_dc else -1)
    frequency = np.where(at < 0, 0, 1 + at // 2)
    return np.where((frequency == 0) | (2 * frequency == n), 1.0, 2.0)


def idft(coeffs: np.ndarray, n: int, drop_dc: bool = True) -> np.ndarray:
    spectrum = np.zeros((len(coeffs), n // 2 + 1), complex)
    if not drop_dc:
        spectrum[:, 0], coeffs = coeffs[:, 0], coeffs[:, 1:]
    re, im = coeffs[:, 0::2], coeffs[:, 1::2]
    spectrum[:, 1 : 1 + re.shape[1]] += re
    spectrum[:, 1 : 1 + im.shape[1]] += 1j * im
    return np.fft.irfft(spectrum * np.sqrt(n), n, axis=1)


def paa(x: np.ndarray, w: int) -> np.ndarray:
    """Means of w equal segments; where w doesn't divide n, a value on a border counts for both sides in part."""
    n = x.shape[1]
    run = np.concatenate([np.zeros((len(x), 1)), np.cumsum(x, axis=1)], axis=1)
    edge = np.arange(w + 1) * n / w
    low = np.minimum(edge.astype(int), n - 1)
    at = run[:, low] + (edge - low) * x[:, low]
    return np.diff(at, axis=1) * w / n


@functools.cache
def chebyshev_basis(n: int, w: int) -> np.ndarray:
    """Orthonormal polynomials of degrees 1 to w on n equidistant points."""
    points = np.linspace(-1, 1, n)
    q, r = np.linalg.qr(np.polynomial.chebyshev.chebvander(points, w))
    return (q * np.sign(np.diag(r)))[:, 1:]


@functools.cache
def linear_basis(n: int, w: int) -> np.ndarray:
    """Orthonormal level and slope of each of w / 2 segments."""
    out = np.zeros((n, w))
    for s, part in enumerate(np.array_split(np.arange(n), w // 2)):
        out[part, 2 * s] = 1 / np.sqrt(len(part))
        slope = part - part.mean()
        if len(part) > 1:
            out[part, 2 * s + 1] = slope / np.linalg.norm(slope)
    return out


def chebyshev(x: np.ndarray, w: int) -> np.ndarray:
    return x @ chebyshev_basis(x.shape[1], w)


def piecewise_linear(x: np.ndarray, w: int) -> np.ndarray:
    return x @ linear_basis(x.shape[1], w)


def haar(x: np.ndarray, w: int) -> np.ndarray:
    """Orthonormal wavelet coefficients, coarse to fine, of the series padded with zeros to a power of two."""
    size = 1 << (x.shape[1] - 1).bit_length()
    x = np.pad(x, ((0, 0), (0, size - x.shape[1])))
    parts = []
    while x.shape[1] > 1:
        even, odd = x[:, 0::2], x[:, 1::2]
        parts.append((even - odd) / np.sqrt(2))
        x = (even + odd) / np.sqrt(2)
    return np.concatenate([x, *parts[::-1]], axis=1)[:, :w]


def adaptive_constant(x: np.ndarray, w: int) -> np.ndarray:
    """w / 2 segments of a series' own choice, as (mean, end) pairs: neighbours whose merging costs least are merged."""
    out = np.empty((len(x), 2 * (w // 2)))
    for i, row in enumerate(x):
        ends, total, count = list(range(1, len(row) + 1)), list(row), [1] * len(row)
        cost = lambda a: (total[a] / count[a] - total[a + 1] / count[a + 1]) ** 2 * count[a] * count[a + 1] / (count[a] + count[a + 1])
        costs = [cost(a) for a in range(len(row) - 1)]
        while len(ends) > w // 2:
            a = min(range(len(costs)), key=costs.__getitem__)
            total[a] += total.pop(a + 1)
            count[a] += count.pop(a + 1)
            ends[a] = ends.pop(a + 1)
            costs.pop(a)
            for b in (a - 1, a):
                if 0 <= b < len(costs):
                    costs[b] = cost(b)
        out[i, 0::2], out[i, 1::2] = np.array(total) / np.array(count), ends
    return out


def lb_adaptive(query: np.ndarray, reduced: np.ndarray) -> np.ndarray:
    """Bound of a raw query to series reduced by adaptive_constant: the query's means over each series' own segments."""
    run = np.concatenate([[0.0], np.cumsum(query)])
    ends = reduced[:, 1::2].astype(int)
    starts = np.concatenate([np.zeros((len(ends), 1), int), ends[:, :-1]], axis=1)
    length = ends - starts
    return np.sqrt((length * ((run[ends] - run[starts]) / length - reduced[:, 0::2]) ** 2).sum(axis=1))


def lb_weighted(a: np.ndarray, b: np.ndarray, weight: np.ndarray | float) -> np.ndarray:
    """Square root of the weighted squared differences: the bound of DFT (weights), PAA (n / w) and orthonormal bases (1)."""
    return np.sqrt(((a - b) ** 2 * weight).sum(axis=-1))


def mindist(lo: np.ndarray, hi: np.ndarray, query: np.ndarray, weight: np.ndarray | float) -> np.ndarray:
    gap = np.maximum(0.0, np.maximum(lo - query, query - hi))
    return np.sqrt((gap**2 * weight).sum(axis=-1))


def edges(breaks: dict, outer: str = "open") -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper edges per position and symbol (w x c)."""
    inner = np.array(breaks["inner"], float)
    w = len(inner)
    lo = np.full((w, 1), -np.inf) if outer == "open" else np.array(breaks["lo"], float)[:, None]
    hi = np.full((w, 1), np.inf) if outer == "open" else np.array(breaks["hi"], float)[:, None]
    return np.concatenate([lo, inner], axis=1), np.concatenate([inner, hi], axis=1)


def symbols(coeffs: np.ndarray, inner: np.ndarray) -> np.ndarray:
    """Number of inner breakpoints at or below each value."""
    out = np.empty(coeffs.shape, np.int16)
    for i in range(coeffs.shape[1]):
        out[:, i] = np.searchsorted(inner[i], coeffs[:, i], "right")
    return out


def gap_table(query: np.ndarray, lo: np.ndarray, hi: np.ndarray, weight: np.ndarray | float) -> np.ndarray:
    """Weighted squared gap of a query to each symbol of each position."""
    gap = np.maximum(0.0, np.maximum(lo - query[:, None], query[:, None] - hi))
    return gap**2 * np.broadcast_to(np.asarray(weight, float), query.shape)[:, None]


def lb_word(words: np.ndarray, table: np.ndarray) -> np.ndarray:
    return np.sqrt(table[np.arange(table.shape[0]), words].sum(axis=-1))


def gauss_breaks(c: int) -> list[float]:
    """Breakpoints that cut the standard normal distribution into c parts of one probability."""
    return [NormalDist().inv_cdf(a / c) for a in range(1, c)]


def depth_breaks(x: np.ndarray, c: int) -> np.ndarray:
    """Per column the order statistics of ranks floor(a * N / c), a = 1 to c - 1."""
    x = np.sort(x, axis=0)
    return x[[a * len(x) // c for a in range(1, c)]].T


def width_breaks(x: np.ndarray, c: int) -> np.ndarray:
    lo, hi = x.min(axis=0), x.max(axis=0)
    return lo[:, None] + np.arange(1, c) * ((hi - lo) / c)[:, None]


def distance(query: np.ndarray, x: np.ndarray) -> np.ndarray:
    return np.sqrt(((x - query) ** 2).sum(axis=-1))


def distance_capped(query: np.ndarray, row: np.ndarray, cap: float, block: int = 64) -> float:
    """The distance, or infinity as soon as it is known to be above cap."""
    total, most = 0.0, cap * cap * (1 + 1e-9) + 1e-12
    for at in range(0, len(row), block):
        total += float(((row[at : at + block] - query[at : at + block]) ** 2).sum())
        if total > most:
            return float("inf")
    return total**0.5


def sliding_dft(values: np.ndarray, n: int, w: int, stride: int = 1, refresh: int = 512) -> np.ndarray:
    """Coefficients of all windows of a recording by the shift recurrence, with a full transform now and then."""
    starts = range(0, len(values) - n + 1)
    frequency = np.arange(1, 2 + (w - 1) // 2)
    turn = np.exp(2j * np.pi * frequency / n)
    out, state = [], None
    for s in starts:
        if state is None or s % refresh == 0:
            state = np.fft.rfft(values[s : s + n])[frequency] / np.sqrt(n)
        else:
            state = (state + (values[s + n - 1] - values[s - 1]) / np.sqrt(n)) * turn
        if s % stride == 0:
            out.append(np.stack([state.real, state.imag], axis=1).ravel()[:w])
    return np.array(out).reshape(-1, w)


def gaussian_walk(ids: np.ndarray, n: int, seed: int) -> np.ndarray:
    """A random walk for each id, the same wherever it is made."""
    steps = np.stack([np.random.Generator(np.random.Philox(key=[seed, int(i)])).standard_normal(n) for i in ids]) if len(ids) else np.zeros((0, n))
    return np.cumsum(steps, axis=1)
