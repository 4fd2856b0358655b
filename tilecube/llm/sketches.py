"""Word shingles as sets of 64-bit hashes, and SetSketch registers of them.

A register holds a truncated, exponentially spaced minimum: every element of the set draws an exponential
variate for the register, and of the smallest, x, the register keeps 1 - log_b(x), rounded down and limited to its
range. The register of a union is the larger of two registers, so sketches merge. With base b near one,
two registers are equal about as often as the sets are similar; in general their order carries more, and the
similarity is estimated from the numbers of larger, smaller and equal registers by likelihood.
"""

from __future__ import annotations

import hashlib

import numpy as np

from tilecube.llm.pretokens import MULTIPLIERS, span_hashes

SHINGLE = 4
BANDS, BAND_SIZE = 32, 5
REGISTERS = BANDS * BAND_SIZE
BASE, LARGEST = 1.001, 65_534
_U = np.uint64
#: Texts' white space, by byte.
WHITE = np.zeros(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit integers, one to one."""
    with np.errstate(over="ignore"):
        x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
        return x ^ (x >> _U(31))


def _joined(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of k words from each position on."""
    n = len(words) - k + 1
    with np.errstate(over="ignore"):
        h = words[:n] + _U(k)
        for j in range(1, k):
            h = mix(h) * _U(5) + words[j : j + n]
        return mix(h)


def shingle_sets(texts: list[str | None], k: int = SHINGLE) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its runs of k words, of all its words if it has fewer; empty without words."""
    data = [(t or "").encode().lower() for t in texts]
    ends = np.cumsum([0, *(len(d) + 1 for d in data)])
    raw = np.frombuffer(b" ".join(data) + b" ", np.uint8)
    white = WHITE[raw]
    edge = np.flatnonzero(np.diff(np.concatenate([[True], white, [True]]).astype(np.int8)))
    starts, stops = edge[0::2], edge[1::2]
    hashes = mix(span_hashes(raw, starts, stops, MULTIPLIERS[0]) + (stops - starts).astype(_U))
    first = np.searchsorted(starts, ends)
    runs = _joined(hashes, k) if len(hashes) >= k else hashes[:0]
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        if b - a >= k:
            out.append(np.unique(runs[a : b - k + 1]))
        else:
            out.append(_joined(hashes[a:b], b - a) if b > a else hashes[:0])
    return out


_rng = np.random.Generator(np.random.PCG64(20240229))
_SCALE = _rng.integers(0, 1 << 64, REGISTERS, np.uint64) | _U(1)
_SHIFT = _rng.integers(0, 1 << 64, REGISTERS, np.uint64)


def registers(elements: np.ndarray) -> np.ndarray:
    """The registers of a non-empty set, from blocks of its elements that are merged."""
    low = np.full(REGISTERS, np.iinfo(np.uint64).max)
    with np.errstate(over="ignore"):
        for i in range(0, len(elements), 512):
            draws = elements[i : i + 512, None] * _SCALE + _SHIFT
            np.minimum(low, draws.min(axis=0), out=low)
    x = -np.log1p(-(low.astype(np.float64) + 0.5) / 2.0**64)
    return np.clip(np.floor(1 - np.log(x) / np.log(BASE)), 0, LARGEST + 1).astype(np.uint16)


def set_digest(elements: np.ndarray) -> bytes:
    """128 bits that stand for a whole set."""
    return hashlib.blake2b(elements.tobytes(), digest_size=16).digest()


def similarity(a: np.ndarray, b: np.ndarray, size_a: np.ndarray, size_b: np.ndarray) -> np.ndarray:
    """Most likely Jaccard similarities of pairs of sketches (rows of a and b) of sets of known sizes.

    With u and v the sizes' shares and p(x) = -log_b(1 - x (b - 1) / b), a register of the first is larger with
    probability p(u - v J) and smaller with p(v - u J). The likelihood is concave in J, so a search by thirds finds its peak.
    """
    larger, smaller = (a > b).sum(axis=1), (a < b).sum(axis=1)
    equal = a.shape[1] - larger - smaller
    u = size_a / (size_a + size_b)
    v = 1 - u

    def p(x):
        return -np.log1p(-np.clip(x, 1e-12, None) * (BASE - 1) / BASE) / np.log(BASE)

    def likelihood(j):
        up, down = p(u - v * j), p(v - u * j)
        return larger * np.log(up) + smaller * np.log(down) + equal * np.log(np.clip(1 - up - down, 1e-12, None))

    lo, hi = np.zeros(len(u)), np.minimum(u, v) / np.maximum(u, v)
    for _ in range(40):
        third = (hi - lo) / 3
        left = likelihood(lo + third) < likelihood(hi - third)
        lo, hi = np.where(left, lo + third, lo), np.where(left, hi, hi - third)
    return (lo + hi) / 2


def linked(a: np.ndarray, b: np.ndarray, percent: int = 80) -> bool:
    """Whether two sorted sets have 100 |a ∩ b| >= percent |a ∪ b|; the sizes alone may rule it out."""
    if not len(a) or not len(b) or 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)
