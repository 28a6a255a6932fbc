"""SetSketch registers over word shingles: mergeable, and equal more often the more two sets share.

Register i holds floor(1 - log_b(min over elements of h_i)) for exponential
h_i of rate ``RATE``, cut off at 0 and ``TOP + 1``. The least hash decides, so a
union's registers are the maxima of its parts'. With a base near 1, registers of
two sets agree about as often as their Jaccard similarity.
"""

from __future__ import annotations

import math

import numpy as np

from tilecomp.llm._text import Piece, mix, rolling, windows

#: Base, rate and top of the register scale (16 bits).
BASE, RATE, TOP = 1.001, 20.0, (1 << 16) - 2
REGISTERS = 336
_A = mix(np.arange(1, REGISTERS + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)
_B = mix(np.arange(1, REGISTERS + 1, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))


def shingles(p: Piece, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text in order, where each text's begin, and words by text.

    A shingle is k consecutive words in ASCII lower case. A text of fewer words
    has one shingle, the whole; one without words has none.
    """
    w = p.words()
    h = p.hashes(w, lower=True)
    at = windows(w, k)
    short = np.flatnonzero((w.counts > 0) & (w.counts < k))
    start, end = np.concatenate([at, w.offs[short]]), np.concatenate([at + k, w.offs[short + 1]])
    row = np.searchsorted(w.offs, start, "right") - 1
    got = rolling(h, start, end, "word")
    order = np.lexsort((got, row))
    got, row = got[order], row[order]
    keep = np.ones(len(got), bool)
    keep[1:] = (got[1:] != got[:-1]) | (row[1:] != row[:-1])
    got, row = got[keep], row[keep]
    return got, np.searchsorted(row, np.arange(p.n + 1)), w.counts


def registers(h: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """A row of registers (uint16) for each range of element hashes; empty ranges give 0."""
    out = np.zeros((len(offs) - 1, REGISTERS), np.uint16)
    full = np.flatnonzero(np.diff(offs) > 0)
    i = 0
    while i < len(full):  # a few ten thousand elements at a time stay in the cache
        j = max(i + 1, int(np.searchsorted(offs[full], offs[full[i]] + 16384)))
        lo, hi = offs[full[i]], offs[full[min(j, len(full)) - 1] + 1]
        part, cuts = h[lo:hi], offs[full[i:j]] - lo
        least = np.empty((len(cuts), REGISTERS), np.uint64)
        for r in range(REGISTERS):
            least[:, r] = np.minimum.reduceat(part * _A[r] + _B[r], cuts)
        u = (least.astype(np.float64) + 0.5) / 2.0**64
        x = -np.log1p(-u) / RATE
        out[full[i:j]] = np.clip(np.floor(1 - np.log(x) / math.log(BASE)), 0, TOP + 1).astype(np.uint16)
        i = j
    return out


def identity(h: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two independent 64-bit sums over each set: equal sets have equal sums."""
    out = []
    for salt in (0x1B873593CC9E2D51, 0xE6546B64DEADBEA7):
        sums = np.zeros(len(h) + 1, np.uint64)
        np.cumsum(mix(h ^ np.uint64(salt)), out=sums[1:])
        out.append((sums[offs[1:]] - sums[offs[:-1]]).view(np.int64))
    return out[0], out[1]


def likely_similarity(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray, steps: int = 40) -> np.ndarray:
    """Jaccard similarity of pairs by maximum likelihood from how their registers compare.

    With u and v the parts of the union that only one side has, a register of
    the first is larger with probability p(u - v J), the other way p(v - u J),
    where p(x) = -log_b(1 - x (b - 1) / b). The log likelihood of the counts of
    larger, smaller and equal registers is concave in J and is maximised by
    golden sections over the possible range.
    """
    m = a.shape[1]
    more, less = (a > b).sum(1), (a < b).sum(1)
    same = m - more - less
    u, v = na / (na + nb), nb / (na + nb)
    step = lambda x: -np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / math.log(BASE)

    def value(j: np.ndarray) -> np.ndarray:
        p, q = step(u - v * j), step(v - u * j)
        return more * np.log(p + 1e-12) + less * np.log(q + 1e-12) + same * np.log(np.maximum(1 - p - q, 1e-12))

    lo, hi, g = np.zeros(len(a)), np.minimum(u / v, v / u), (math.sqrt(5) - 1) / 2
    for _ in range(steps):
        x, y = hi - g * (hi - lo), lo + g * (hi - lo)
        left = value(x) > value(y)
        hi, lo = np.where(left, y, hi), np.where(left, lo, x)
    return (lo + hi) / 2
