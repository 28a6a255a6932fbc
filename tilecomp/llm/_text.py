"""Vectorised text primitives over Arrow string columns.

A *piece* is a run of consecutive rows whose texts together stay under a byte
budget (a longer single text is a piece of its own), so the memory of every
kernel follows the budget and the longest text, never the batch. All word
boundaries follow the class ``[^\\x20\\x09-\\x0D]+`` on UTF-8 bytes, which is the
same as on code points because the separators are ASCII.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

PIECE_BYTES = 1 << 20
U = np.uint64

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift and multiply)."""
    x = np.asarray(x, U).copy()
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


BYTE_CODE = mix(np.arange(1, 257, dtype=U) * U(0x9E3779B97F4A7C15))
_BASES = {"byte": 0xD6E8FEB86659FD93, "word": 0xA0761D6478BD642F}


def _inverse(b: int) -> int:
    return pow(b, -1, 1 << 64)


class _Powers:
    """Powers of an odd base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self, base: int):
        self.base, self.up, self.down = base, np.ones(1, U), np.ones(1, U)

    @staticmethod
    def _grow(have: np.ndarray, base: int, n: int) -> np.ndarray:
        while len(have) < n:
            have = np.concatenate([have, have * U(pow(base, len(have), 1 << 64))])
        return have

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        self.up = self._grow(self.up, self.base, n)
        self.down = self._grow(self.down, _inverse(self.base), n)
        return self.up, self.down


_POWERS = {k: _Powers(b) for k, b in _BASES.items()}


def rolling(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, kind: str) -> np.ndarray:
    """Position-independent 64-bit hash of each ``codes[start:end]``, all at once from one prefix sum."""
    up, down = _POWERS[kind].get(len(codes) + 1)
    sums = np.zeros(len(codes) + 1, U)
    np.cumsum(codes * up[: len(codes)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U))


@dataclass
class Piece:
    """Texts of consecutive rows as one byte buffer. ``row``: index of the first row in its batch."""

    row: int
    buf: np.ndarray
    offs: np.ndarray  # bytes, one more than rows
    null: np.ndarray

    @property
    def n(self) -> int:
        return len(self.offs) - 1

    def words(self) -> "Words":
        inside = ~SPACE[self.buf]
        lens = np.diff(self.offs)
        first, last = self.offs[:-1][lens > 0], self.offs[1:][lens > 0] - 1
        start, end = inside.copy(), inside.copy()
        start[1:] &= ~inside[:-1]
        end[:-1] &= ~inside[1:]
        start[first] = inside[first]
        end[last] = inside[last]
        s, e = np.flatnonzero(start), np.flatnonzero(end) + 1
        return Words(s, e, np.searchsorted(s, self.offs))

    def hashes(self, w: "Words", lower: bool = False) -> np.ndarray:
        codes = BYTE_CODE[LOWER[self.buf]] if lower else BYTE_CODE[self.buf]
        return rolling(codes, w.start, w.end, "byte")

    def code_points(self) -> np.ndarray:
        """Prefix counts of code points: entry k is how many begin before byte k."""
        out = np.zeros(len(self.buf) + 1, np.int64)
        np.cumsum((self.buf & 0xC0) != 0x80, out=out[1:])
        return out

    def text(self, i: int) -> bytes:
        return self.buf[self.offs[i] : self.offs[i + 1]].tobytes()


@dataclass
class Words:
    start: np.ndarray
    end: np.ndarray
    offs: np.ndarray  # words, one more than rows

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.offs)

    def row(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.offs) - 1), self.counts)


def windows(w: Words, n: int) -> np.ndarray:
    """Starts (word indexes) of every run of n words that lies in one text."""
    at = np.arange(len(w.start))
    return at[at + n <= np.repeat(w.offs[1:], w.counts)]


def per_row(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sums of ``values`` by consecutive ranges; empty ranges give 0."""
    sums = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=sums[1:])
    return sums[offs[1:]] - sums[offs[:-1]]


def pieces(column: pa.Array, limit: int = PIECE_BYTES) -> Iterator[Piece]:
    """The column in pieces; null reads as empty and stays marked in ``null``."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    null = np.asarray(column.is_null())
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) else "")
    if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type):
        kind = np.int64
    else:
        kind = np.int32
    if len(column) == 0:
        return
    offs = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    i = 0
    while i < len(column):
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
        yield Piece(i, data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], null[i:j])
        i = j


def strings(values: list[bytes]) -> pa.Array:
    return pa.array(values, pa.binary()).cast(pa.string())

