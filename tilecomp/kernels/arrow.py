"""Between Arrow batches and numpy tiles.

A tile is a row-major list of N * N doubles. A tile of an incomplete array also
has a mask of one bit per cell; a null mask means that every cell within the
array's bounds is present. Cells beyond the bounds are padding and never seen.

A large tile with a mask that is at most half full is stored compact: its list
holds the present cells only, in order. A mask of few cells is a list of their
positions instead of bits. ``Blocks`` and ``unbits`` tell by the length.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa

MAX_COMBINE_BYTES = 256 << 20
#: Small batches go back to the JVM together once they reach this size.
GATHER_BYTES = 4 << 20
#: Tiles of fewer cells are always stored whole.
COMPACT_FROM = 1024


class Blocks:
    """The tiles of a column as arrays of one shape. Each is made when it is asked for, so that a batch of compact tiles is never held whole."""

    def __init__(self, column: pa.Array, shape: tuple[int, ...], masks: pa.Array | None = None):
        column, masks = (c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in (column, masks))
        self.shape, self.size, self.masks = shape, int(np.prod(shape)), masks
        self.values = column.flatten().to_numpy(zero_copy_only=False)
        self.ends = np.append(0, np.cumsum(column.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))).astype(np.int64)

    def __len__(self) -> int:
        return len(self.ends) - 1

    def stored(self, r: int) -> np.ndarray:
        return self.values[self.ends[r] : self.ends[r + 1]]

    def compact(self, r: int) -> tuple[np.ndarray, np.ndarray] | None:
        """Positions and values of a compact tile's cells."""
        v = self.stored(r)
        return None if len(v) == self.size else (positions(self.masks[r].as_py(), self.size), v)

    def __getitem__(self, r: int) -> np.ndarray:
        v = self.stored(r)
        return (v if len(v) == self.size else expanded(v, self.masks[r].as_py(), self.size)).reshape(self.shape)


def blocks(column: pa.Array, shape: tuple[int, ...], masks: pa.Array | None = None) -> Blocks:
    """The lists of a column as arrays; ``masks`` is needed where tiles may be compact."""
    return Blocks(column, shape, masks)


def positions(data: bytes, size: int) -> np.ndarray:
    """The positions that a mask holds, in order."""
    if len(data) < -(-size // 8):
        return np.frombuffer(data, np.int32)
    return np.flatnonzero(np.unpackbits(np.frombuffer(data, np.uint8), count=size))


def expanded(cells, mask: bytes | None, size: int) -> np.ndarray:
    """A stored tile's cells, whole; absent ones are zero."""
    v = np.asarray(cells, np.float64)
    if len(v) == size:
        return v
    out = np.zeros(size)
    out[positions(bytes(mask), size)] = v
    return out


def half_full(count: int, size: int) -> bool:
    return size >= COMPACT_FROM and 2 * count <= size


def lists(x: np.ndarray) -> pa.Array:
    """Rows of ``x`` as lists of doubles."""
    flat = np.ascontiguousarray(x, np.float64).reshape(len(x), -1)
    offs = np.arange(len(x) + 1, dtype=np.int64) * (flat.shape[1] if len(x) else 0)
    return pa.ListArray.from_arrays(pa.array(offs, pa.int32()), pa.array(flat.reshape(-1)))


def ragged(rows: list[np.ndarray]) -> pa.Array:
    """Rows of different lengths as lists of doubles."""
    offs = np.append(0, np.cumsum([len(r) for r in rows])).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(rows) if rows else np.zeros(0), pa.float64()))


def stored_cells(cells: np.ndarray, mask: bytes | None) -> np.ndarray:
    """What a list holds of a block: all cells, or the present ones of a large block that is at most half full."""
    flat = np.asarray(cells, np.float64).reshape(-1)
    if mask is None or flat.size < COMPACT_FROM:
        return flat
    at = positions(mask, flat.size)
    return flat[at] if half_full(len(at), flat.size) else flat


def bits(mask: np.ndarray) -> bytes:
    flat = mask.reshape(-1)
    if flat.size >= COMPACT_FROM and 4 * (count := int(np.count_nonzero(flat))) < -(-flat.size // 8):
        return np.flatnonzero(flat).astype(np.int32).tobytes() if count else b""
    return np.packbits(flat).tobytes()


def bits_at(at: np.ndarray, size: int) -> bytes:
    """Like ``bits``, from positions in order."""
    if size >= COMPACT_FROM and 4 * len(at) < -(-size // 8):
        return at.astype(np.int32).tobytes()
    mask = np.zeros(size, bool)
    mask[at] = True
    return np.packbits(mask).tobytes()


def unbits(data: bytes | None, shape: tuple[int, ...]) -> np.ndarray | None:
    if data is None:
        return None
    size = int(np.prod(shape))
    if len(data) < -(-size // 8):
        out = np.zeros(size, bool)
        out[np.frombuffer(data, np.int32)] = True
        return out.reshape(shape)
    return np.unpackbits(np.frombuffer(data, np.uint8), count=size).view(bool).reshape(shape)


def within(tile: tuple[int, ...], dims: tuple[int, ...], n: int) -> np.ndarray:
    """Which cells of a block lie within the array."""
    out = np.ones((1,) * len(dims), bool)
    for axis, (t, d) in enumerate(zip(tile, dims, strict=True)):
        shape = [1] * len(dims)
        shape[axis] = n
        out = out & (t * n + np.arange(n) < d).reshape(shape)
    return np.broadcast_to(out, (n,) * len(dims))


def indices(tile: tuple[int, ...], n: int) -> list[np.ndarray]:
    """Global indices of a block's cells along each axis, ready to broadcast."""
    out = []
    for axis, t in enumerate(tile):
        shape = [1] * len(tile)
        shape[axis] = n
        out.append((t * n + np.arange(n)).reshape(shape))
    return out


def slim(mask: np.ndarray, tile: tuple[int, ...], dims: tuple[int, ...], n: int) -> bytes | None:
    """The mask to store: none if it holds every cell within bounds."""
    inside = within(tile, dims, n)
    return None if (mask | ~inside).all() else bits(mask & inside)


def kept(mask: np.ndarray, tile: tuple[int, ...], dims: tuple[int, ...], n: int) -> bytes | None:
    """Like ``slim``, but a block of which at most half lies within bounds keeps its mask, so that its padding isn't stored."""
    inside = within(tile, dims, n)
    return bits(mask & inside) if half_full(int(np.count_nonzero(inside)), mask.size) else slim(mask, tile, dims, n)


def tile_batch(rows: list[tuple], rank: int, compact: bool = False) -> pa.RecordBatch:
    """Rows (t0.., cells, mask) as a batch; with ``compact`` cells are the present ones already."""
    keys = [pa.array([r[k] for r in rows], pa.int64()) for k in range(rank)]
    cells = ragged([np.asarray(r[rank], np.float64) if compact else stored_cells(r[rank], r[rank + 1]) for r in rows])
    return pa.RecordBatch.from_arrays([*keys, cells, pa.array([r[rank + 1] for r in rows], pa.binary())], [*(f"t{k}" for k in range(rank)), "cells", "mask"])


def tile_schema(rank: int) -> str:
    return ", ".join([*(f"t{k} long" for k in range(rank)), "cells array<double>", "mask binary"])


def gathered(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``run`` with its small batches put together, as a batch for each block costs more than the block."""

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for b in run(batches):
            held.append(b)
            size += b.nbytes
            if size >= GATHER_BYTES:
                yield held[0] if len(held) == 1 else pa.Table.from_batches(held).combine_chunks().to_batches()[0]
                held, size = [], 0
        if held:
            yield from pa.Table.from_batches(held).combine_chunks().to_batches()

    return together


def pasted(parts: Iterator[tuple[list[np.ndarray], np.ndarray, np.ndarray]], dims: tuple[int, ...], n: int) -> Iterator[pa.RecordBatch]:
    """Blocks from cells (coordinates of the block, positions in it, values) that come in order of their blocks; one block is held at a time."""
    rank, shape, size = len(dims), (n,) * len(dims), n ** len(dims)
    tile, held = None, []

    def close() -> pa.RecordBatch:
        at, v = (np.concatenate([h[k] for h in held]) for k in range(2))
        inside = int(np.prod([min(n, d - t * n) for t, d in zip(tile, dims, strict=True)]))
        if half_full(len(at), size) and len(at) < inside:
            o = np.argsort(at)
            at = at[o]
            if (at[1:] == at[:-1]).any():
                raise ValueError("two cells have one index")
            return tile_batch([(*tile, v[o], bits_at(at, size))], rank, compact=True)
        mask = np.zeros(size, bool)
        mask[at] = True
        if len(at) != np.count_nonzero(mask):
            raise ValueError("two cells have one index")
        out = np.zeros(size)
        out[at] = v
        return tile_batch([(*tile, out.reshape(shape), slim(mask.reshape(shape), tile, dims, n))], rank)

    for keys, pos, v in parts:
        if not len(pos):
            continue
        starts = np.flatnonzero(np.any([k[1:] != k[:-1] for k in keys], axis=0)) + 1
        for a, z in pairwise([0, *starts.tolist(), len(pos)]):
            at = tuple(int(k[a]) for k in keys)
            if at != tile:
                if tile is not None:
                    yield close()
                tile, held = at, []
            held.append((pos[a:z], v[a:z]))
    if tile is not None:
        yield close()


class Combiner:
    """Merges partial tiles of one key by a tuple of ufuncs; hands everything out when it holds too much."""

    def __init__(self, ufuncs: tuple, limit: int = MAX_COMBINE_BYTES):
        self.ufuncs, self.limit, self.held, self.bytes = ufuncs, limit, {}, 0

    def add(self, key: tuple[int, ...], parts: tuple[np.ndarray, ...], mask: np.ndarray | None) -> None:
        """``mask``: cells that have a value; the others of ``parts`` hold identities."""
        if key not in self.held:
            self.held[key] = [tuple(np.array(p, np.float64) for p in parts), None if mask is None else mask.copy()]
            self.bytes += sum(p.nbytes for p in self.held[key][0])
            return
        have = self.held[key]
        for f, a, b in zip(self.ufuncs, have[0], parts, strict=True):
            f(a, b, out=a, casting="unsafe")
        have[1] = None if have[1] is None or mask is None else have[1] | mask

    def full(self) -> bool:
        return self.bytes >= self.limit

    def drain(self) -> Iterator[tuple[tuple[int, ...], tuple[np.ndarray, ...], np.ndarray | None]]:
        held, self.held, self.bytes = self.held, {}, 0
        for key, (parts, mask) in held.items():
            yield key, parts, mask
