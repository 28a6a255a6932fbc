"""Means over square neighbourhoods, by exchange of halos."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from tilecomp.kernels.arrow import Combiner, blocks, gathered, slim, tile_batch, tile_schema, unbits, within
from tilecomp.plan.tiles import partial_batch, partial_schema
from tilecomp.storage.arrays import Tiled


def smooth(a: Tiled, r: int = 1, boundary: str = "count") -> Tiled:
    """Each cell's mean over cells at most r away in each direction.

    'count' divides by how many neighbours are present, 'zero9' by (2 r + 1)**2.
    A block adds its sums and counts to at most nine blocks: its own and, as thin
    rims, its neighbours'. Every cell within bounds that has a neighbour gets a value.
    """
    n, dims, span = a.side, a.dims, 2 * r + 1
    if r > n:
        raise ValueError("the radius must not exceed a block's side")

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = Combiner((np.add, np.add))
        for b in batches:
            cells = blocks(b.column(2), (n, n), b.column(3))
            for k in range(b.num_rows):
                t = (b.column(0)[k].as_py(), b.column(1)[k].as_py())
                mask = unbits(b.column(3)[k].as_py(), (n, n))
                mask = within(t, dims, n) if mask is None else mask
                wide = np.zeros((2, n + 2 * r, n + 2 * r))
                x = np.stack([np.where(mask, cells[k], 0.0), mask.astype(float)])
                for di in range(span):
                    for dj in range(span):
                        wide[:, di : di + n, dj : dj + n] += x
                for pi, (oi, si) in {-1: (slice(0, r), slice(n - r, n)), 0: (slice(r, r + n), slice(0, n)), 1: (slice(n + r, n + 2 * r), slice(0, r))}.items():
                    for pj, (oj, sj) in {-1: (slice(0, r), slice(n - r, n)), 0: (slice(r, r + n), slice(0, n)), 1: (slice(n + r, n + 2 * r), slice(0, r))}.items():
                        to = (t[0] + pi, t[1] + pj)
                        if not (0 <= to[0] * n < dims[0] and 0 <= to[1] * n < dims[1]):
                            continue
                        part = np.zeros((2, n, n))
                        part[:, si, sj] = wide[:, oi, oj]
                        if part[1].any():
                            held.add(to, (part[0], part[1]), part[1] > 0)
            if held.full():
                yield from (partial_batch([i], 2, 2) for i in held.drain())
        yield from (partial_batch([i], 2, 2) for i in held.drain())

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, sums = None, None

        def close(key, s) -> pa.RecordBatch:
            mask = (s[1] > 0) & within(key, dims, n)
            with np.errstate(all="ignore"):
                v = s[0] / (s[1] if boundary == "count" else float(span**2))
            return tile_batch([(*key, np.where(mask, v, 0.0), slim(mask, key, dims, n))], 2)

        for b in batches:
            parts = [blocks(b.column(2 + p), (n, n)) for p in range(2)]
            for k in range(b.num_rows):
                key = (b.column(0)[k].as_py(), b.column(1)[k].as_py())
                if key != last:
                    if last is not None:
                        yield close(last, sums)
                    last, sums = key, np.zeros((2, n, n))
                sums += np.stack([parts[0][k], parts[1][k]])
        if last is not None:
            yield close(last, sums)

    out = a.df.select("t0", "t1", "cells", "mask").mapInArrow(gathered(spread), partial_schema(2, 2))
    return Tiled(out.repartition("t0", "t1").sortWithinPartitions("t0", "t1").mapInArrow(gathered(merge), tile_schema(2)), dims, n)
