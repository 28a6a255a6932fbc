"""Spark's own distributed block matrices. Their blocks are column-major; ours are transposed on the way in."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.mllib.common import callMLlibFunc
from pyspark.mllib.linalg import Matrices
from pyspark.mllib.linalg.distributed import BlockMatrix
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.kernels.arrow import gathered, positions
from tilecomp.storage.arrays import Tiled


def to_block_matrix(t: Tiled, places: Callable[[int, int], tuple[int, int]] | None = None, shape: tuple[int, int] | None = None) -> BlockMatrix:
    """Edge blocks get their true size; cells of absent blocks are zero there as here. Compact blocks become sparse ones.

    ``places`` gives blocks other coordinates, in a matrix of ``shape``.
    """
    n, (rows, cols) = t.side, t.dims

    def block(r):
        h, w = min(n, rows - r["t0"] * n), min(n, cols - r["t1"] * n)
        key, mask = (int(r["t0"]), int(r["t1"])), r["mask"]
        key = key if places is None else places(*key)
        if len(r["cells"]) < n * n:
            i, j = np.divmod(positions(bytes(mask), n * n), n)
            o = np.lexsort((i, j))
            return key, Matrices.sparse(h, w, np.searchsorted(j[o], np.arange(w + 1)).astype(np.int32), i[o].astype(np.int32), np.array(r["cells"])[o])
        x = np.reshape(r["cells"], (n, n))[:h, :w]
        return key, Matrices.dense(h, w, x.T.reshape(-1))

    return BlockMatrix(t.df.select("t0", "t1", "cells", "mask").rdd.map(block), n, n, *(shape or t.dims))


def pairs(m: BlockMatrix, zeros: bool = False) -> DataFrame:
    """The cells that are not zero; with ``zeros`` all that its blocks hold."""
    n, k = m.rowsPerBlock, m.colsPerBlock
    held = callMLlibFunc("getMatrixBlocks", m._java_matrix_wrapper._java_model).toDF("at", "block").select(F.col("at._1").cast("long").alias("t0"), F.col("at._2").cast("long").alias("t1"), F.unwrap_udt("block").alias("block"))
    held = held.select("t0", "t1", *(F.col("block").getField(x).alias(x) for x in ("numRows", "numCols", "isTransposed", "colPtrs", "rowIndices", "values")))

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                ti, tj, h, w, turned = (b.column(c)[r].as_py() for c in range(5))
                ptrs, inner, v = (None if b.column(c)[r].values is None else b.column(c)[r].values.to_numpy(zero_copy_only=False) for c in range(5, 8))
                if ptrs is None:
                    inner, outer = np.tile(np.arange(w if turned else h), h if turned else w), np.repeat(np.arange(h if turned else w), w if turned else h)
                else:
                    outer = np.repeat(np.arange(len(ptrs) - 1), np.diff(ptrs))
                keep = (v != 0) | zeros
                inner, outer = inner[keep], outer[keep]
                i, j = (outer, inner) if turned else (inner, outer)
                yield pa.RecordBatch.from_arrays([pa.array((ti * n + i).astype(np.int64)), pa.array((tj * k + j).astype(np.int64)), pa.array(v[keep])], ["i0", "i1", "v"])

    return held.mapInArrow(gathered(unpack), "i0 long, i1 long, v double")


#: Blocks along the reduced index that are multiplied in one task: a task holds all its products.
MIDDLE = 32


def multiply(a: Tiled, b: Tiled) -> DataFrame:
    """Spark deals the reduced index out by remainders; its blocks are renumbered so that a task gets a range of them, whose products fall into few blocks and are summed before they travel."""
    splits = -(-a.grid[1] // MIDDLE)
    to = lambda k: k % MIDDLE * splits + k // MIDDLE
    wide = splits * MIDDLE * a.side
    left = to_block_matrix(a, lambda i, k: (i, to(k)), (a.dims[0], wide))
    right = to_block_matrix(b, lambda k, j: (to(k), j), (wide, b.dims[1]))
    out = left._java_matrix_wrapper.call("multiply", right._java_matrix_wrapper._java_model, splits)
    return pairs(BlockMatrix(out, left.rowsPerBlock, right.colsPerBlock))


def add(a: Tiled, b: Tiled) -> DataFrame:
    return pairs(to_block_matrix(a).add(to_block_matrix(b)), a.complete and b.complete)


def subtract(a: Tiled, b: Tiled) -> DataFrame:
    return pairs(to_block_matrix(a).subtract(to_block_matrix(b)), a.complete and b.complete)


def transpose(a: Tiled) -> DataFrame:
    return pairs(to_block_matrix(a).transpose(), a.complete)
