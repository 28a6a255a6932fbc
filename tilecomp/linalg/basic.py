"""Cell-wise operations, reductions and re-indexing of tiled arrays."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecomp.io.store import BLOCK_GROUPS, written_table
from tilecomp.kernels.arrow import bits_at, blocks, gathered, half_full, kept, positions, ragged, slim, tile_batch, tile_schema, unbits, within
from tilecomp.plan.choose import comp
from tilecomp.storage.arrays import Tiled, generate, tile_columns


def _spark(a: Tiled) -> SparkSession:
    return a.df.sparkSession


def map_cells(a: Tiled, expr: str, kernel: str = "auto", **numbers) -> Tiled:
    """``expr`` over the cell x; no shuffle."""
    ix = ", ".join(f"i{k}" for k in range(a.rank))
    ix = f"({ix})" if a.rank > 1 else ix
    builder = f"blocks({', '.join(map(str, a.dims))})"
    return comp(f"{builder}[ ({ix}, {expr}) for ({ix}, x) in A ]", _spark(a), kernel=kernel, A=a, **numbers)


def filter_cells(a: Tiled, cond: str, **numbers) -> Tiled:
    """Cells of which ``cond`` on x, i and j holds; the others become absent."""
    return comp(f"tiled({a.dims[0]}, {a.dims[1]})[ ((i, j), x) for ((i, j), x) in A if {cond} ]", _spark(a), A=a, **numbers)


def densify(a: Tiled, fill: float = 0.0, where: DataFrame | None = None) -> Tiled:
    """Absent cells and blocks become ``fill``: a left join from the grid of blocks.

    ``where`` has the coordinates of the blocks that are wanted, for a use in
    which the others don't matter: they stay absent, so lift leaves them out.
    """
    keys, n, rank, dims, shape = tile_columns(a.rank), a.side, a.rank, a.dims, a.shape
    grid = _spark(a).range(int(np.prod(a.grid)))
    rest, cols = F.col("id"), {}
    for k in reversed(range(rank)):
        cols[f"t{k}"] = (rest % a.grid[k]).cast("long")
        rest = F.floor(rest / a.grid[k])
    every = grid.select(*(cols[k].alias(k) for k in keys)) if where is None else where.select(*keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                tile, cells = tuple(b.column(k)[i].as_py() for k in range(rank)), b.column(rank)
                if not cells[i].is_valid:
                    x, mask = np.full(shape, fill), np.zeros(shape, bool)
                else:
                    x, mask = blocks(cells.slice(i, 1), shape, b.column(rank + 1).slice(i, 1))[0], unbits(b.column(rank + 1)[i].as_py(), shape)
                    mask = within(tile, dims, n) if mask is None else mask
                yield tile_batch([(*tile, np.where(mask, x, np.where(within(tile, dims, n), fill, 0.0)), None)], rank)

    return Tiled(every.join(a.df, keys, "left").select(*keys, "cells", "mask").mapInArrow(gathered(run), tile_schema(rank)), dims, n, True)


def aligned(a: Tiled, b: Tiled) -> tuple[Tiled, Tiled]:
    """Both arrays over the cells that either holds, zero where only the other has one: block by block they store the same cells, so that a kernel needs no padding to zip them. The pairs of blocks are written once."""
    n, dims, rank, size, keys = a.side, a.dims, a.rank, a.side**a.rank, tile_columns(a.rank)
    right = b.df.select(*keys, F.col("cells").alias("r_cells"), F.col("mask").alias("r_mask"))

    def present(tile: tuple[int, ...], cells: np.ndarray, mask: bytes | None) -> tuple[np.ndarray, np.ndarray]:
        at = np.flatnonzero(within(tile, dims, n)) if mask is None else positions(mask, size)
        return at, cells if len(cells) < size else cells[at]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = [blocks(batch.column(c), (size,), batch.column(c + 1)) for c in (rank, rank + 2)]
            masks, out = [batch.column(c).to_pylist() for c in (rank + 1, rank + 3)], ([], [], [])
            tiles, there = [batch.column(k).to_pylist() for k in range(rank)], [batch.column(c).is_valid().to_pylist() for c in (rank, rank + 2)]
            for i in range(batch.num_rows):
                tile = tuple(t[i] for t in tiles)
                got = [present(tile, h.stored(i), m[i]) if ok[i] else (np.zeros(0, np.int32), np.zeros(0)) for h, m, ok in zip(held, masks, there, strict=True)]
                every = np.union1d(got[0][0], got[1][0])
                whole = not half_full(len(every), size)
                for (at, v), to in zip(got, out[:2], strict=True):
                    x = np.zeros(size if whole else len(every))
                    x[at if whole else np.searchsorted(every, at)] = v
                    to.append(x)
                out[2].append(bits_at(every, size))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(rank)), ragged(out[0]), ragged(out[1]), pa.array(out[2], pa.binary())], [*keys, "l_cells", "r_cells", "mask"])

    both = a.df.join(right, keys, "full_outer").select(*keys, "cells", "mask", "r_cells", "r_mask")
    both = written_table(both.mapInArrow(gathered(run), ", ".join([*(f"{k} long" for k in keys), "l_cells array<double>", "r_cells array<double>", "mask binary"])), "aligned", **BLOCK_GROUPS)
    over = uuid.uuid4().hex
    return tuple(Tiled(both.select(*keys, F.col(c).alias("cells"), "mask"), dims, n, stored=True, over=over) for c in ("l_cells", "r_cells"))


def add(a: Tiled, b: Tiled, kernel: str = "auto", op: str = "+") -> Tiled:
    """Cell-wise sum. Incomplete arrays count as zero where the other has a cell."""
    if (a.complete and b.complete) or (a.over and a.over == b.over):
        return _cellwise(a, b, f"x {op} y", kernel)
    n, dims, rank, shape, keys = a.side, a.dims, a.rank, a.shape, tile_columns(a.rank)
    sign = 1.0 if op == "+" else -1.0
    right = b.df.select(*keys, F.col("cells").alias("r_cells"), F.col("mask").alias("r_mask"))

    def part(tile, cells, mask):
        if cells is None:
            return np.zeros(shape), np.zeros(shape, bool)
        m = unbits(mask, shape)
        m = within(tile, dims, n) if m is None else m
        return np.where(m, np.reshape(cells, shape), 0.0), m

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                tile = tuple(batch.column(k)[i].as_py() for k in range(rank))
                got = [part(tile, blocks(batch.column(c).slice(i, 1), shape, batch.column(c + 1).slice(i, 1))[0] if batch.column(c)[i].is_valid else None, batch.column(c + 1)[i].as_py()) for c in (rank, rank + 2)]
                mask = got[0][1] | got[1][1]
                yield tile_batch([(*tile, got[0][0] + sign * got[1][0], kept(mask, tile, dims, n))], rank)

    both = a.df.join(right, keys, "full_outer").select(*keys, "cells", "mask", "r_cells", "r_mask")
    return Tiled(both.mapInArrow(gathered(run), tile_schema(rank)), dims, n)


def _cellwise(a: Tiled, b: Tiled, expr: str, kernel: str = "auto") -> Tiled:
    ix = [f"i{k}" for k in range(a.rank)]
    left = f"({', '.join(ix)})" if a.rank > 1 else ix[0]
    right = left.replace("i", "j")
    conds = " ".join(f"if {x} == {x.replace('i', 'j')}" for x in ix)
    return comp(f"blocks({', '.join(map(str, a.dims))})[ ({left}, {expr}) for ({left}, x) in A for ({right}, y) in B {conds} ]", _spark(a), "preserving", kernel, A=a, B=b)


def subtract(a: Tiled, b: Tiled) -> Tiled:
    return add(a, b, op="-")


def hadamard(a: Tiled, b: Tiled, kernel: str = "auto") -> Tiled:
    return _cellwise(a, b, "x * y", kernel)


def divide(a: Tiled, b: Tiled) -> Tiled:
    return _cellwise(a, b, "x / y", "numpy")


def row_reduce(a: Tiled, monoid: str = "sum", plan: str = "auto") -> Tiled:
    return comp(f"block({a.dims[0]})[ (i, {monoid}(x)) for ((i, j), x) in A group by i ]", _spark(a), plan, A=a)


def col_reduce(a: Tiled, monoid: str = "sum", plan: str = "auto") -> Tiled:
    return comp(f"block({a.dims[1]})[ (j, {monoid}(x)) for ((i, j), x) in A group by j ]", _spark(a), plan, A=a)


#: Start and step of the folds that ``reduce_native`` offers.
FOLDS = {"sum": (0.0, lambda x, y: x + y), "min": (math.inf, lambda x, y: F.least(x, y)), "max": (-math.inf, lambda x, y: F.greatest(x, y))}


def reduce_native(a: Tiled, axis: int = 1, monoid: str = "sum") -> Tiled:
    """Row (``axis`` 1) or column (0) reductions that never leave the JVM: a vector of each block, then Spark's vector summaries.

    Only for matrices without absent cells; sum, min and max.
    """
    from pyspark.ml.functions import array_to_vector, vector_to_array
    from pyspark.ml.stat import Summarizer

    if a.rank != 2 or not a.complete or monoid not in FOLDS:
        raise ValueError("needs a matrix without absent cells, and sum, min or max")
    n, kept, (unit, step) = a.side, 1 - axis, FOLDS[monoid]
    inside = F.least(F.lit(n), F.lit(a.dims[axis]) - F.col(f"t{axis}") * n).cast("int")
    line = F.sequence(F.lit(0), F.lit(n - 1))
    if axis == 1:
        vector = F.transform(line, lambda r: F.aggregate(F.slice("cells", r * n + 1, inside), F.lit(unit), step))
    else:
        vector = F.transform(line, lambda c: F.aggregate(F.sequence(F.lit(0), inside - 1), F.lit(unit), lambda acc, r: step(acc, F.get("cells", r * n + c))))
    # renamed at the end: a lambda would take t0 for an alias beside it
    parts = a.df.select(f"t{kept}", array_to_vector(vector).alias("part"))
    whole = parts.groupBy(f"t{kept}").agg(vector_to_array(getattr(Summarizer, monoid)(F.col("part"))).alias("cells"))
    return Tiled(whole.select(F.col(f"t{kept}").alias("t0"), "cells", F.lit(None).cast("binary").alias("mask")), (a.dims[kept],), n, True)


def total(a: Tiled, monoid: str = "sum", expr: str = "x") -> DataFrame:
    """One row: the reduction over present cells, the identity if there are none.

    Each block gives one partial value, so that only as many rows as tasks are shuffled.
    """
    from tilecomp.lang.exprs import to_numpy
    from tilecomp.lang.monoids import MONOIDS
    from tilecomp.lang.parser import parse

    if monoid == "mean":
        both = total(a, "sum", expr).select(F.col("v").alias("s")).crossJoin(total(a, "count", expr).select(F.col("v").alias("n")))
        return both.select(F.when(F.col("n") > 0, F.col("s") / F.col("n")).alias("v"))
    m, e, shape, rank, dims, n = MONOIDS[monoid], parse(f"bag[ {expr} ]").head, a.shape, a.rank, a.dims, a.side
    if m.ufunc is None or monoid.startswith("bit"):
        return comp(f"{monoid}[ {expr} for ({', '.join(f'i{k}' for k in range(rank))}, x) in A ]", _spark(a), A=a)
    truth = m.ufunc in (np.logical_and, np.logical_or)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = m.identity
        for b in batches:
            cells = blocks(b.column(rank), shape, b.column(rank + 1))
            for r in range(b.num_rows):
                tile = tuple(b.column(k)[r].as_py() for k in range(rank))
                mask = unbits(b.column(rank + 1)[r].as_py(), shape)
                mask = within(tile, dims, n) if mask is None else mask
                v = np.broadcast_to(np.asarray(to_numpy(e, {"x": cells[r]})), shape)[mask]
                got = len(v) if monoid == "count" else (m.ufunc.reduce(v) if len(v) else m.identity)
                out = m.ufunc(out, got)
        yield pa.RecordBatch.from_pydict({"p": pa.array([bool(out)] if truth else [float(out)])})

    part = a.df.select(*tile_columns(rank), "cells", "mask").mapInArrow(run, "p boolean" if truth else "p double")
    merge = F.sum if monoid == "count" else m.column
    return part.agg(F.coalesce(merge(F.col("p")), F.lit(m.identity)).alias("v"))


def frobenius(a: Tiled) -> DataFrame:
    return total(a, "sum", "x * x").select(F.sqrt("v").alias("v"))


def trace(a: Tiled) -> DataFrame:
    return total(diag(a))


def dot(u: Tiled, v: Tiled) -> DataFrame:
    return total(_cellwise(u, v, "x * y"))


def outer(u: Tiled, v: Tiled) -> Tiled:
    """Every block of u with every block of v; the smaller one is broadcast by Spark's planner if it fits."""
    return comp(f"tiled({u.dims[0]}, {v.dims[0]})[ ((i, j), x * y) for (i, x) in U for (j, y) in V ]", _spark(u), "preserving", U=u, V=v)


def transpose(a: Tiled) -> Tiled:
    return comp(f"tiled({a.dims[1]}, {a.dims[0]})[ ((j, i), x) for ((i, j), x) in A ]", _spark(a), A=a)


def rotate(a: Tiled, k: int = 1, axis: int = 0) -> Tiled:
    """Rows (axis 0) or columns move on by k and wrap; the wrap is the length of that axis."""
    n, m = a.dims
    key = f"(i + {k}) % {n}, j" if axis == 0 else f"i, (j + {k}) % {m}"
    return comp(f"tiled({n}, {m})[ (({key}), x) for ((i, j), x) in A ]", _spark(a), A=a)


def shift(a: Tiled, k: int = 1, axis: int = 0) -> Tiled:
    """Rows or columns move on by k; what leaves the array is dropped."""
    n, m = a.dims
    key = f"i + {k}, j" if axis == 0 else f"i, j + {k}"
    return comp(f"tiled({n}, {m})[ (({key}), x) for ((i, j), x) in A ]", _spark(a), A=a)


def reverse(a: Tiled, axis: int = 0) -> Tiled:
    n, m = a.dims
    key = f"{n - 1} - i, j" if axis == 0 else f"i, {m - 1} - j"
    return comp(f"tiled({n}, {m})[ (({key}), x) for ((i, j), x) in A ]", _spark(a), A=a)


def slice_(a: Tiled, r0: int, r1: int, c0: int, c1: int) -> Tiled:
    """Rows r0 to r1 and columns c0 to c1, ends excluded. Only blocks that hold some are read; aligned slices move nothing."""
    n = a.side
    near = a.df.where(F.col("t0").between(r0 // n, (r1 - 1) // n) & F.col("t1").between(c0 // n, (c1 - 1) // n))
    if r0 % n == 0 and c0 % n == 0 and (r1 % n == 0 or r1 == a.dims[0]) and (c1 % n == 0 or c1 == a.dims[1]):
        return Tiled(near.select((F.col("t0") - r0 // n).alias("t0"), (F.col("t1") - c0 // n).alias("t1"), "cells", "mask"), (r1 - r0, c1 - c0), n, a.complete)
    text = f"tiled({r1 - r0}, {c1 - c0})[ ((i - {r0}, j - {c0}), x) for ((i, j), x) in A if i >= {r0} and i < {r1} and j >= {c0} and j < {c1} ]"
    return comp(text, _spark(a), "routing", A=a.with_df(near))


def concat(a: Tiled, b: Tiled, axis: int = 0) -> Tiled:
    """b below (axis 0) or beside a. Where a ends with a whole block, b's blocks only get new coordinates."""
    at, n = a.dims[axis], a.side
    dims = tuple(x + y if k == axis else x for k, (x, y) in enumerate(zip(a.dims, b.dims, strict=True)))
    if at % n == 0:
        moved = b.df.withColumn(f"t{axis}", F.col(f"t{axis}") + at // n)
        return Tiled(a.df.unionByName(moved), dims, n, a.complete and b.complete)
    size = f"tiled({dims[0]}, {dims[1]})"
    key = f"i + {at}, j" if axis == 0 else f"i, j + {at}"
    moved = comp(f"{size}[ (({key}), x) for ((i, j), x) in B ]", _spark(a), "routing", B=b)
    wide = comp(f"{size}[ ((i, j), x) for ((i, j), x) in A ]", _spark(a), kernel="numpy", A=a.with_df(a.df, complete=False))
    return add(wide, moved.with_df(moved.df, complete=False))


def gather_rows(a: Tiled, start: int, step: int, count: int) -> Tiled:
    """Row k of the result is row start + k * step, which wraps at the end. Without wrap only blocks in reach are read."""
    n, m = a.dims
    if step <= 0 or start < 0 or start + (count - 1) * step >= n:
        rows = [(start + k * step) % n for k in range(count)]
        if len(set(rows)) < count:
            raise ValueError("a row would be needed twice")
        back = pow(step % n, -1, n) if math.gcd(step, n) == 1 else None
        if back is None:
            raise ValueError("a wrapping gather needs a step without a common factor with the number of rows")
        return comp(f"tiled({count}, {m})[ ((((i - {start}) * {back}) % {n}, j), x) for ((i, j), x) in A if ((i - {start}) * {back}) % {n} < {count} ]", _spark(a), "routing", A=a)
    near = a.df.where(F.col("t0").between(start // a.side, (start + (count - 1) * step) // a.side))
    return comp(f"tiled({count}, {m})[ (((i - {start}) // {step}, j), x) for ((i, j), x) in A if i >= {start} and (i - {start}) % {step} == 0 ]", _spark(a), "routing", A=a.with_df(near))


def reshape(a: Tiled, rows: int, cols: int) -> Tiled:
    """The same cells in row-major order under other dimensions."""
    n, m = a.dims
    if n * m != rows * cols:
        raise ValueError(f"{a.dims} does not reshape to {(rows, cols)}")
    return comp(f"tiled({rows}, {cols})[ (((i * {m} + j) // {cols}, (i * {m} + j) % {cols}), x) for ((i, j), x) in A ]", _spark(a), "routing", A=a)


def set_diag(a: Tiled, v: Tiled) -> Tiled:
    """``a`` with the vector on its main diagonal; only blocks on the diagonal meet it."""
    n, side, dims, shape = min(a.dims), a.side, a.dims, a.shape
    chunks = v.df.select(F.col("t0").alias("d_t0"), F.col("cells").alias("d_cells"), F.col("mask").alias("d_mask"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                tile = (b.column(0)[r].as_py(),) * 2
                x, mask = np.zeros(shape), np.zeros(shape, bool)
                if b.column(1)[r].is_valid:
                    x, mask = blocks(b.column(1).slice(r, 1), shape, b.column(2).slice(r, 1))[0].copy(), unbits(b.column(2)[r].as_py(), shape)
                    mask = within(tile, dims, side).copy() if mask is None else mask
                k = np.arange(min(side, n - tile[0] * side))
                own = unbits(b.column(4)[r].as_py(), (side,))
                k = k if own is None else k[own[k]]
                x[k, k], mask[k, k] = blocks(b.column(3).slice(r, 1), (side,), b.column(4).slice(r, 1))[0][k], True
                yield tile_batch([(*tile, np.where(mask, x, 0.0), slim(mask, tile, dims, side))], 2)

    met = chunks.join(a.df.where("t0 = t1"), F.col("t0") == F.col("d_t0"), "left").select("d_t0", "cells", "mask", "d_cells", "d_mask")
    alone = a.df.where("t0 = t1").join(chunks, F.col("t0") == F.col("d_t0"), "left_anti")
    return Tiled(a.df.where("t0 <> t1").unionByName(alone).unionByName(met.mapInArrow(run, tile_schema(2))), dims, side, a.complete)


def diag(a: Tiled) -> Tiled:
    """The main diagonal; only blocks on it are read."""
    n = min(a.dims)
    return comp(f"block({n})[ (i, x) for ((i, j), x) in A if i == j ]", _spark(a), A=a.with_df(a.df.where("t0 = t1")))


def is_sorted(v: Tiled) -> DataFrame:
    """One row ``ok``: whether no cell is above its successor. Blocks are checked inside; edges meet by a window of one row per block."""
    n, d = v.side, v.dims[0]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cells = blocks(b.column(1), (n,), b.column(2))
            for r, t in enumerate(b.column(0).to_pylist()):
                x = cells[r][: min(n, d - t * n)]
                yield pa.RecordBatch.from_pydict({"t0": [t], "good": [bool((x[:-1] <= x[1:]).all())], "low": [float(x[0])], "high": [float(x[-1])]})

    edges = v.df.select("t0", "cells", "mask").mapInArrow(run, "t0 long, good boolean, low double, high double")
    after = edges.select((F.col("t0") - 1).alias("t0"), F.col("low").alias("next"))
    met = edges.join(after, "t0", "left")
    return met.agg(F.coalesce(F.bool_and(F.col("good") & F.coalesce(F.col("high") <= F.col("next"), F.lit(True))), F.lit(True)).alias("ok"))


def fill(spark: SparkSession, dims: tuple[int, ...], side: int, f: Callable) -> Tiled:
    return generate(spark, dims, side, f)


def zeros(spark: SparkSession, dims: tuple[int, ...], side: int) -> Tiled:
    return generate(spark, dims, side, lambda *ix: np.float64(0.0))


def eye(spark: SparkSession, n: int, side: int, scale: float = 1.0) -> Tiled:
    return generate(spark, (n, n), side, lambda i, j: np.where(i == j, scale, 0.0))


def ones(spark: SparkSession, dims: tuple[int, ...], side: int) -> Tiled:
    return generate(spark, dims, side, lambda *ix: np.float64(1.0))


def _uniform(seed: int, *ix: np.ndarray) -> np.ndarray:
    """Numbers in [0, 1) that depend on the index only: the same in every attempt of a task."""
    h = np.uint64(seed)
    for x in ix:
        h = (h ^ np.asarray(x, np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        h = h ^ (h >> np.uint64(32))
    return (h >> np.uint64(11)).astype(float) / float(1 << 53)


def rand(spark: SparkSession, dims: tuple[int, ...], side: int, low: float = 0.0, high: float = 1.0, seed: int = 1) -> Tiled:
    def value(*ix):
        with np.errstate(over="ignore"):
            return low + (high - low) * _uniform(seed, *ix)

    return generate(spark, dims, side, value)


def rand_sparse(spark: SparkSession, dims: tuple[int, ...], side: int, density: float, low: int, high: int, seed: int = 1) -> Tiled:
    """Integers from low to high where a draw is below the density, else 0."""

    def value(*ix):
        with np.errstate(over="ignore"):
            return np.where(_uniform(seed, *ix) < density, np.floor(low + (high - low + 1) * _uniform(seed + 1, *ix)), 0.0)

    return generate(spark, dims, side, value)
