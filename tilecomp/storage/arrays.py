"""Coordinate, block and local arrays with their lift (to pairs) and build (from pairs)."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecomp.kernels.arrow import blocks, expanded, gathered, pasted, tile_schema, unbits, within

LOCAL_LIMIT = 1 << 24


def index_columns(rank: int) -> list[str]:
    return [f"i{k}" for k in range(rank)]


def tile_columns(rank: int) -> list[str]:
    return [f"t{k}" for k in range(rank)]


@dataclass(frozen=True)
class Coord:
    """A row (i0.., v) per present cell; keys are unique."""

    df: DataFrame
    dims: tuple[int, ...]
    complete: bool = False

    @property
    def rank(self) -> int:
        return len(self.dims)

    def lift(self) -> DataFrame:
        return self.df.select(*index_columns(self.rank), "v")

    @staticmethod
    def build(pairs: DataFrame, dims: tuple[int, ...], complete: bool = False) -> "Coord":
        """Pairs out of range are dropped; keys must be unique."""
        inside = F.lit(True)
        for k, d in enumerate(dims):
            inside = inside & F.col(f"i{k}").between(0, d - 1)
        return Coord(pairs.where(inside).select(*(F.col(c).cast("long").alias(c) for c in index_columns(len(dims))), "v"), tuple(dims), complete)

    @staticmethod
    def from_table(df: DataFrame, dims: list[Column], value: Column, shape: tuple[int, ...] | None = None) -> "Coord":
        """Cells are groups of rows of a relation, ``value`` an aggregate: that makes keys unique."""
        keys = index_columns(len(dims))
        cells = df.groupBy(*(d.cast("long").alias(k) for d, k in zip(dims, keys, strict=True))).agg(value.alias("v"))
        if shape is None:
            top = cells.agg(*(F.max(k) for k in keys)).first()
            shape = tuple(0 if x is None else x + 1 for x in top)
        return Coord(cells, tuple(shape))


@dataclass(frozen=True)
class Tiled:
    """Blocks (t0.., cells, mask) of side N of an array of any rank; a matrix has rank 2, a block vector rank 1."""

    df: DataFrame
    dims: tuple[int, ...]
    side: int
    complete: bool = False
    partitioned: bool = False
    #: The blocks are a table of their own, which costs no more to read again than a copy of it.
    stored: bool = False
    #: Arrays with one name here hold the same cells, block by block; see ``aligned``.
    over: str | None = None
    #: The present cells as pairs, where a plan can give them without making blocks first.
    pairs: DataFrame | None = None

    @property
    def rank(self) -> int:
        return len(self.dims)

    def __getstate__(self) -> dict:
        """Kernels take the layout to the executors, never the DataFrame."""
        return {**self.__dict__, "df": None, "pairs": None}

    @property
    def grid(self) -> tuple[int, ...]:
        return tuple(-(-d // self.side) for d in self.dims)

    @property
    def shape(self) -> tuple[int, ...]:
        return (self.side,) * self.rank

    def lift(self) -> DataFrame:
        """Pairs of the present cells, without a shuffle."""
        if self.pairs is not None:
            return self.pairs
        n, rank, dims = self.side, self.rank, self.dims
        if self.complete:
            pos = self.df.select(*tile_columns(rank), F.posexplode("cells").alias("pos", "v"))
            at, rest = [], F.col("pos")
            for k in range(rank):
                step = n ** (rank - 1 - k)
                at.append((F.col(f"t{k}") * n + F.expr(f"(pos div {step}) % {n}")).alias(f"i{k}"))
            inside = F.lit(True)
            for k, d in enumerate(dims):
                inside = inside & (F.col(f"i{k}") < d)
            del rest
            return pos.select(*at, "v").where(inside)
        shape = self.shape

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                held = blocks(b.column(rank), shape, b.column(rank + 1))
                for r in range(b.num_rows):
                    tile = tuple(b.column(k)[r].as_py() for k in range(rank))
                    if (few := held.compact(r)) is not None:
                        at = np.unravel_index(few[0], shape)
                        yield pa.RecordBatch.from_arrays([*(pa.array(t * n + a) for t, a in zip(tile, at, strict=True)), pa.array(few[1])], [*index_columns(rank), "v"])
                        continue
                    cells = held[r]
                    mask = unbits(b.column(rank + 1)[r].as_py(), shape)
                    keep = within(tile, dims, n) if mask is None else mask
                    at = np.nonzero(keep)
                    yield pa.RecordBatch.from_arrays([*(pa.array(t * n + a) for t, a in zip(tile, at, strict=True)), pa.array(cells[at])], [*index_columns(rank), "v"])

        return self.df.select(*tile_columns(rank), "cells", "mask").mapInArrow(gathered(run), ", ".join([*(f"i{k} long" for k in range(rank)), "v double"]))

    @staticmethod
    def build(pairs: DataFrame, dims: tuple[int, ...], side: int, complete: bool = False) -> "Tiled":
        """One shuffle of pairs by block; pairs out of range are dropped, absent cells stay absent."""
        dims, rank = tuple(dims), len(dims)
        keys = tile_columns(rank)
        inside, offset = F.lit(True), F.lit(0).cast("long")
        for k, d in enumerate(dims):
            inside = inside & F.col(f"i{k}").between(0, d - 1)
            offset = offset * side + F.col(f"i{k}") % side
        cells = pairs.where(inside).select(*(F.expr(f"i{k} div {side}").cast("long").alias(f"t{k}") for k in range(rank)), offset.cast("int").alias("pos"), F.col("v").cast("double").alias("v"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            cols = ([c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches)
            return pasted(((c[:rank], c[rank], c[rank + 1]) for c in cols), dims, side)

        return Tiled(cells.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(gathered(run), tile_schema(rank)), dims, side, complete)

    def renamed(self, stem: str) -> DataFrame:
        """The blocks with every column named apart, for joins of one lineage with itself."""
        return self.df.select(*(F.col(f"t{k}").alias(f"{stem}_t{k}") for k in range(self.rank)), F.col("cells").alias(f"{stem}_cells"), F.col("mask").alias(f"{stem}_mask"))

    def with_df(self, df: DataFrame, **changes) -> "Tiled":
        return replace(self, df=df, **{"stored": False, "over": None, "pairs": None} | changes)

    def to_numpy(self, limit: int = LOCAL_LIMIT) -> np.ndarray:
        """The whole array on the driver, absent cells as zero; refused above ``limit`` cells."""
        if int(np.prod(self.dims)) > limit:
            raise ValueError(f"{self.dims} is more than {limit} cells")
        n, out = self.side, np.zeros([g * self.side for g in self.grid])
        for r in self.df.toLocalIterator():
            mask = unbits(None if r["mask"] is None else bytes(r["mask"]), self.shape)
            cells = expanded(r["cells"], r["mask"], int(np.prod(self.shape))).reshape(self.shape)
            at = tuple(slice(r[f"t{k}"] * n, (r[f"t{k}"] + 1) * n) for k in range(self.rank))
            out[at] = cells if mask is None else np.where(mask, cells, 0)
        return out[tuple(slice(0, d) for d in self.dims)]


class BlockVector(Tiled):
    """A vector in chunks."""

    @staticmethod
    def build(pairs: DataFrame, n: int, side: int, complete: bool = False) -> Tiled:
        return Tiled.build(pairs, (n,), side, complete)


@dataclass(frozen=True)
class LocalDense:
    """A matrix in one row-major buffer on the driver; the stride is the number of columns."""

    rows: int
    cols: int
    data: np.ndarray

    def lift(self) -> list[tuple[tuple[int, int], float]]:
        return [((k // self.cols, k % self.cols), float(v)) for k, v in enumerate(self.data)]

    @staticmethod
    def build(rows: int, cols: int, pairs) -> "LocalDense":
        data = np.zeros(rows * cols)
        for (i, j), v in pairs:
            if 0 <= i < rows and 0 <= j < cols:
                data[i * cols + j] = v
        return LocalDense(rows, cols, data)

    def to_tiled(self, spark: SparkSession, side: int) -> Tiled:
        return from_numpy(spark, self.data.reshape(self.rows, self.cols), side)


@dataclass(frozen=True)
class LocalVector:
    data: np.ndarray

    def lift(self) -> list[tuple[int, float]]:
        return [(k, float(v)) for k, v in enumerate(self.data)]

    @staticmethod
    def build(n: int, pairs) -> "LocalVector":
        data = np.zeros(n)
        for i, v in pairs:
            if 0 <= i < n:
                data[i] = v
        return LocalVector(data)


def from_numpy(spark: SparkSession, x: np.ndarray, side: int) -> Tiled:
    """A small driver-side array as blocks."""
    grid = tuple(-(-d // side) for d in x.shape)
    rows = []
    for tile in np.ndindex(*grid):
        part = x[tuple(slice(t * side, (t + 1) * side) for t in tile)]
        cell = np.zeros((side,) * x.ndim)
        cell[tuple(slice(0, s) for s in part.shape)] = part
        rows.append((*map(int, tile), cell.reshape(-1).tolist(), None))
    return Tiled(spark.createDataFrame(rows, tile_schema(x.ndim)), tuple(x.shape), side, True)


def generate(spark: SparkSession, dims: tuple[int, ...], side: int, value) -> Tiled:
    """A complete array made where it is stored: ``value`` maps index arrays to cells. Nothing is shuffled."""
    rank, grid = len(dims), tuple(-(-d // side) for d in dims)
    total = int(np.prod(grid))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from tilecomp.kernels.arrow import indices, tile_batch

        for b in batches:
            for k in b.column(0).to_pylist():
                tile = tuple(int(t) for t in np.unravel_index(k, grid))
                cells = np.broadcast_to(np.asarray(value(*indices(tile, side)), float), (side,) * rank)
                yield tile_batch([(*tile, np.where(within(tile, dims, side), cells, 0.0), None)], rank)

    return Tiled(spark.range(total).mapInArrow(run, tile_schema(rank)), tuple(dims), side, True)
