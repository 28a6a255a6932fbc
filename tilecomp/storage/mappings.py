"""Further storage mappings, conversion, and the registry for a user's own."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.kernels.arrow import blocks, gathered, pasted, ragged, slim, tile_batch, tile_schema, unbits, within
from tilecomp.storage.arrays import Coord, Tiled, tile_columns


@dataclass(frozen=True)
class PackedTiled:
    """Blocks whose cells are the bytes of doubles."""

    df: DataFrame
    dims: tuple[int, ...]
    side: int
    complete: bool = False

    @staticmethod
    def pack(t: Tiled) -> "PackedTiled":
        keys = tile_columns(t.rank)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                x = blocks(b.column(len(keys)), t.shape)
                yield pa.RecordBatch.from_arrays([*b.columns[: len(keys)], pa.array([x.stored(r).tobytes() for r in range(len(x))], pa.binary()), b.column(len(keys) + 1)], [*keys, "cells", "mask"])

        return PackedTiled(t.df.select(*keys, "cells", "mask").mapInArrow(run, tile_schema(t.rank).replace("cells array<double>", "cells binary")), t.dims, t.side, t.complete)

    def unpack(self) -> Tiled:
        keys = tile_columns(len(self.dims))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                x = [np.frombuffer(r, np.float64) for r in b.column(len(keys)).to_pylist()]
                yield pa.RecordBatch.from_arrays([*b.columns[: len(keys)], ragged(x), b.column(len(keys) + 1)], [*keys, "cells", "mask"])

        return Tiled(self.df.mapInArrow(run, tile_schema(len(self.dims))), self.dims, self.side, self.complete)

    def lift(self) -> DataFrame:
        return self.unpack().lift()


@dataclass(frozen=True)
class SparseTiled:
    """Compressed rows in each block: (t0, t1, rowptr, col, val)."""

    df: DataFrame
    dims: tuple[int, int]
    side: int

    @staticmethod
    def build(pairs: DataFrame, dims: tuple[int, int], side: int) -> "SparseTiled":
        inside = F.col("i0").between(0, dims[0] - 1) & F.col("i1").between(0, dims[1] - 1)
        cells = pairs.where(inside).select(F.expr(f"i0 div {side}").alias("t0"), F.expr(f"i1 div {side}").alias("t1"), (F.col("i0") % side).cast("int").alias("r"), (F.col("i1") % side).cast("int").alias("c"), F.col("v").cast("double").alias("v"))

        def run(key: tuple, table: pa.Table) -> pa.Table:
            r, c, v = (table[x].to_numpy() for x in "rcv")
            order = np.lexsort((c, r))
            ptr = np.searchsorted(r[order], np.arange(side + 1))
            one = lambda x, kind: pa.array([x.tolist()], pa.list_(kind))
            return pa.table({"t0": [key[0].as_py()], "t1": [key[1].as_py()], "rowptr": one(ptr, pa.int32()), "col": one(c[order], pa.int32()), "val": one(v[order], pa.float64())})

        return SparseTiled(cells.groupBy("t0", "t1").applyInArrow(run, "t0 long, t1 long, rowptr array<int>, col array<int>, val array<double>"), dims, side)

    def lift(self) -> DataFrame:
        """Pairs, without a shuffle and without Python: each row's run of entries is taken apart."""
        n = self.side
        rows = self.df.select("t0", "t1", "rowptr", "col", "val", F.explode(F.sequence(F.lit(0), F.lit(n - 1))).alias("r"))
        lo, hi = F.element_at("rowptr", F.col("r") + 1), F.element_at("rowptr", F.col("r") + 2)
        part = rows.where(hi > lo).select("t0", "t1", "r", F.explode(F.arrays_zip(F.slice("col", lo + 1, hi - lo).alias("c"), F.slice("val", lo + 1, hi - lo).alias("x"))).alias("e"))
        return part.select((F.col("t0") * n + F.col("r")).alias("i0"), (F.col("t1") * n + F.col("e.c")).alias("i1"), F.col("e.x").alias("v"))

    def dense(self) -> Tiled:
        n, dims = self.side, self.dims

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for r in b.to_pylist():
                    x, mask = np.zeros((n, n)), np.zeros((n, n), bool)
                    at = (np.repeat(np.arange(n), np.diff(r["rowptr"])), np.array(r["col"], int))
                    x[at], mask[at] = r["val"], True
                    yield tile_batch([(r["t0"], r["t1"], x, slim(mask, (r["t0"], r["t1"]), dims, n))], 2)

        return Tiled(self.df.mapInArrow(gathered(run), tile_schema(2)), dims, n)


@dataclass(frozen=True)
class RowMatrix:
    """One row vector per record, as embeddings are stored: (i0, vector)."""

    df: DataFrame
    dims: tuple[int, int]

    def lift(self) -> DataFrame:
        return self.df.select("i0", F.posexplode("vector").alias("i1", "v")).select("i0", F.col("i1").cast("long").alias("i1"), F.col("v").cast("double").alias("v"))

    def to_tiled(self, side: int) -> Tiled:
        """Whole row pieces move to their block: one shuffle of N-wide pieces, not of cells."""
        n, m = self.dims
        wide = -(-m // side)
        parts = self.df.select(F.expr(f"i0 div {side}").alias("t0"), (F.col("i0") % side).cast("int").alias("r"), F.col("vector").cast("array<double>").alias("vector"))
        parts = parts.select("t0", "r", F.explode(F.transform(F.sequence(F.lit(0), F.lit(wide - 1)), lambda k: F.struct(k.cast("long").alias("t1"), F.slice("vector", k * side + 1, side).alias("x")))).alias("p")).select("t0", "p.t1", "r", "p.x")

        def run(key: tuple, table: pa.Table) -> pa.Table:
            tile = (key[0].as_py(), key[1].as_py())
            x, mask = np.zeros((side, side)), np.zeros((side, side), bool)
            for r, row in zip(table["r"].to_pylist(), table["x"].to_pylist(), strict=True):
                x[r, : len(row)], mask[r, : len(row)] = row, True
            return pa.Table.from_batches([tile_batch([(*tile, x, slim(mask, tile, (n, m), side))], 2)])

        return Tiled(parts.groupBy("t0", "t1").applyInArrow(run, tile_schema(2)), (n, m), side)


class BlockArray(Tiled):
    """Blocks of any rank; ``Tiled`` holds them all."""


@dataclass(frozen=True)
class Mapping:
    name: str
    lift: Callable[[object], DataFrame]
    build: Callable[..., object]
    matches: Callable[[object], bool]


_MAPPINGS: list[Mapping] = []


def register_storage(name: str, lift: Callable, build: Callable, matches: Callable[[object], bool]) -> None:
    """A user's own storage: ``lift`` gives pairs (i0.., v), ``build`` takes pairs and dimensions."""
    _MAPPINGS.insert(0, Mapping(name, lift, build, matches))


def mapping_of(x: object) -> Mapping:
    for m in _MAPPINGS:
        if m.matches(x):
            return m
    raise TypeError(f"no storage mapping for {type(x).__name__}")


register_storage("rows", RowMatrix.lift, None, lambda x: isinstance(x, RowMatrix))
register_storage("sparse", SparseTiled.lift, SparseTiled.build, lambda x: isinstance(x, SparseTiled))
register_storage("packed", PackedTiled.lift, lambda p, dims, side: PackedTiled.pack(Tiled.build(p, dims, side)), lambda x: isinstance(x, PackedTiled))
register_storage("coord", Coord.lift, Coord.build, lambda x: isinstance(x, Coord))
register_storage("tiled", Tiled.lift, Tiled.build, lambda x: isinstance(x, Tiled))


def convert(x: object, target: str, side: int | None = None):
    """By lift and build; moves whole rows or blocks where the pair of storages allows it."""
    if target == "tiled" and isinstance(x, PackedTiled):
        return x.unpack()
    if target == "tiled" and isinstance(x, SparseTiled) and side in (None, x.side):
        return x.dense()
    if target == "tiled" and isinstance(x, RowMatrix):
        return x.to_tiled(side)
    if target == "packed" and isinstance(x, Tiled):
        return PackedTiled.pack(x)
    if target == "tiled" and isinstance(x, Tiled):
        return x if side in (None, x.side) else retile(x, side)
    built = next(m for m in _MAPPINGS if m.name == target)
    args = (x.dims,) if target == "coord" else (x.dims, side or x.side)
    return built.build(mapping_of(x).lift(x), *args)


def retile(t: Tiled, side: int) -> Tiled:
    """Blocks of another side: present cells travel to the new blocks that they fall into, as positions and values; one shuffle."""
    rank, n, dims = t.rank, t.side, t.dims
    keys = tile_columns(rank)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            held = blocks(b.column(rank), t.shape, b.column(rank + 1))
            for r in range(b.num_rows):
                tile = tuple(b.column(k)[r].as_py() for k in range(rank))
                if (few := held.compact(r)) is not None:
                    at, v = np.unravel_index(few[0], t.shape), few[1]
                else:
                    mask = unbits(b.column(rank + 1)[r].as_py(), t.shape)
                    at = np.nonzero(within(tile, dims, n) if mask is None else mask)
                    v = held[r][at]
                if not len(v):
                    continue
                block, pos = np.zeros(len(v), np.int64), np.zeros(len(v), np.int64)
                for x, y, d in zip(tile, at, dims, strict=True):
                    block, pos = block * (-(-d // side)) + (x * n + y) // side, pos * side + (x * n + y) % side
                sort = np.argsort(block, kind="stable")
                block, pos, v = block[sort], pos[sort], v[sort]
                first = np.flatnonzero(np.append(True, block[1:] != block[:-1]))
                offs = pa.array(np.append(first, len(v)), pa.int32())
                new = np.unravel_index(block[first], tuple(-(-d // side) for d in dims))
                yield pa.RecordBatch.from_arrays([*(pa.array(x.astype(np.int64)) for x in new), pa.ListArray.from_arrays(offs, pa.array(pos, pa.int32())), pa.ListArray.from_arrays(offs, pa.array(v))], [*keys, "pos", "vals"])

    def paste(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def cells() -> Iterator[tuple]:
            for b in batches:
                sizes = b.column(rank).value_lengths().to_numpy()
                yield [np.repeat(b.column(k).to_numpy(), sizes) for k in range(rank)], b.column(rank).flatten().to_numpy(), b.column(rank + 1).flatten().to_numpy()

        return pasted(cells(), dims, side)

    parts = t.df.select(*keys, "cells", "mask").mapInArrow(gathered(cut), ", ".join([*(f"{k} long" for k in keys), "pos array<int>", "vals array<double>"]))
    return Tiled(parts.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(gathered(paste), tile_schema(rank)), dims, side, t.complete)


def choose_storage(cells: int, touched_tiles: int, side: int, pair_bytes: int = 24) -> str:
    """Tiles where the blocks that hold anything cost less than pairs would, else coordinates."""
    return "tiled" if touched_tiles * 8 * side * side <= pair_bytes * cells else "coord"
