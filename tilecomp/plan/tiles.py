"""Plans on blocks: tiling-preserving, routed, and reduced by blocks.

All of them see the comprehension as classes of equal indices. A joined row
holds one block of each array; blocks are aligned to the classes as axes, so
that an expression is evaluated by broadcasting.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.kernels.arrow import Combiner, bits, blocks, gathered, indices, lists, pasted, slim, tile_batch, tile_schema, unbits, within
from tilecomp.lang.ast import BinOp, Comp, Expr, Gen, Group, PTuple, PVar, TupleE, Var, Where, free_vars, pattern_vars
from tilecomp.lang.exprs import to_column, to_numpy
from tilecomp.lang.monoids import MONOIDS
from tilecomp.lang.rules import normalize_group
from tilecomp.storage.arrays import Tiled, tile_columns


@dataclass
class Input:
    array: Tiled
    axes: list[str]  # class of each index
    value: str


@dataclass
class Shape:
    """A comprehension over blocks: classes of index variables, what remains of the conditions, the head."""

    inputs: list[Input]
    classes: dict[str, str]  # variable -> class
    extent: dict[str, int]
    conds: list[Expr]
    key: list[Expr]
    value: Expr
    group: list[str] | None
    numbers: dict[str, object]
    aggs: list[tuple[str, str, Expr]] = field(default_factory=list)
    #: ufunc and identity of each monoid in use: they travel with the shape, so that a user's own reach the executors.
    monoids: dict[str, tuple] = field(default_factory=dict)

    @property
    def side(self) -> int:
        return self.inputs[0].array.side

    @property
    def order(self) -> list[str]:
        return list(dict.fromkeys(a for x in self.inputs for a in x.axes))


class NotTiled(Exception):
    """Why a comprehension has no plan on blocks."""


def analyse(c: Comp, arrays: dict[str, object], numbers: dict[str, object]) -> Shape:
    gens = [q for q in c.quals if isinstance(q, Gen)]
    groups = [k for k, q in enumerate(c.quals) if isinstance(q, Group)]
    if c.total or len(groups) > 1 or not isinstance(c.head, TupleE) or len(c.head.items) != 2:
        raise NotTiled("its head or its groups")
    if not gens or not all(isinstance(g.source, str) and isinstance(arrays.get(g.source), Tiled) for g in gens):
        raise NotTiled("a generator that is no tiled array")
    if any(not isinstance(q, Gen | Where | Group) for q in c.quals) or (groups and any(not isinstance(q, Group) for q in c.quals[groups[0] :])):
        raise NotTiled("clauses after the group")
    parent: dict[str, str] = {}
    inputs, extent = [], {}

    def find(x: str) -> str:
        while parent[x] != x:
            x = parent[x]
        return x

    found: list[tuple[Tiled, list[str], str]] = []
    for g in gens:
        t = arrays[g.source]
        p = g.pattern
        if not (isinstance(p, PTuple) and len(p.items) == 2 and isinstance(p.items[1], PVar)):
            raise NotTiled("a pattern")
        ix = p.items[0].items if isinstance(p.items[0], PTuple) else (p.items[0],)
        if len(ix) != t.rank or not all(isinstance(x, PVar) for x in ix):
            raise NotTiled("a pattern of indices")
        names = [x.name for x in ix]
        for n, d in zip(names, t.dims, strict=True):
            parent[n], extent[n] = n, d
        found.append((t, names, p.items[1].name))
    if len({t.side for t, _, _ in found}) > 1:
        raise NotTiled("blocks of different sides")
    conds = []
    for q in c.quals:
        if isinstance(q, Where):
            e = q.cond
            if isinstance(e, BinOp) and e.op == "==" and isinstance(e.left, Var) and isinstance(e.right, Var) and e.left.name in parent and e.right.name in parent:
                a, b = find(e.left.name), find(e.right.name)
                if a != b:
                    parent[b] = a
                    extent[a] = min(extent[a], extent[b])
            else:
                conds.append(e)
    classes = {v: find(v) for v in parent}
    inputs = [Input(t, [classes[n] for n in names], v) for t, names, v in found]
    key = list(c.head.items[0].items) if isinstance(c.head.items[0], TupleE) else [c.head.items[0]]
    group = None
    value, aggs = c.head.items[1], []
    if groups:
        g = c.quals[groups[0]]
        if g.expr is not None:
            raise NotTiled("a computed group key")
        group = pattern_vars(g.pattern)
        if not all(v in classes for v in group):
            raise NotTiled("a group key that is no index")
        lifted = {v for v in [*parent, *(i.value for i in inputs)] if v not in group}
        aggs, value = normalize_group(value, lifted)
        if any(MONOIDS[m].ufunc is None for _, m, _ in aggs):
            raise NotTiled("a reduction that is not of numbers")
        if any(m.startswith("bit") for _, m, _ in aggs):
            raise NotTiled("a reduction of bits, where blocks hold doubles")
    return Shape(inputs, classes, {k: extent[k] for k in set(classes.values())}, conds, key, value, group, numbers, aggs, {m: (MONOIDS[m].ufunc, MONOIDS[m].identity) for _, m, _ in aggs})


def joined(s: Shape, broadcast: int | None = None) -> DataFrame:
    """Rows with a block of each input; a column k_<class> per class of tile coordinates."""
    out: DataFrame | None = None
    have: set[str] = set()
    for n, x in enumerate(s.inputs):
        df, mine = x.array.renamed(f"b{n}"), {}
        for k, a in enumerate(x.axes):
            if a in mine:
                df = df.where(F.col(f"b{n}_t{k}") == F.col(mine[a]))
            else:
                mine[a] = f"b{n}_t{k}"
        df = df.select(*(F.col(c).alias(f"n{n}_{a}") for a, c in mine.items()), f"b{n}_cells", f"b{n}_mask")
        if broadcast == n:
            df = F.broadcast(df)
        if out is None:
            out = df.withColumnsRenamed({f"n{n}_{a}": f"k_{a}" for a in mine})
        else:
            shared = [a for a in mine if a in have]
            on = [F.col(f"k_{a}") == F.col(f"n{n}_{a}") for a in shared]
            cond = None
            for e in on:
                cond = e if cond is None else cond & e
            out = (out.join(df, cond) if cond is not None else out.crossJoin(df)).drop(*(f"n{n}_{a}" for a in shared))
            out = out.withColumnsRenamed({f"n{n}_{a}": f"k_{a}" for a in mine if a not in have})
        have |= set(mine)
    return out.select(*(f"k_{a}" for a in s.order), *(c for n in range(len(s.inputs)) for c in (f"b{n}_cells", f"b{n}_mask")))


def align(x: np.ndarray, axes: list[str], order: list[str]) -> np.ndarray:
    """A block with its axes placed at their classes; a class that occurs twice is its diagonal."""
    axes = list(axes)
    while len(set(axes)) < len(axes):
        a = next(a for a in axes if axes.count(a) > 1)
        p, q = [k for k, b in enumerate(axes) if b == a][:2]
        x = np.diagonal(x, axis1=p, axis2=q)
        axes = [b for k, b in enumerate(axes) if k not in (p, q)] + [a]
    x = np.transpose(x, [axes.index(a) for a in order if a in axes])
    return x.reshape([x.shape[[b for b in order if b in axes].index(a)] if a in axes else 1 for a in order])


@dataclass
class Row:
    tile: dict[str, int]
    env: dict[str, np.ndarray]
    mask: np.ndarray


def rows(s: Shape, batch: pa.RecordBatch, order: list[str]) -> Iterator[Row]:
    """Each joined row with aligned values, indices and the mask of cells that count."""
    n, m = s.side, len(s.order)
    cells = [blocks(batch.column(m + 2 * k), x.array.shape, batch.column(m + 2 * k + 1)) for k, x in enumerate(s.inputs)]
    tiles = {a: batch.column(k).to_pylist() for k, a in enumerate(s.order)}
    for r in range(batch.num_rows):
        tile = {a: tiles[a][r] for a in s.order}
        env: dict[str, np.ndarray] = dict(s.numbers)
        at = dict(zip(order, indices(tuple(tile[a] for a in order), n), strict=True))
        env |= {v: at[a] for v, a in s.classes.items()}
        mask = within(tuple(tile[a] for a in order), tuple(s.extent[a] for a in order), n)
        for k, x in enumerate(s.inputs):
            env[x.value] = align(cells[k][r], x.axes, order)
            held = unbits(batch.column(m + 2 * k + 1)[r].as_py(), x.array.shape)
            if held is not None:
                mask = mask & align(held, x.axes, order)
        with np.errstate(all="ignore"):
            for e in s.conds:
                mask = mask & to_numpy(e, env)
        yield Row(tile, env, mask)


def key_classes(s: Shape) -> list[str] | None:
    """The classes of the key if it has each as a plain index, once."""
    out = [s.classes.get(e.name) if isinstance(e, Var) else None for e in s.key]
    return out if None not in out and len(set(out)) == len(out) else None


def is_preserving(s: Shape) -> bool:
    k = key_classes(s)
    return s.group is None and k is not None and set(k) == set(s.order)


def preserving(s: Shape, dims: tuple[int, ...], kernel: str = "auto") -> Tiled:
    """Blocks are joined, never grouped. ``kernel``: 'native' stays in the JVM, 'numpy' goes through Arrow."""
    order, n = key_classes(s), s.side
    plain = all(x.axes == order for x in s.inputs) and not s.conds and not (free_vars(s.value) & set(s.classes))
    straight = plain and all(x.array.complete for x in s.inputs)
    over = s.inputs[0].array.over
    alike = plain and over is not None and all(x.array.over == over for x in s.inputs)
    exact = all(s.extent[a] == d for a, d in zip(order, dims, strict=True))
    df = joined(s)
    keys = [F.col(f"k_{a}").alias(f"t{k}") for k, a in enumerate(order)]
    if (straight or alike) and exact and len(s.inputs) <= 2 and (kernel == "native" or (kernel == "auto" and n <= 500)):
        names = [x.value for x in s.inputs]
        col = lambda *xs: to_column(s.value, {k: F.lit(v) for k, v in s.numbers.items()} | dict(zip(names, xs, strict=True))).cast("double")
        cells = F.transform("b0_cells", lambda x: col(x)) if len(names) == 1 else F.zip_with("b0_cells", "b1_cells", lambda x, y: col(x, y))
        if alike:
            return Tiled(df.select(*keys, cells.alias("cells"), F.col("b0_mask").alias("mask")), dims, n, over=over)
        return Tiled(df.select(*keys, cells.alias("cells"), F.lit(None).cast("binary").alias("mask")), dims, n, True)
    side, rank = n, len(order)
    if alike and exact:

        def zipped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                stored = [b.column(rank + 2 * k) for k in range(len(s.inputs))]
                with np.errstate(all="ignore"):
                    v = to_numpy(s.value, dict(s.numbers) | {x.value: c.flatten().to_numpy(zero_copy_only=False) for x, c in zip(s.inputs, stored, strict=True)})
                v = np.broadcast_to(np.asarray(v, float), (len(stored[0].flatten()),))
                offs = np.append(0, np.cumsum(stored[0].value_lengths().to_numpy(zero_copy_only=False))).astype(np.int32)
                yield pa.RecordBatch.from_arrays([*(b.column(k) for k in range(rank)), pa.ListArray.from_arrays(pa.array(offs), pa.array(np.ascontiguousarray(v))), b.column(rank + 1)], [*tile_columns(rank), "cells", "mask"])

        ordered = df.select(*(f"k_{a}" for a in order), *df.columns[rank:])
        return Tiled(ordered.mapInArrow(gathered(zipped), tile_schema(rank)), dims, n, over=over)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in rows(s, b, order):
                tile = tuple(r.tile[a] for a in order)
                mask = r.mask & within(tile, dims, side)
                if not mask.any():
                    continue
                with np.errstate(all="ignore"):
                    v = np.broadcast_to(np.asarray(to_numpy(s.value, r.env), float), mask.shape)
                yield tile_batch([(*tile, np.where(mask, v, 0.0), slim(mask, tile, dims, side))], rank)

    complete = all(x.array.complete for x in s.inputs) and not s.conds and exact
    return Tiled(df.mapInArrow(gathered(run), tile_schema(rank)), dims, n, complete)


def targets(f, tile: int, side: int, dim: int) -> list[int]:
    """The blocks that an index function sends the cells of one block to, from its cells within bounds."""
    at = np.arange(tile * side, min((tile + 1) * side, dim))
    return sorted(set((np.asarray(f(at)) // side).tolist()))


def routed(s: Shape, dims: tuple[int, ...]) -> Tiled:
    """Cells travel to the blocks that their new indices fall into, as positions and values: one shuffle of the cells themselves, not of whole blocks."""
    order, n, rank = s.order, s.side, len(dims)
    keys = tile_columns(rank)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in rows(s, b, order):
                with np.errstate(all="ignore"):
                    to = [np.broadcast_to(np.asarray(to_numpy(e, r.env)), r.mask.shape).astype(np.int64) for e in s.key]
                    v = np.broadcast_to(np.asarray(to_numpy(s.value, r.env), float), r.mask.shape)
                keep = r.mask.copy()
                for x, d in zip(to, dims, strict=True):
                    keep &= (x >= 0) & (x < d)
                if not keep.any():
                    continue
                to, v = [x[keep] for x in to], v[keep]
                block, pos = np.zeros(len(v), np.int64), np.zeros(len(v), np.int64)
                for x, d in zip(to, dims, strict=True):
                    block, pos = block * (-(-d // n)) + x // n, pos * n + x % n
                sort = np.argsort(block, kind="stable")
                block, pos, v = block[sort], pos[sort], v[sort]
                first = np.flatnonzero(np.append(True, block[1:] != block[:-1]))
                offs = pa.array(np.append(first, len(v)), pa.int32())
                tile = np.unravel_index(block[first], tuple(-(-d // n) for d in dims))
                yield pa.RecordBatch.from_arrays([*(pa.array(t.astype(np.int64)) for t in tile), pa.ListArray.from_arrays(offs, pa.array(pos, pa.int32())), pa.ListArray.from_arrays(offs, pa.array(v))], [*keys, "pos", "vals"])

    def paste(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def cells() -> Iterator[tuple]:
            for b in batches:
                sizes = b.column(rank).value_lengths().to_numpy()
                yield [np.repeat(b.column(k).to_numpy(), sizes) for k in range(rank)], b.column(rank).flatten().to_numpy(), b.column(rank + 1).flatten().to_numpy()

        return pasted(cells(), dims, n)

    parts = joined(s).mapInArrow(gathered(cut), ", ".join([*(f"{k} long" for k in keys), "pos array<int>", "vals array<double>"]))
    return Tiled(parts.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(gathered(paste), tile_schema(rank)), dims, n)


def _parts(s: Shape, r: Row, order: list[str], rank: int) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """Partial blocks of each aggregate over the reduced axes, and the cells that got a value."""
    n, mask = s.side, np.broadcast_to(r.mask, r.mask.shape)
    gone = tuple(range(rank, len(order)))
    out = []
    for _, m, e in s.aggs:
        u = s.monoids[m][0]
        if m == "count":
            out.append(mask.sum(axis=gone).astype(float))
            continue
        with np.errstate(all="ignore"):
            v = np.where(mask, np.asarray(to_numpy(e, r.env), float), s.monoids[m][1])
        v = np.broadcast_to(v, mask.shape)
        for a in reversed(gone):
            v = u.reduce(v, axis=a)
        out.append(np.asarray(v, float))
    del n
    return tuple(out), mask.any(axis=gone) if gone else mask


def own_conditions(s: Shape) -> list[list[Expr]] | None:
    """The conditions that each input can check alone; None if one needs several inputs."""
    out: list[list[Expr]] = [[] for _ in s.inputs]
    values = {x.value for x in s.inputs}
    for e in s.conds:
        names = [v for v in free_vars(e) if v in s.classes or v in values]
        mine = next((k for k, x in enumerate(s.inputs) if all(v == x.value or s.classes.get(v) in x.axes for v in names)), None)
        if mine is None:
            return None
        out[mine].append(e)
    return out


def sifted(s: Shape, conds: list[Expr], side: int, first: str, tile: dict[str, int], cells: np.ndarray, mask: np.ndarray | None) -> np.ndarray | None:
    """The present cells of an input's block, oriented to start with ``first``, that meet the input's own conditions."""
    if not conds:
        return mask
    x = s.inputs[side]
    axes = x.axes if x.axes[0] == first else x.axes[::-1]
    at = dict(zip(axes, indices(tuple(tile[a] for a in axes), s.side), strict=True))
    env = dict(s.numbers) | {v: at[a] for v, a in s.classes.items() if a in at} | {x.value: cells}
    keep = np.ones(cells.shape, bool) if mask is None else mask
    with np.errstate(all="ignore"):
        for e in conds:
            keep = keep & to_numpy(e, env)
    return keep


def is_product(s: Shape) -> bool:
    """Two arrays, one index of each equal and reduced, the key one index of either; each condition on one of them."""
    k = key_classes(s)
    if s.group is None or k is None or len(s.inputs) != 2 or len(k) != 2 or len(s.order) != 3 or not s.aggs:
        return False
    a, b = (x.axes for x in s.inputs)
    if not (len(a) == len(b) == 2 and k[0] in a and k[1] in b and k[0] not in b and k[1] not in a):
        return False
    return not any(free_vars(e) & set(s.classes) for _, _, e in s.aggs) and own_conditions(s) is not None


#: Cells of joined blocks that may be evaluated at once.
JOINED_CELLS = 1 << 27


def is_reduced(s: Shape) -> bool:
    k = key_classes(s)
    return s.group is not None and k is not None and set(k) == {s.classes[v] for v in s.group} and len(s.order) <= 3 and s.side ** len(s.order) <= JOINED_CELLS


def partial_schema(rank: int, parts: int) -> str:
    return ", ".join([*(f"t{k} long" for k in range(rank)), *(f"p{k} array<double>" for k in range(parts)), "mask binary"])


def partial_batch(items: list, rank: int, parts: int) -> pa.RecordBatch:
    keys = [pa.array([i[0][k] for i in items], pa.int64()) for k in range(rank)]
    cells = [lists(np.stack([i[1][p].reshape(-1) for i in items])) for p in range(parts)]
    return pa.RecordBatch.from_arrays([*keys, *cells, pa.array([bits(i[2]) for i in items], pa.binary())], [*(f"t{k}" for k in range(rank)), *(f"p{k}" for k in range(parts)), "mask"])


def merge_partials(df: DataFrame, s: Shape, dims: tuple[int, ...]) -> Tiled:
    """Second half of a reduction: rows of one block arrive together, in order, and are merged as they stream by."""
    rank, n, parts = len(dims), s.side, len(s.aggs)
    keys, ufuncs, names = tile_columns(rank), tuple(s.monoids[m][0] for _, m, _ in s.aggs), [a for a, _, _ in s.aggs]
    shape = (n,) * rank

    def close(key, held) -> pa.RecordBatch:
        env = dict(s.numbers) | dict(zip(names, held[0], strict=True)) | dict(zip(s.group, indices(key, n), strict=True))
        order = [s.classes[v] for v in s.group]
        env |= {v: at for c, at in zip(key_classes(s), indices(key, n), strict=True) for v, k in s.classes.items() if k == c and v in s.group}
        del order
        mask = held[1] & within(key, dims, n)
        with np.errstate(all="ignore"):
            v = np.broadcast_to(np.asarray(to_numpy(s.value, env), float), shape)
        return tile_batch([(*key, np.where(mask, v, 0.0), slim(mask, key, dims, n))], rank)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, None
        for b in batches:
            cells = [blocks(b.column(rank + p), shape) for p in range(parts)]
            for r in range(b.num_rows):
                key = tuple(b.column(k)[r].as_py() for k in range(rank))
                mask = unbits(b.column(rank + parts)[r].as_py(), shape)
                if key != last:
                    if held is not None:
                        yield close(last, held)
                    last, held = key, [[c[r].copy() for c in cells], mask]
                else:
                    for p, u in enumerate(ufuncs):
                        held[0][p] = np.asarray(u(held[0][p], cells[p][r]), float)
                    held[1] = held[1] | mask
        if held is not None:
            yield close(last, held)

    return Tiled(df.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(gathered(run), tile_schema(rank)), dims, n, partitioned=True)


def is_dot(s: Shape, monoid: str, e: Expr) -> bool:
    """A sum of products of two blocks that share one axis: the kernel is a matrix product."""
    names = {x.value for x in s.inputs}
    return monoid == "sum" and isinstance(e, BinOp) and e.op == "*" and isinstance(e.left, Var) and isinstance(e.right, Var) and {e.left.name, e.right.name} == names


def oriented(x: np.ndarray, axes: list[str], first: str) -> np.ndarray:
    return x if axes[0] == first else x.T


def extent_of(s: Shape, tile: dict[str, int], a: str) -> int:
    """How many of a block's indices along a class lie within bounds."""
    return max(0, min(s.side, s.extent[a] - tile[a] * s.side))


def product_of(s: Shape, a: np.ndarray, b: np.ndarray, ma: np.ndarray | None, mb: np.ndarray | None, rect: tuple[int, int, int]) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """One pair of blocks, left as (row, k) and right as (k, column): a partial result for each aggregate, and the cells that got a value.

    ``rect``: the rows, reduced indices and columns within bounds; only those are
    multiplied. Masks are those stored; presence is only multiplied if both have one.
    """
    n, (h, k, w) = s.side, rect
    cut = lambda x, p, q: None if x is None else x[:p, :q]
    parts, mask = _rectangle(s, a[:h, :k], b[:k, :w], cut(ma, h, k), cut(mb, k, w))
    if (h, w) == (n, n):
        return tuple(parts), mask
    held = np.zeros((n, n), bool)
    held[:h, :w] = mask
    wide = [np.full((n, n), float(s.monoids[m][1])) for _, m, _ in s.aggs]
    for x, v in zip(wide, parts, strict=True):
        x[:h, :w] = v
    return tuple(wide), held


def _rectangle(s: Shape, a: np.ndarray, b: np.ndarray, ma: np.ndarray | None, mb: np.ndarray | None) -> tuple[list[np.ndarray], np.ndarray]:
    shape = (a.shape[0], b.shape[1])
    if ma is None or mb is None:
        mask = np.broadcast_to((ma.any(1)[:, None] if ma is not None else mb.any(0)[None, :] if mb is not None else np.full((1, 1), a.shape[1] > 0)), shape)
    else:
        mask = (ma.astype(np.float32) @ mb.astype(np.float32)) > 0
    return [_reduced_pair(s, m, e, a, b, ma, mb) for _, m, e in s.aggs], mask


def _reduced_pair(s: Shape, m: str, e: Expr, a: np.ndarray, b: np.ndarray, ma: np.ndarray | None, mb: np.ndarray | None) -> np.ndarray:
    """One aggregate over the shared axis: a matrix product where it is one, otherwise step by step."""
    if is_dot(s, m, e):
        return (a if ma is None else np.where(ma, a, 0.0)) @ (b if mb is None else np.where(mb, b, 0.0))
    ma = np.ones(a.shape, bool) if ma is None else ma
    mb = np.ones(b.shape, bool) if mb is None else mb
    if m == "count":
        return ma.astype(float) @ mb.astype(float)
    u, unit = s.monoids[m]
    out = np.full((a.shape[0], b.shape[1]), float(unit))
    names = [x.value for x in s.inputs]
    with np.errstate(all="ignore"):
        for k in range(a.shape[1]):
            h = to_numpy(e, dict(s.numbers) | {names[0]: a[:, k, None], names[1]: b[None, k, :]})
            out = u(out, np.where(ma[:, k, None] & mb[None, k, :], h, unit))
    return np.asarray(out, float)


def reduced(s: Shape, dims: tuple[int, ...], broadcast: int | None = None) -> Tiled:
    """Joined blocks give partial blocks, merged in each task before the shuffle and after it."""
    return merge_partials(partials(s, dims, broadcast), s, dims)


def partials(s: Shape, dims: tuple[int, ...], broadcast: int | None = None) -> DataFrame:
    """First half of a reduction: joined blocks give partial blocks, merged in each task."""
    keyed = key_classes(s)
    order, rank, n, parts = [*keyed, *(a for a in s.order if a not in keyed)], len(keyed), s.side, len(s.aggs)
    product, own = is_product(s), own_conditions(s)
    ufuncs, m = tuple(s.monoids[x][0] for _, x, _ in s.aggs), len(s.order)
    shared = order[-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = Combiner(ufuncs)
        for b in batches:
            if product:
                cells = [blocks(b.column(m + 2 * k), (n, n), b.column(m + 2 * k + 1)) for k in range(2)]
                tiles = {a: b.column(k).to_pylist() for k, a in enumerate(s.order)}
                for r in range(b.num_rows):
                    tile, pair, masks = {a: tiles[a][r] for a in s.order}, [], []
                    for k, (z, first) in enumerate(zip(s.inputs, (keyed[0], shared), strict=True)):
                        w = unbits(b.column(m + 2 * k + 1)[r].as_py(), (n, n))
                        pair.append(oriented(cells[k][r], z.axes, first))
                        masks.append(sifted(s, own[k], k, first, tile, pair[k], w if w is None else oriented(w, z.axes, first)))
                    rect = tuple(extent_of(s, tile, a) for a in (keyed[0], shared, keyed[1]))
                    v, mask = product_of(s, *pair, *masks, rect)
                    held.add(tuple(tiles[a][r] for a in keyed), v, mask)
            else:
                for r in rows(s, b, order):
                    p, mask = _parts(s, r, order, rank)
                    held.add(tuple(r.tile[a] for a in keyed), p, mask)
            if held.full():
                yield from (partial_batch([i], rank, parts) for i in held.drain())
        yield from (partial_batch([i], rank, parts) for i in held.drain())

    return joined(s, broadcast).mapInArrow(gathered(run), partial_schema(rank, parts))
