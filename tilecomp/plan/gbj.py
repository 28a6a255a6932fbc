"""Group-by-join: products whose inputs travel to the reducers of the result, so that no partial product is shuffled."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401  pa.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.io.store import BLOCK_GROUPS, written_array, written_table
from tilecomp.kernels.arrow import GATHER_BYTES, MAX_COMBINE_BYTES, bits_at, blocks, gathered, half_full, indices, kept, positions, ragged, tile_batch, tile_schema, unbits, within
from tilecomp.lang.ast import ComprehensionError
from tilecomp.lang.exprs import to_numpy
from tilecomp.plan.tiles import Shape, extent_of, key_classes, merge_partials, oriented, own_conditions, partial_batch, partial_schema, partials, product_of, reduced, sifted
from tilecomp.storage.arrays import Tiled


def halves(s: Shape) -> tuple[DataFrame, DataFrame, str]:
    """Left blocks as (t, k), right blocks as (t, k), where t is the tile coordinate that the result keeps."""
    keyed = key_classes(s)
    shared = next(a for a in s.order if a not in keyed)
    out = []
    for n, (x, own) in enumerate(zip(s.inputs, keyed, strict=True)):
        df = x.array.renamed(f"b{n}")
        out.append(df.select(F.col(f"b{n}_t{x.axes.index(own)}").alias("t"), F.col(f"b{n}_t{x.axes.index(shared)}").alias("k"), F.col(f"b{n}_cells").alias("cells"), F.col(f"b{n}_mask").alias("mask")))
    return out[0], out[1], shared


class _Kernel:
    """Turns stored blocks of either side to (row, k) and (k, column) and multiplies pairs."""

    def __init__(self, s: Shape, dims: tuple[int, ...]):
        self.s, self.dims, self.n, self.keyed = s, dims, s.side, key_classes(s)
        self.shared = next(a for a in s.order if a not in self.keyed)
        self.own, self.ufuncs = own_conditions(s), [s.monoids[m][0] for _, m, _ in s.aggs]

    def block(self, side: int, t: int, k: int, cells: np.ndarray, mask: bytes | None) -> tuple[np.ndarray, np.ndarray | None]:
        x, n = self.s.inputs[side], self.n
        m = unbits(mask, (n, n))
        first = self.keyed[0] if side == 0 else self.shared
        turned = oriented(cells.reshape(n, n), x.axes, first)
        return turned, sifted(self.s, self.own[side], side, first, {self.keyed[side]: t, self.shared: k}, turned, m if m is None else oriented(m, x.axes, first))

    def add(self, held: dict, key: tuple[int, int], k: int, a, b) -> None:
        tile = {self.keyed[0]: key[0], self.shared: k, self.keyed[1]: key[1]}
        parts, mask = product_of(self.s, a[0], b[0], a[1], b[1], tuple(extent_of(self.s, tile, c) for c in tile))
        if key in held:
            old = held[key]
            held[key] = (tuple(np.asarray(u(x, y), float) for u, x, y in zip(self.ufuncs, old[0], parts, strict=True)), old[1] | mask)
        else:
            held[key] = (parts, mask)

    def at(self, key: tuple[int, int]) -> dict[str, np.ndarray]:
        """The group's variables in a block of the result."""
        by = dict(zip(self.keyed, indices(key, self.n), strict=True))
        return {v: by[self.s.classes[v]] for v in self.s.group}

    def finish(self, held: dict) -> Iterator[tuple]:
        names = [a for a, _, _ in self.s.aggs]
        for key, (parts, mask) in held.items():
            mask = mask & within(key, self.dims, self.n)
            if mask.any():
                with np.errstate(all="ignore"):
                    v = np.broadcast_to(np.asarray(to_numpy(self.s.value, dict(self.s.numbers) | self.at(key) | dict(zip(names, parts, strict=True))), float), mask.shape)
                yield (*key, np.where(mask, v, 0.0), kept(mask, key, self.dims, self.n))


def replicated(s: Shape, dims: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Every left block for each block column of the result, every right block for each block row."""
    left, right, _ = halves(s)
    rows, cols = (-(-d // s.side) for d in dims)
    l = left.select(F.col("t").alias("gi"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(cols - 1).cast("long"))).alias("gj"), F.col("k").alias("a_k"), F.col("cells").alias("a_cells"), F.col("mask").alias("a_mask"))  # noqa: E741
    r = right.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(rows - 1).cast("long"))).alias("hi"), F.col("t").alias("hj"), F.col("k").alias("b_k"), F.col("cells").alias("b_cells"), F.col("mask").alias("b_mask"))
    return l, r


#: An input whose grid has so many blocks is written before it travels, so that a look at its blocks' coordinates is cheap.
WRITTEN_FROM = 64
#: Coordinates of blocks that may be broadcast.
BROADCAST_ROWS = 500_000
#: Stored bytes of one round of a broadcast.
ROUND_BYTES = 64 << 20
#: Stored bytes that full replication may send.
REPLICATION_BYTES = 64 << 30


def scattered(s: Shape) -> bool:
    """Whether blocks of a product may be absent, and are worth a look before they travel."""
    arrays = [x.array for x in s.inputs]
    return not all(x.complete for x in arrays) and max(x.grid[0] * x.grid[1] for x in arrays) >= WRITTEN_FROM


def settled(s: Shape) -> Shape | None:
    """The same over written blocks, each array written once, unless it is; None if every block may be taken for present."""
    if not scattered(s):
        return None
    held: dict[int, Tiled] = {}
    for x in (x.array for x in s.inputs):
        if id(x.df) not in held:
            held[id(x.df)] = x if x.stored else written_array(x, "operand")
    return replace(s, inputs=[replace(x, array=held[id(x.array.df)]) for x in s.inputs])


def bound_for(blocks_: DataFrame, others: DataFrame, to: str) -> DataFrame:
    """Each block once for each of ``to`` where the other side has blocks of its reduced index; blocks that meet none stay behind."""
    wanted = others.select(F.col("k").alias("o_k"), F.col(to).alias("to")).distinct()
    few = wanted.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    return blocks_.join(F.broadcast(wanted) if few else wanted, F.col("k") == F.col("o_k")).drop("o_k")


#: How many times finer ranges of rows and columns of blocks may be than the grid asked for.
FINER = (1, 2, 4, 8)


def by_ranges(left: DataFrame, right: DataFrame, tasks: int) -> int | None:
    """The first of ``FINER`` by which ranges send less than three quarters of the blocks that turns send, and still keep every task busy.

    Both sides have t, k, and the reducers' coordinate as turn and as range_ with the factor.
    """
    names = ["turn", *(f"range_{f}" for f in FINER)]
    l, r = (x.groupBy("k").agg(F.count("*").alias(f"{a}_n"), *(F.collect_set(c).alias(f"{a}_{c}") for c in names)).withColumnRenamed("k", f"{a}_k") for a, x in (("l", left), ("r", right)))  # noqa: E741
    both = l.join(r, F.col("l_k") == F.col("r_k"))
    turns, *ranges = both.agg(*(F.sum(F.col("l_n") * F.size(f"r_{x}") + F.col("r_n") * F.size(f"l_{x}")) for x in names)).first()
    for f, sent in zip(FINER, ranges, strict=True):
        if turns and 4 * sent < 3 * turns:
            met = both.select(F.explode(f"l_range_{f}").alias("l"), f"r_range_{f}").select("l", F.explode(f"r_range_{f}").alias("r"))
            if met.distinct().count() >= tasks:
                return f
    return None


#: Seconds of a task for one product of two cells, and for one of a product of two whole blocks.
CELL_S, DENSE_S = 5e-8, 2e-10
#: Seconds of products of whole blocks from which their cells are counted.
DENSE_FROM = 10.0
#: Cells of the left side that a task of ``by_cells`` holds; products that it makes at once; cells of a stripe's block column up to which they are added up in place.
HELD_CELLS, AT_ONCE, IN_PLACE = 4_000_000, 500_000, 4_000_000


def few_cells(s: Shape, sparse: Shape | None) -> int | None:
    """The left side's cells, if the products of stored cells cost less than those of the blocks that meet; only for sums and counts."""
    if sparse is None or any(m not in ("sum", "count") for _, m, _ in s.aggs):
        return None
    l, r, _ = halves(sparse)  # noqa: E741
    l, r = (x.groupBy("k").agg(F.count("*").alias(f"{a}_n"), F.sum(F.size("cells")).alias(f"{a}_c")).withColumnRenamed("k", f"{a}_k") for a, x in (("l", l), ("r", r)))  # noqa: E741
    both = l.join(r, F.col("l_k") == F.col("r_k"))
    cells, products, pairs = both.agg(F.sum("l_c"), F.sum(F.col("l_c").cast("double") * F.col("r_c") / s.side), F.sum(F.col("l_n").cast("double") * F.col("r_n"))).first()
    dense = (pairs or 0) * s.side**3 * DENSE_S
    return int(cells) if dense >= DENSE_FROM and products * CELL_S < dense else None


def _narrowed(v: np.ndarray) -> bytes:
    """Values in the narrowest form that holds them exactly; ``_widened`` tells by the length."""
    with np.errstate(all="ignore"):
        for kind in (np.int8, np.int16, np.float32):
            w = v.astype(kind)
            if np.array_equal(w.astype(np.float64), v) and (kind is np.float32 or not np.signbit(v[v == 0]).any()):
                return w.tobytes()
    return v.tobytes()


_KINDS = {1: np.int8, 2: np.int16, 4: np.float32, 8: np.float64}


def _widened(column: pa.Array, lengths: np.ndarray) -> np.ndarray:
    """The values of all rows, of which each has as many as ``lengths`` says."""
    size = pa.compute.binary_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
    for width, kind in _KINDS.items():
        if len(size) and (size == width * lengths).all():
            start = np.frombuffer(column.buffers()[1], np.int32)[column.offset]
            return np.frombuffer(column.buffers()[2], np.uint8)[start : start + int(size.sum())].view(kind).astype(np.float64)
    rows = [np.frombuffer(b, _KINDS[len(b) // n]).astype(np.float64) for b, n in zip(column.to_pylist(), lengths.tolist(), strict=True) if n]
    return np.concatenate(rows) if rows else np.zeros(0)


def by_cells(s: Shape, sparse: Shape, dims: tuple[int, ...], p: int, q: int) -> Tiled:
    """A product of stored cells: p * q reducers of ranges of rows and columns of blocks, to which left blocks go q times, right blocks p times.

    A reducer holds its cells of the left side, in order of the reduced index; the
    right side's stream by, one column of blocks after another, and each leaves
    its blocks of the result. Blocks only go where they meet others.
    """
    n, keyed, own = s.side, key_classes(s), own_conditions(s)
    shared = next(a for a in s.order if a not in keyed)
    rows, cols = (max(1, -(-d // n)) for d in dims)
    p, q, numbers = min(p, rows), min(q, cols), dict(s.numbers)
    names, size, index = [x.value for x in s.inputs], n * n, np.int32 if s.extent[shared] < 1 << 31 else np.int64

    def taken(side: int):
        """Blocks as positions and values of the cells that meet the side's own conditions."""
        x, first = s.inputs[side], keyed[0] if side == 0 else shared

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                held, (ts, ks, masks) = blocks(b.column(2), (size,), b.column(3)), (b.column(c).to_pylist() for c in (0, 1, 3))
                out = [], [], [], []
                for i, (t, k, m) in enumerate(zip(ts, ks, masks, strict=True)):
                    v, tile = held.stored(i), {keyed[side]: t, shared: k}
                    at = np.flatnonzero(within(tuple(tile[a] for a in x.axes), tuple(s.extent[a] for a in x.axes), n)) if m is None else positions(m, size)
                    v = v[at] if len(v) == size else v
                    place = {a: tile[a] * n + z for a, z in zip(x.axes, (at // n, at % n), strict=True)}
                    keep = np.ones(len(at), bool)
                    for a in x.axes:
                        keep &= place[a] < s.extent[a]
                    env = numbers | {c: place[a] for c, a in s.classes.items() if a in place} | {x.value: v}
                    with np.errstate(all="ignore"):
                        for e in own[side]:
                            keep = keep & to_numpy(e, env)
                    if not keep.all():
                        at, v = at[keep], v[keep]
                    if len(at):
                        turned = at if x.axes[0] == first else at % n * n + at // n
                        for to, y in zip(out, (t, k, turned.astype(np.int32), _narrowed(v)), strict=True):
                            to.append(y)
                offs = np.append(0, np.cumsum([len(a) for a in out[2]])).astype(np.int32)
                pos = pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(out[2]) if out[2] else np.zeros(0, np.int32)))
                yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pos, pa.array(out[3], pa.binary())], ["t", "k", "pos", "vals"])

        return gathered(run)

    sides = [x.mapInArrow(taken(k), "t long, k long, pos array<int>, vals binary").withColumn("at", F.expr(f"t * {m}L div {g}")) for k, (x, m, g) in enumerate(zip(halves(sparse)[:2], (p, q), (rows, cols), strict=True))]
    places = [x.select("k", F.expr(f"t * {m}L div {g}").alias("at")) for x, m, g in zip(halves(sparse)[:2], (p, q), (rows, cols), strict=True)]
    l, r = bound_for(sides[0], places[1], "at"), bound_for(sides[1], places[0], "at")  # noqa: E741
    l = l.select((F.col("at") * q + F.col("to")).cast("int").alias("cell"), F.lit(0).alias("half"), "t", "k", "pos", "vals")  # noqa: E741
    r = r.select((F.col("to") * q + F.col("at")).cast("int").alias("cell"), F.lit(1).alias("half"), "t", "k", "pos", "vals")
    both = l.unionByName(r).repartitionById(p * q, F.col("cell")).sortWithinPartitions("cell", "half", "t", "k")

    def added(keys: np.ndarray, parts: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
        o = np.argsort(keys)
        keys = keys[o]
        first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
        return keys[first], [np.add.reduceat(x[o], first) if len(keys) else x for x in parts]

    def product(left: tuple, t0: int, high: int, t: int, kb: np.ndarray, jb: np.ndarray, vb: np.ndarray) -> tuple | None:
        """The cells of one column of blocks of the result in the rows of blocks from ``t0`` on: places in order of their blocks, indices, values."""
        starts, low, row, va = left
        inside = (kb >= low) & (kb < low + len(starts) - 1)
        kb, jb, vb = (kb[inside] - low, jb[inside], vb[inside])
        lo, count = starts[kb], starts[kb + 1] - starts[kb]
        ends = np.cumsum(count)
        if not len(ends) or not ends[-1]:
            return None
        area = high * size
        in_place = area <= IN_PLACE
        total, parts, held = np.zeros(area if in_place else 0), [np.zeros(area) for _ in s.aggs] if in_place else [], []
        cuts = np.unique(np.append(np.searchsorted(ends, np.arange(0, ends[-1], AT_ONCE), "right"), len(ends)))
        for a, z in zip(np.append(0, cuts[:-1]), cuts, strict=True):
            c = count[a:z]
            if not (m := int(c.sum())):
                continue
            at = np.repeat(lo[a:z] - (ends[a:z] - c - (ends[a] - c[0])), c) + np.arange(m)
            x, y = va[at], np.repeat(vb[a:z], c)
            keys = row[at].astype(np.int64) * n + np.repeat(jb[a:z], c)
            weights = []
            with np.errstate(all="ignore"):
                for _, monoid, e in s.aggs:
                    weights.append(None if monoid == "count" else np.broadcast_to(np.asarray(to_numpy(e, numbers | {names[0]: x, names[1]: y}), float), (m,)))
            if in_place:
                hits = np.bincount(keys, minlength=area)
                total += hits
                for to, w in zip(parts, weights, strict=True):
                    to += hits if w is None else np.bincount(keys, w, area)
            else:
                held.append(added(keys, [np.ones(m) if w is None else w for w in weights]))
        if in_place:
            keys = np.flatnonzero(total)
            parts = [x[keys] for x in parts]
        else:
            keys, parts = held[0] if len(held) == 1 else added(np.concatenate([h[0] for h in held]), [np.concatenate(x) for x in zip(*(h[1] for h in held), strict=True)])
        i, j = t0 * n + keys // n, t * n + keys % n
        if len(outside := np.flatnonzero((i >= dims[0]) | (j >= dims[1]))):
            keys, i, j, *parts = (np.delete(x, outside) for x in (keys, i, j, *parts))
        by = dict(zip(keyed, (i, j), strict=True))
        env = numbers | {v: by[s.classes[v]] for v in s.group} | dict(zip([a for a, _, _ in s.aggs], parts, strict=True))
        with np.errstate(all="ignore"):
            v = np.broadcast_to(np.asarray(to_numpy(s.value, env), float), keys.shape)
        return keys, i, j, v

    def as_pairs(t0: int, high: int, t: int, keys: np.ndarray, i: np.ndarray, j: np.ndarray, v: np.ndarray) -> Iterator[pa.RecordBatch]:
        for a in range(0, len(v), GATHER_BYTES // 24):
            yield pa.RecordBatch.from_arrays([pa.array(x[a : a + GATHER_BYTES // 24]) for x in (i, j, v)], ["i0", "i1", "v"])

    def as_blocks(t0: int, high: int, t: int, keys: np.ndarray, i: np.ndarray, j: np.ndarray, v: np.ndarray) -> Iterator[pa.RecordBatch]:
        cuts = np.searchsorted(keys, np.arange(high + 1) * size)
        out = [], [], []
        for b in range(high):
            at, w = keys[cuts[b] : cuts[b + 1]] - b * size, v[cuts[b] : cuts[b + 1]]
            if not len(at):
                continue
            if not half_full(len(at), size):
                whole = np.zeros(size)
                whole[at] = w
                w = whole
            for to, y in zip(out, (t0 + b, w, None if len(at) == size else bits_at(at, size)), strict=True):
                to.append(y)
        yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array([t] * len(out[0]), pa.int64()), ragged(out[1]), pa.array(out[2], pa.binary())], ["t0", "t1", "cells", "mask"])

    def run(batches: Iterator[pa.RecordBatch], form=as_blocks) -> Iterator[pa.RecordBatch]:
        kept_, left, stream, now, t0, high = [], None, [], None, 0, 0

        def close() -> Iterator[pa.RecordBatch]:
            if stream and left is not None:
                out = product(left, t0, high, now[2], *(np.concatenate(x) for x in zip(*stream, strict=True)))
                if out is not None and len(out[0]):
                    yield from form(t0, high, now[2], *out)
            stream.clear()

        for b in batches:
            cell, half, t = (b.column(c).to_numpy(zero_copy_only=False) for c in range(3))
            lengths = b.column(4).value_lengths().to_numpy(zero_copy_only=False)
            pos, ends = b.column(4).flatten().to_numpy(zero_copy_only=False), np.append(0, np.cumsum(lengths))
            v, k = _widened(b.column(5), lengths), np.repeat(b.column(3).to_numpy(zero_copy_only=False), lengths)
            runs = np.flatnonzero(np.append(True, (cell[1:] != cell[:-1]) | (half[1:] != half[:-1]) | (t[1:] != t[:-1]))) if len(cell) else []
            for a, z in zip(runs, [*runs[1:], len(cell)], strict=True):
                key, cut = (int(cell[a]), int(half[a]), int(t[a])), slice(ends[a], ends[z])
                if key != now:
                    yield from close()
                    if now is None or key[0] != now[0]:
                        kept_, left = [], None
                    now = key
                if key[1] == 0:
                    kept_.append((key[2], (pos[cut] // n).astype(np.int32), (k[cut] * n + pos[cut] % n).astype(index), v[cut].astype(np.float32) if (v[cut] == v[cut].astype(np.float32)).all() else v[cut].copy()))
                    continue
                if kept_:
                    t0, high = kept_[0][0], kept_[-1][0] - kept_[0][0] + 1
                    row, ks, va = np.concatenate([((x[0] - t0) * n + x[1]).astype(np.int32) for x in kept_]), np.concatenate([x[2] for x in kept_]), np.concatenate([x[3] for x in kept_])
                    kept_, o = [], np.argsort(ks, kind="stable")
                    low = int(ks[o[0]])
                    left = (np.append(0, np.cumsum(np.bincount(ks - low))), low, row[o], va[o].astype(np.float64))
                    del row, ks, va, o
                stream.append((k[cut] * n + pos[cut] // n, pos[cut] % n, v[cut]))
        yield from close()

    pairs = both.mapInArrow(lambda batches: run(batches, as_pairs), "i0 long, i1 long, v double")
    return Tiled(both.mapInArrow(gathered(run), tile_schema(2)), dims, n, partitioned=True, pairs=pairs)


def reducers(s: Shape, cells: int, tasks: int, q: int = 1) -> int:
    """Ranges of rows for ``by_cells``: as many as bound what a task holds, and keep every task busy."""
    return max(-(-cells // HELD_CELLS), -(-tasks // q))


def gbj(s: Shape, dims: tuple[int, ...]) -> Tiled:
    """One reducer per block of the result. Its group is one block row and one block column: for grids of moderate size.

    Blocks only go where the other side has blocks of their reduced index. If
    they hold few cells, a reducer makes a rectangle of blocks of the result from
    its rows and columns of blocks, so that copies don't grow with the grid.
    """
    n = s.side
    if (sparse := settled(s)) is None:
        left, right = replicated(s, dims)
    else:
        if (cells := few_cells(s, sparse)) is not None:
            q = min(2, -(-dims[1] // n))
            return by_cells(s, sparse, dims, reducers(s, cells, sparse.inputs[0].array.df.sparkSession.sparkContext.defaultParallelism, q), q)
        l, r, _ = halves(sparse)  # noqa: E741
        to_r, to_l = bound_for(l, r, "t"), bound_for(r, l, "t")
        sent = to_r.select(F.size("cells").alias("c")).unionByName(to_l.select(F.size("cells").alias("c"))).agg(F.sum("c")).first()[0] or 0
        if 8 * sent > REPLICATION_BYTES:
            raise ComprehensionError("full replication would move too much; use gbj_grid")
        left = to_r.select(F.col("t").alias("gi"), F.col("to").alias("gj"), F.col("k").alias("a_k"), F.col("cells").alias("a_cells"), F.col("mask").alias("a_mask"))
        right = to_l.select(F.col("to").alias("hi"), F.col("t").alias("hj"), F.col("k").alias("b_k"), F.col("cells").alias("b_cells"), F.col("mask").alias("b_mask"))

    def run(key: tuple, x: pa.Table, y: pa.Table) -> pa.Table:
        kern, held = _Kernel(s, dims), {}
        at = (key[0].as_py(), key[1].as_py())
        rb = blocks(y["b_cells"], (n * n,), y["b_mask"]) if y.num_rows else None
        at_k = {k: (i, m) for i, (k, m) in enumerate(zip(y["b_k"].to_pylist(), y["b_mask"].to_pylist(), strict=True))}
        ra = blocks(x["a_cells"], (n * n,), x["a_mask"]) if x.num_rows else None
        for i, (k, m) in enumerate(zip(x["a_k"].to_pylist(), x["a_mask"].to_pylist(), strict=True)):
            if k in at_k:
                right = kern.block(1, at[1], k, rb[at_k[k][0]], at_k[k][1])
                kern.add(held, at, k, kern.block(0, at[0], k, ra[i], m), right)
        out = list(kern.finish(held))
        return pa.Table.from_batches([tile_batch(out, 2)])

    return Tiled(left.groupBy("gi", "gj").cogroup(right.groupBy("hi", "hj")).applyInArrow(run, tile_schema(2)), dims, n, partitioned=True)


def grid(s: Shape, dims: tuple[int, ...], p: int, q: int, splits: int = 1) -> Tiled:
    """p * q reducers (times ``splits`` along the reduced index): left blocks go to q of them, right blocks to p.

    Blocks only go to reducers where the other side has blocks of their reduced
    index. They stream through in order of that index; a reducer holds its part
    of the result and one panel. With splits, each a range of the reduced index,
    partial results are merged after. Rows and columns of blocks go to reducers by
    turns, or by ranges where blocks that are there lie so that far fewer travel.
    Blocks of few cells go by ranges of rows to reducers that multiply cells.
    """
    sparse = settled(s)
    if splits == 1 and (cells := few_cells(s, sparse)) is not None:
        return by_cells(s, sparse, dims, reducers(s, cells, sparse.inputs[0].array.df.sparkSession.sparkContext.defaultParallelism), 1)
    left, right, shared = halves(sparse or s)
    n = s.side
    third = F.expr(f"k * {splits}L div {max(1, -(-s.extent[shared] // n))}")
    cell = lambda i, j: ((i * q + j) * splits + third).cast("long")
    grids, finer = [max(1, -(-d // n)) for d in dims], None
    left, right = (x.withColumns({"turn": F.pmod("t", F.lit(m)), **{f"range_{f}": F.expr(f"t * {min(m * f, g)}L div {g}") for f in FINER}}) for x, m, g in ((left, p, grids[0]), (right, q, grids[1])))
    count = p * q * splits
    if sparse is not None and p * q > 1:
        tasks = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        finer = by_ranges(left, right, -(-tasks // splits))
    left, right = (x.select("t", "k", "cells", "mask", F.col("turn" if finer is None else f"range_{finer}").alias("at")) for x in (left, right))
    q = q if finer is None else min(q * finer, grids[1])
    task = F.col("cell") if finer in (None, 1) else F.pmod(F.xxhash64("cell"), F.lit(count))
    if sparse is None:
        to_r, to_l = (x.withColumn("to", F.explode(F.sequence(F.lit(0), F.lit(m - 1)))) for x, m in ((left, q), (right, p)))
    else:
        to_r, to_l = bound_for(left, right, "at"), bound_for(right, left, "at")
    l = to_r.select(cell(F.col("at"), F.col("to")).alias("cell"), "k", F.lit(0).alias("half"), "t", "cells", "mask")  # noqa: E741
    r = to_l.select(cell(F.col("to"), F.col("at")).alias("cell"), "k", F.lit(1).alias("half"), "t", "cells", "mask")
    both = l.unionByName(r)
    both = both.repartitionById(count, task.cast("int")) if hasattr(both, "repartitionById") else both.repartition(count, "cell")
    both = both.sortWithinPartitions("cell", "k", "half")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kern, held, panel, at, k_at = _Kernel(s, dims), {}, [], None, None

        def close() -> Iterator[pa.RecordBatch]:
            if splits > 1:
                for key, (parts, mask) in held.items():
                    yield partial_batch([(key, parts, mask)], 2, len(s.aggs))
            else:
                for row in kern.finish(held):
                    yield tile_batch([row], 2)
            held.clear()

        for b in batches:
            cells = blocks(b.column(4), (n * n,), b.column(5))
            for i in range(b.num_rows):
                c, k, half, t = (b.column(x)[i].as_py() for x in range(4))
                if c != at:
                    yield from close()
                    at, k_at = c, None
                if k != k_at:
                    panel, k_at = [], k
                own = kern.block(half, t, k, cells[i], b.column(5)[i].as_py())
                if half == 0:
                    panel.append((t, (own[0].copy(), None if own[1] is None else own[1].copy())))
                else:
                    for row, a in panel:
                        kern.add(held, (row, t), k, a, own)
                    if splits > 1 and len(held) * len(s.aggs) * 8 * n * n > MAX_COMBINE_BYTES:
                        yield from close()
        yield from close()

    if splits > 1:
        return merge_partials(both.mapInArrow(run, partial_schema(2, len(s.aggs))), s, dims)
    return Tiled(both.mapInArrow(run, tile_schema(2)), dims, n, partitioned=True)


def broadcast(s: Shape, dims: tuple[int, ...]) -> Tiled:
    """The smaller input goes whole to every executor, in rounds by the reduced index if it is large; only partial blocks are shuffled.

    The other input is dealt out by ranges of that index, so that a task's products fall into few blocks.
    """
    size = [x.array.grid[0] * x.array.grid[1] for x in s.inputs]
    if (sparse := settled(s)) is None:
        return reduced(s, dims, broadcast=int(size[1] <= size[0]))
    stored = [8 * (x.array.df.agg(F.sum(F.size("cells"))).first()[0] or 0) for x in sparse.inputs]
    small = int(stored[1] <= stored[0])
    rounds = -(-stored[small] // ROUND_BYTES) or 1
    blocks_of = [x.array.grid[x.axes.index(next(a for a in s.order if a not in key_classes(s)))] for x in sparse.inputs][0]
    parts = []
    for n in range(rounds):
        cut = []
        for k, x in enumerate(sparse.inputs):
            at = F.col(f"t{x.axes.index(next(a for a in s.order if a not in key_classes(s)))}")
            df = x.array.df.where(at.between(n * blocks_of // rounds, (n + 1) * blocks_of // rounds - 1))
            if k != small:
                tasks = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
                df = df.repartitionById(tasks, (at * tasks / blocks_of).cast("int"))
            cut.append(replace(x, array=x.array.with_df(df)))
        part = partials(replace(sparse, inputs=cut), dims, small)
        parts.append(part if rounds == 1 else written_table(part, "partials", **BLOCK_GROUPS))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return merge_partials(out, s, dims)


def coordinate_gbj(left: DataFrame, right: DataFrame, p: int, q: int) -> DataFrame:
    """Sum of products on pairs: left (i0, i1, v) with i1 equal to right's i0; rows hashed to p groups, columns to q."""
    l = left.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(q - 1)))).select((F.pmod(F.xxhash64("i0"), F.lit(p)) * q + F.col("j")).alias("a_cell"), F.col("i0").alias("a_i"), F.col("i1").alias("a_k"), F.col("v").cast("double").alias("a_v"))  # noqa: E741
    r = right.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(p - 1)))).select((F.col("i") * q + F.pmod(F.xxhash64("i1"), F.lit(q))).cast("long").alias("b_cell"), F.col("i1").alias("b_j"), F.col("i0").alias("b_k"), F.col("v").cast("double").alias("b_v"))

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        i, ka, va = (x[c].to_numpy() for c in ("a_i", "a_k", "a_v"))
        j, kb, vb = (y[c].to_numpy() for c in ("b_j", "b_k", "b_v"))
        o = np.argsort(kb, kind="stable")
        j, kb, vb = j[o], kb[o], vb[o]
        lo, hi = np.searchsorted(kb, ka, "left"), np.searchsorted(kb, ka, "right")
        jj, codes = np.unique(j, return_inverse=True)
        order = np.argsort(i, kind="stable")
        rows, first = np.unique(i[order], return_index=True)
        pairs_i, pairs_j, pairs_v = [], [], []
        for row, a, z in zip(rows, first, np.append(first[1:], len(i)), strict=True):
            acc, hit = np.zeros(len(jj)), np.zeros(len(jj), bool)
            for e in order[a:z]:
                at = codes[lo[e] : hi[e]]
                np.add.at(acc, at, va[e] * vb[lo[e] : hi[e]])
                hit[at] = True
            n = int(hit.sum())
            pairs_i.append(np.full(n, row))
            pairs_j.append(jj[hit])
            pairs_v.append(acc[hit])
        cat = lambda z, t: np.concatenate(z).astype(t) if z else np.zeros(0, t)
        return pa.table({"i0": cat(pairs_i, np.int64), "i1": cat(pairs_j, np.int64), "v": cat(pairs_v, np.float64)})

    return l.groupBy("a_cell").cogroup(r.groupBy("b_cell")).applyInArrow(run, "i0 long, i1 long, v double")

