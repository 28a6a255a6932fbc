"""Group-by on blocks whose key is computed: from indices, from values, or from ranges that depend on them.

Each block reduces its own cells by key and sends positions and partial values
to the blocks that the keys fall into; a block of the result merges them as they
stream by. No cell leaves its block before it was reduced there, and no group is
ever held whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from tilecomp.kernels.arrow import gathered, indices, slim, tile_batch, tile_schema, within
from tilecomp.lang.ast import Comp, Const, Expr, Gen, Group, Let, PTuple, PVar, RangeE, TupleE, Var, Where, free_vars, pattern_vars
from tilecomp.lang.exprs import to_numpy
from tilecomp.lang.monoids import MONOIDS
from tilecomp.lang.rules import normalize_group
from tilecomp.plan.tiles import NotTiled, Shape, analyse, joined, rows
from tilecomp.storage.arrays import Tiled, tile_columns

#: Reduced cells that a task holds before it merges them, and cells of one evaluated block.
HELD, CELLS = 1 << 22, 1 << 23


@dataclass
class Scatter:
    """``base``: the joined blocks; ``steps``: what follows cell by cell (ranges, definitions, conditions)."""

    base: Shape
    steps: list[tuple[str, str | None, tuple[Expr, ...]]]
    keys: list[Expr]  # in the order of the head's key
    names: list[str]  # their variables
    value: Expr


def scattered(c: Comp, arrays: dict[str, object], numbers: dict[str, object]) -> Scatter:
    """The comprehension as blocks, steps on their cells, and a key; raises NotTiled if it has another form."""
    at = [k for k, q in enumerate(c.quals) if isinstance(q, Group)]
    if c.total or len(at) != 1 or at[0] != len(c.quals) - 1 or not isinstance(c.head, TupleE) or len(c.head.items) != 2:
        raise NotTiled("its head or its groups")
    group, before = c.quals[-1], c.quals[:-1]
    gens = [q for q in before if isinstance(q, Gen) and isinstance(q.source, str)]
    bound = {v for g in gens for v in pattern_vars(g.pattern)}
    own, steps, late = [], [], set()
    for q in before:
        match q:
            case Gen(_, str()):
                own.append(q)
            case Gen(PVar(n), RangeE(low, high)):
                steps.append(("range", n, (low, high)))
                late.add(n)
            case Let(PVar(n), e):
                steps.append(("let", n, (e,)))
                late.add(n)
            case Where(e) if free_vars(e) & late or not free_vars(e) <= bound | set(numbers):
                steps.append(("if", None, (e,)))
            case Where(_):
                own.append(q)
            case _:
                raise NotTiled("a clause")
    known = bound | late | set(numbers)
    if any(not free_vars(e) <= known for _, _, es in steps for e in es):
        raise NotTiled("a clause that uses what comes after it")
    some = next((v for g in gens for v in pattern_vars(g.pattern)), None)
    if some is None:
        raise NotTiled("no array")
    base = analyse(Comp(TupleE((Var(some), Const(0))), tuple(own), c.builder, c.dims), arrays, numbers)
    if base.side ** len(base.order) > CELLS:
        raise NotTiled("too many cells of joined blocks")
    seen: set[str] = set()
    for x in base.inputs:
        if seen and not seen & set(x.axes):
            raise NotTiled("arrays that share no index")
        seen |= set(x.axes)
    names = pattern_vars(group.pattern)
    if group.expr is None:
        by = {n: Var(n) for n in names}
    elif isinstance(group.pattern, PVar):
        by = {group.pattern.name: group.expr}
    elif isinstance(group.pattern, PTuple) and isinstance(group.expr, TupleE) and len(names) == len(group.expr.items):
        by = dict(zip(names, group.expr.items, strict=True))
    else:
        raise NotTiled("a pattern of the group")
    if any(not free_vars(e) <= known for e in by.values()):
        raise NotTiled("a key of unknown names")
    head = c.head.items[0].items if isinstance(c.head.items[0], TupleE) else (c.head.items[0],)
    order = [e.name for e in head if isinstance(e, Var)]
    if len(order) != len(head) or sorted(order) != sorted(names):
        raise NotTiled("a head that isn't the group's key")
    aggs, value = normalize_group(c.head.items[1], (bound | late) - set(names))
    if any(MONOIDS[m].ufunc is None or m.startswith("bit") for _, m, _ in aggs):
        raise NotTiled("a reduction that is not of numbers")
    base.aggs, base.monoids = aggs, {m: (MONOIDS[m].ufunc, MONOIDS[m].identity) for _, m, _ in aggs}
    return Scatter(base, steps, [by[n] for n in order], order, value)


def _walk(steps: list, env: dict, mask: np.ndarray) -> Iterator[tuple[dict, np.ndarray]]:
    """Cells with their variables, once for each value of the ranges."""
    if not mask.any():
        return
    if not steps:
        yield env, mask
        return
    (kind, name, es), rest = steps[0], steps[1:]
    with np.errstate(all="ignore"):
        got = [np.broadcast_to(np.asarray(to_numpy(e, env)), mask.shape) for e in es]
    if kind == "let":
        yield from _walk(rest, env | {name: got[0]}, mask)
    elif kind == "if":
        yield from _walk(rest, env, mask & got[0])
    else:
        low, high = got
        for d in range(int(max(0, (high - low)[mask].max()))):
            yield from _walk(rest, env | {name: low + d}, mask & (low + d < high))


class _Held:
    """Reduced cells by their position in the result."""

    def __init__(self, ufuncs: tuple):
        self.ufuncs, self.codes, self.parts, self.size = ufuncs, [], [], 0

    def add(self, codes: np.ndarray, parts: list[np.ndarray]) -> None:
        self.codes.append(codes)
        self.parts.append(parts)
        self.size += len(codes)

    def merge(self) -> None:
        if not self.size:
            return
        codes = np.concatenate(self.codes)
        sort = np.argsort(codes, kind="stable")
        codes = codes[sort]
        first = np.flatnonzero(np.append(True, codes[1:] != codes[:-1]))
        parts = [np.asarray(u.reduceat(np.concatenate([p[k] for p in self.parts])[sort], first), float) for k, u in enumerate(self.ufuncs)]
        self.codes, self.parts, self.size = [codes[first]], [parts], len(first)

    def drain(self, tiles: tuple[int, ...], cells: int, names: list[str]) -> Iterator[pa.RecordBatch]:
        """A row for each block of the result, with positions in order, each once."""
        self.merge()
        if self.size:
            codes, parts = self.codes[0], self.parts[0]
            block = codes // cells
            first = np.flatnonzero(np.append(True, block[1:] != block[:-1]))
            offs = pa.array(np.append(first, len(codes)), pa.int32())
            keys = [pa.array(t.astype(np.int64)) for t in np.unravel_index(block[first], tiles)]
            lists = [pa.ListArray.from_arrays(offs, x) for x in (pa.array(codes % cells, pa.int32()), *map(pa.array, parts))]
            yield pa.RecordBatch.from_arrays([*keys, *lists], names)
        self.codes, self.parts, self.size = [], [], 0


def scatter(s: Scatter, dims: tuple[int, ...]) -> Tiled:
    """Keys out of range are dropped; a key that is no whole number is an error."""
    base, n, rank = s.base, s.base.side, len(dims)
    if len(s.keys) != rank:
        raise ValueError(f"a key of {len(s.keys)} for {rank} dimensions")
    keys, order, count = tile_columns(rank), base.order, len(base.aggs)
    tiles, cells = tuple(-(-d // n) for d in dims), n**rank
    ufuncs = tuple(base.monoids[m][0] for _, m, _ in base.aggs)
    units = [float(base.monoids[m][1]) for _, m, _ in base.aggs]
    names = [*keys, "pos", *(f"p{k}" for k in range(count))]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = _Held(ufuncs)
        for b in batches:
            for r in rows(base, b, order):
                full = np.broadcast_to(r.mask, (n,) * len(order))
                for env, mask in _walk(s.steps, r.env, full):
                    with np.errstate(all="ignore"):
                        to = [np.broadcast_to(np.asarray(to_numpy(e, env)), mask.shape)[mask] for e in s.keys]
                        vals = [np.ones(int(mask.sum())) if m == "count" else np.broadcast_to(np.asarray(to_numpy(e, env), float), mask.shape)[mask] for _, m, e in base.aggs]
                    if any(k.dtype.kind == "f" and not (k == np.floor(k)).all() for k in to):
                        raise ValueError("a group key is no whole number")
                    to = [k.astype(np.int64) for k in to]
                    keep = np.ones(len(to[0]), bool)
                    for k, d in zip(to, dims, strict=True):
                        keep &= (k >= 0) & (k < d)
                    block, pos = np.zeros(int(keep.sum()), np.int64), np.zeros(int(keep.sum()), np.int64)
                    for k, t in zip(to, tiles, strict=True):
                        block, pos = block * t + k[keep] // n, pos * n + k[keep] % n
                    held.add(block * cells + pos, [v[keep] for v in vals])
                    if held.size > HELD:
                        held.merge()
                        if held.size > HELD // 2:
                            yield from held.drain(tiles, cells, names)
        yield from held.drain(tiles, cells, names)

    def close(key: tuple[int, ...], got: list[np.ndarray], hit: np.ndarray) -> pa.RecordBatch:
        shape = (n,) * rank
        env = dict(base.numbers) | dict(zip(s.names, indices(key, n), strict=True)) | {a: v.reshape(shape) for (a, _, _), v in zip(base.aggs, got, strict=True)}
        mask = hit.reshape(shape) & within(key, dims, n)
        with np.errstate(all="ignore"):
            v = np.broadcast_to(np.asarray(to_numpy(s.value, env), float), shape)
        return tile_batch([(*key, np.where(mask, v, 0.0), slim(mask, key, dims, n))], rank)

    def paste(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, got, hit = None, [], None
        for b in batches:
            for i in range(b.num_rows):
                key = tuple(b.column(k)[i].as_py() for k in range(rank))
                if key != last:
                    if last is not None:
                        yield close(last, got, hit)
                    last, got, hit = key, [np.full(cells, u) for u in units], np.zeros(cells, bool)
                at = b.column(rank)[i].values.to_numpy()
                hit[at] = True
                for k, u in enumerate(ufuncs):
                    got[k][at] = u(got[k][at], b.column(rank + 1 + k)[i].values.to_numpy())
        if last is not None:
            yield close(last, got, hit)

    schema = ", ".join([*(f"{k} long" for k in keys), "pos array<int>", *(f"p{k} array<double>" for k in range(count))])
    parts = joined(base).mapInArrow(cut, schema)
    return Tiled(parts.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(gathered(paste), tile_schema(rank)), dims, n, partitioned=True)
