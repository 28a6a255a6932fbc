"""Products of matrices and vectors under any plan and semiring."""

from __future__ import annotations

from tilecomp.plan import gbj as products
from tilecomp.plan.choose import comp
from tilecomp.storage.arrays import Coord, Tiled


def matmul(a: Tiled, b: Tiled, plan: str = "auto", transpose_a: bool = False, transpose_b: bool = False) -> Tiled:
    """The product; a transposed operand is read by its other index, never moved."""
    return semiring_matmul(a, b, "sum", "x * y", plan, transpose_a, transpose_b)


def semiring_matmul(a: Tiled, b: Tiled, monoid: str, h: str, plan: str = "auto", transpose_a: bool = False, transpose_b: bool = False) -> Tiled:
    left, n = ("(k, i)", a.dims[1]) if transpose_a else ("(i, k)", a.dims[0])
    right, m = ("(j, kk)", b.dims[0]) if transpose_b else ("(kk, j)", b.dims[1])
    if plan == "gbj_coord":
        pairs_a, pairs_b = a.lift(), b.lift()
        if transpose_a:
            pairs_a = pairs_a.selectExpr("i1 as i0", "i0 as i1", "v")
        if transpose_b:
            pairs_b = pairs_b.selectExpr("i1 as i0", "i0 as i1", "v")
        return Tiled.build(products.coordinate_gbj(pairs_a, pairs_b, 2, 4), (n, m), a.side)
    text = f"tiled({n}, {m})[ ((i, j), {monoid}({h})) for ({left}, x) in A for ({right}, y) in B if k == kk group by (i, j) ]"
    return comp(text, a.df.sparkSession, plan, A=a, B=b)


def matmul_pairs(a: Coord, b: Coord, plan: str = "coord") -> Coord:
    text = f"coord({a.dims[0]}, {b.dims[1]})[ ((i, j), sum(x * y)) for ((i, k), x) in A for ((kk, j), y) in B if k == kk group by (i, j) ]"
    return comp(text, a.df.sparkSession, plan, A=a, B=b)


def matvec(a: Tiled, v: Tiled) -> Tiled:
    return comp(f"block({a.dims[0]})[ (i, sum(x * y)) for ((i, k), x) in A for (kk, y) in V if k == kk group by i ]", a.df.sparkSession, A=a, V=v)


def vecmat(v: Tiled, a: Tiled) -> Tiled:
    return comp(f"block({a.dims[1]})[ (j, sum(x * y)) for ((k, j), x) in A for (kk, y) in V if k == kk group by j ]", a.df.sparkSession, A=a, V=v)
