"""Arrays of rank three."""

from __future__ import annotations

from tilecomp.plan.choose import comp
from tilecomp.storage.arrays import Tiled

_NAMES = ("i", "j", "k")


def tensor_mode_sum(t: Tiled, axis: int = 2, monoid: str = "sum") -> Tiled:
    keep = [x for n, x in enumerate(_NAMES) if n != axis]
    dims = [d for n, d in enumerate(t.dims) if n != axis]
    key = ", ".join(keep)
    return comp(f"tiled({dims[0]}, {dims[1]})[ (({key}), {monoid}(x)) for ((i, j, k), x) in T group by ({key}) ]", t.df.sparkSession, T=t)


def tensor_contract(t: Tiled, axis: int, v: Tiled) -> Tiled:
    keep = [x for n, x in enumerate(_NAMES) if n != axis]
    dims = [d for n, d in enumerate(t.dims) if n != axis]
    key, gone = ", ".join(keep), _NAMES[axis]
    return comp(f"tiled({dims[0]}, {dims[1]})[ (({key}), sum(x * y)) for ((i, j, k), x) in T for (q, y) in V if q == {gone} group by ({key}) ]", t.df.sparkSession, T=t, V=v)


def tensor_slice(t: Tiled, axis: int, at: int) -> Tiled:
    """The matrix at one index of an axis; only blocks that hold it are read."""
    keep = [x for n, x in enumerate(_NAMES) if n != axis]
    dims = [d for n, d in enumerate(t.dims) if n != axis]
    key = ", ".join(keep)
    near = t.with_df(t.df.where(f"t{axis} = {at // t.side}"))
    return comp(f"tiled({dims[0]}, {dims[1]})[ (({key}), sum(x)) for ((i, j, k), x) in T if {_NAMES[axis]} == {at} group by ({key}) ]", t.df.sparkSession, T=near)
