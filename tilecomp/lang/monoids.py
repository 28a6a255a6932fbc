"""Monoids: identity, Spark aggregate, numpy combination, and Python fold."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Monoid:
    """``ufunc`` merges tiles cell by cell and has ``reduce``; None where cells are not numbers."""

    name: str
    identity: object
    column: Callable[[Column], Column]
    fold: Callable[[object, object], object]
    ufunc: np.ufunc | None = None
    lift: Callable[[object], object] = lambda x: x


def _double(c: Column) -> Column:
    return c.cast("double")


MONOIDS: dict[str, Monoid] = {
    m.name: m
    for m in (
        Monoid("sum", 0, F.sum, lambda a, b: a + b, np.add),
        Monoid("prod", 1, lambda c: F.product(_double(c)), lambda a, b: a * b, np.multiply),
        Monoid("min", math.inf, F.min, min, np.minimum),
        Monoid("max", -math.inf, F.max, max, np.maximum),
        Monoid("all", True, F.bool_and, lambda a, b: bool(a and b), np.logical_and),
        Monoid("any", False, F.bool_or, lambda a, b: bool(a or b), np.logical_or),
        Monoid("count", 0, lambda c: F.count(c), lambda a, b: a + b, np.add, lambda _: 1),
        Monoid("bitand", -1, F.bit_and, lambda a, b: a & b, np.bitwise_and),
        Monoid("bitor", 0, F.bit_or, lambda a, b: a | b, np.bitwise_or),
        Monoid("bitxor", 0, F.bit_xor, lambda a, b: a ^ b, np.bitwise_xor),
        Monoid("list", (), lambda c: F.sort_array(F.collect_list(c)), lambda a, b: [*a, *b], None, lambda x: [x]),
    )
}
#: Names that stand for a monoid or for a finished product of monoids.
ALIASES = {"len": "count"}


def register_monoid(m: Monoid) -> None:
    MONOIDS[m.name] = m


def is_reducer(name: str) -> bool:
    return name in MONOIDS or name in ALIASES or name == "mean"
