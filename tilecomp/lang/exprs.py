"""Three meanings of an expression: a Column, numpy arrays, and a Python value."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from tilecomp.lang.ast import BinOp, Call, ComprehensionError, Const, Expr, If, TupleE, UnOp, Var

#: name -> (column, numpy, python). Integer division and modulo floor, also below zero.
FUNCTIONS: dict[str, tuple[Callable, Callable, Callable]] = {
    "abs": (F.abs, np.abs, abs),
    "sqrt": (F.sqrt, np.sqrt, math.sqrt),
    "exp": (F.exp, np.exp, math.exp),
    "log": (F.log, np.log, math.log),
    "sin": (F.sin, np.sin, math.sin),
    "cos": (F.cos, np.cos, math.cos),
    "floor": (F.floor, np.floor, math.floor),
    "ceil": (F.ceil, np.ceil, math.ceil),
    "sign": (F.signum, np.sign, lambda x: (x > 0) - (x < 0)),
    "least": (lambda *a: F.least(*a), lambda *a: reduce(np.minimum, a), min),
    "greatest": (lambda *a: F.greatest(*a), lambda *a: reduce(np.maximum, a), max),
    "float": (lambda c: c.cast("double"), lambda x: np.asarray(x, float), float),
    "int": (lambda c: c.cast("long"), lambda x: np.asarray(x).astype(np.int64), int),
    "length": (F.length, None, len),
    "lower": (F.lower, None, str.lower),
}
_COLUMN = {
    "+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": lambda a, b: a / b,
    "//": lambda a, b: F.floor(a / b), "%": F.pmod, "**": F.pow,
    "==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b,
    "and": lambda a, b: a & b, "or": lambda a, b: a | b,
}
_NUMPY = {
    "+": np.add, "-": np.subtract, "*": np.multiply, "/": np.true_divide, "//": np.floor_divide, "%": np.mod, "**": np.power,
    "==": np.equal, "!=": np.not_equal, "<": np.less, "<=": np.less_equal, ">": np.greater, ">=": np.greater_equal, "and": np.logical_and, "or": np.logical_or,
}
_PYTHON = {
    "+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": lambda a, b: a / b, "//": lambda a, b: a // b, "%": lambda a, b: a % b, "**": lambda a, b: a**b,
    "==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b,
    "and": lambda a, b: a and b, "or": lambda a, b: a or b,
}


def register_function(name: str, column: Callable, vector: Callable, scalar: Callable) -> None:
    FUNCTIONS[name] = (column, vector, scalar)


def _walk(e: Expr, env, const, ops, pick: int, neg, inv, cond, pair):
    go = lambda x: _walk(x, env, const, ops, pick, neg, inv, cond, pair)
    match e:
        case Var(n):
            if n not in env:
                raise ComprehensionError(f"unbound name {n!r}")
            return env[n]
        case Const(v):
            return const(v)
        case BinOp(o, a, b):
            return ops[o](go(a), go(b))
        case UnOp("-", a):
            return neg(go(a))
        case UnOp(_, a):
            return inv(go(a))
        case If(c, a, b):
            return cond(go(c), go(a), go(b))
        case TupleE(xs):
            return pair([go(x) for x in xs])
        case Call(n, xs):
            if n not in FUNCTIONS or FUNCTIONS[n][pick] is None:
                raise ComprehensionError(f"unknown function {n!r}")
            return FUNCTIONS[n][pick](*map(go, xs))
    raise ComprehensionError(f"not an expression here: {e}")


def to_column(e: Expr, env: dict[str, Column]) -> Column:
    pair = lambda xs: F.struct(*(x.alias(f"_{k}") for k, x in enumerate(xs)))
    return _walk(e, env, F.lit, _COLUMN, 0, lambda a: -a, lambda a: ~a, lambda c, a, b: F.when(c, a).otherwise(b), pair)


def to_numpy(e: Expr, env: dict[str, np.ndarray]):
    return _walk(e, env, lambda v: v, _NUMPY, 1, np.negative, np.logical_not, np.where, tuple)


def to_value(e: Expr, env: dict[str, object]):
    return _walk(e, env, lambda v: v, _PYTHON, 2, lambda a: -a, lambda a: not a, lambda c, a, b: a if c else b, tuple)


def constant(e: Expr, env: dict[str, object] | None = None):
    """The value of an expression over driver-side numbers only."""
    return to_value(e, env or {})
