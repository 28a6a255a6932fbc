"""Expressions, patterns and qualifiers of array comprehensions."""

from __future__ import annotations

from dataclasses import dataclass


class ComprehensionError(ValueError):
    """Names the clause that can't be compiled."""


@dataclass(frozen=True)
class Expr:
    pass


@dataclass(frozen=True)
class Var(Expr):
    name: str


@dataclass(frozen=True)
class Const(Expr):
    value: object


@dataclass(frozen=True)
class BinOp(Expr):
    op: str
    left: Expr
    right: Expr


@dataclass(frozen=True)
class UnOp(Expr):
    op: str
    arg: Expr


@dataclass(frozen=True)
class Call(Expr):
    name: str
    args: tuple[Expr, ...]


@dataclass(frozen=True)
class If(Expr):
    cond: Expr
    then: Expr
    other: Expr


@dataclass(frozen=True)
class TupleE(Expr):
    items: tuple[Expr, ...]


@dataclass(frozen=True)
class Index(Expr):
    array: str
    at: tuple[Expr, ...]


@dataclass(frozen=True)
class Reduce(Expr):
    """A monoid over an expression on lifted variables."""

    monoid: str
    arg: Expr


@dataclass(frozen=True)
class PVar:
    name: str


@dataclass(frozen=True)
class PTuple:
    items: tuple[object, ...]


@dataclass(frozen=True)
class PWild:
    pass


@dataclass(frozen=True)
class RangeE(Expr):
    low: Expr
    high: Expr  # exclusive


@dataclass(frozen=True)
class Gen:
    pattern: object
    source: object  # array name, RangeE or Comp


@dataclass(frozen=True)
class Let:
    pattern: object
    expr: Expr


@dataclass(frozen=True)
class Where:
    cond: Expr


@dataclass(frozen=True)
class Group:
    pattern: object
    expr: Expr | None = None


@dataclass(frozen=True)
class Comp(Expr):
    head: Expr
    quals: tuple[object, ...]
    builder: str | None = None
    dims: tuple[Expr, ...] = ()
    total: str | None = None  # a monoid, for total reductions


def pattern_vars(p: object) -> list[str]:
    if isinstance(p, PVar):
        return [p.name]
    return [v for x in p.items for v in pattern_vars(x)] if isinstance(p, PTuple) else []


def free_vars(e: object) -> set[str]:
    match e:
        case Var(n):
            return {n}
        case BinOp(_, a, b) | RangeE(a, b):
            return free_vars(a) | free_vars(b)
        case UnOp(_, a) | Reduce(_, a):
            return free_vars(a)
        case Call(_, xs) | TupleE(xs):
            return set().union(*map(free_vars, xs)) if xs else set()
        case Index(_, xs):
            return set().union(*map(free_vars, xs))
        case If(a, b, c):
            return free_vars(a) | free_vars(b) | free_vars(c)
        case Comp(head, quals):
            bound, free = set(), set()
            for q in quals:
                for x in (getattr(q, "source", None), getattr(q, "expr", None), getattr(q, "cond", None)):
                    if isinstance(x, Expr):
                        free |= free_vars(x) - bound
                bound |= set(pattern_vars(getattr(q, "pattern", None)))
            return free | (free_vars(head) - bound)
    return set()


def rebuild(e: Expr, f) -> Expr:
    """``e`` with ``f`` applied to its children."""
    match e:
        case BinOp(o, a, b):
            return BinOp(o, f(a), f(b))
        case UnOp(o, a):
            return UnOp(o, f(a))
        case Reduce(m, a):
            return Reduce(m, f(a))
        case Call(n, xs):
            return Call(n, tuple(map(f, xs)))
        case TupleE(xs):
            return TupleE(tuple(map(f, xs)))
        case Index(n, xs):
            return Index(n, tuple(map(f, xs)))
        case If(a, b, c):
            return If(f(a), f(b), f(c))
        case RangeE(a, b):
            return RangeE(f(a), f(b))
    return e


def substitute(e: Expr, env: dict[str, Expr]) -> Expr:
    if isinstance(e, Var):
        return env.get(e.name, e)
    return rebuild(e, lambda x: substitute(x, env))


def conjuncts(e: Expr) -> list[Expr]:
    return conjuncts(e.left) + conjuncts(e.right) if isinstance(e, BinOp) and e.op == "and" else [e]
