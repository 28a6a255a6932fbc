"""The coordinate plan: joins for equalities, combinable aggregates for group-by. It can run every comprehension."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecomp.lang.ast import BinOp, Comp, ComprehensionError, Expr, Gen, Group, Let, PTuple, PVar, RangeE, TupleE, Where, free_vars, pattern_vars
from tilecomp.lang.exprs import constant, to_column
from tilecomp.lang.monoids import MONOIDS
from tilecomp.lang.rules import normalize_group


class CoordPlanner:
    """``arrays``: DataFrames of pairs (i0.., v) or of relations, by name; ``numbers``: scalars."""

    def __init__(self, spark: SparkSession, arrays: dict[str, DataFrame], numbers: dict[str, object], lists: bool = False):
        self.spark, self.arrays, self.numbers, self.lists = spark, arrays, numbers, lists

    def env(self, names) -> dict[str, Column]:
        return {k: F.lit(v) for k, v in self.numbers.items()} | {n: F.col(f"x_{n}") for n in names}

    def source(self, g: Gen) -> tuple[DataFrame, list[str], Expr | None]:
        """A generator's rows with a column x_<name> per variable, and a cell filter if its range depends on others."""
        if isinstance(g.source, Comp):
            inner = self.run(g.source, raw=True)
            df, cols = inner, inner.columns
        else:
            df = self.arrays[g.source]
            cols = df.columns
        p = g.pattern
        flat: list[tuple[object, str]] = []

        def place(p, cols: list[str]) -> None:
            if isinstance(p, PTuple):
                if len(p.items) == 2 and isinstance(p.items[0], PTuple | PVar) and len(cols) > 2:
                    place(p.items[0], cols[:-1])
                    flat.append((p.items[1], cols[-1]))
                    return
                if len(p.items) != len(cols):
                    raise ComprehensionError(f"pattern of {len(p.items)} on {len(cols)} columns of {g.source}")
                flat.extend(zip(p.items, cols, strict=True))
            else:
                flat.append((p, cols[0]))

        place(p, cols)
        out, names = [], []
        for x, c in flat:
            if isinstance(x, PVar):
                names.append(x.name)
                out.append(F.col(c).alias(f"x_{x.name}"))
            elif isinstance(x, PTuple):
                for y, f in zip(x.items, df.schema[c].dataType.fieldNames(), strict=True):
                    if isinstance(y, PVar):
                        names.append(y.name)
                        out.append(F.col(c).getField(f).alias(f"x_{y.name}"))
        return df.select(*out), names, None

    def extend(self, df: DataFrame | None, bound: list[str], g: Gen, conds: list[Expr]) -> tuple[DataFrame, list[str]]:
        if isinstance(g.source, RangeE):
            name = g.pattern.name
            if df is None or not (free_vars(g.source) - set(self.numbers)):
                low, high = (int(constant(e, self.numbers)) for e in (g.source.low, g.source.high))
                new, names = self.spark.range(low, max(low, high)).select(F.col("id").alias(f"x_{name}")), [name]
            else:
                env = self.env(bound)
                low, high = to_column(g.source.low, env), to_column(g.source.high, env)
                steps = F.when(low < high, F.sequence(low.cast("long"), high.cast("long") - 1)).otherwise(F.array().cast("array<bigint>"))
                return df.withColumn(f"x_{name}", F.explode(steps)), [*bound, name]
        else:
            new, names, _ = self.source(g)
        if df is None:
            return new, [*bound, *names]
        left, right, on = set(bound), set(names), None
        numbers = set(self.numbers)
        for c in list(conds):
            if isinstance(c, BinOp) and c.op == "==":
                a, b = free_vars(c.left) - numbers, free_vars(c.right) - numbers
                if (a and b) and ((a <= left and b <= right) or (a <= right and b <= left)):
                    e = to_column(c.left, self.env([*bound, *names])) == to_column(c.right, self.env([*bound, *names]))
                    on = e if on is None else on & e
                    conds.remove(c)
        out = df.join(new, on) if on is not None else df.crossJoin(new)
        return out, [*bound, *names]

    def run(self, c: Comp, raw: bool = False) -> DataFrame:
        df, bound, lifted = None, [], set()
        quals, head = list(c.quals), c.head
        at = 0
        while at <= len(quals):
            stop = next((k for k in range(at, len(quals)) if isinstance(quals[k], Group)), len(quals))
            part, last = quals[at:stop], stop == len(quals)
            if at:  # after a group: name the reductions of this segment
                group = quals[at - 1]
                exprs = [q.cond if isinstance(q, Where) else q.expr for q in part if isinstance(q, Where | Let)]
                tail = [head] if last else [quals[stop].expr or TupleE(())]
                later = set().union(*(free_vars(q.cond if isinstance(q, Where) else getattr(q, "expr", None) or TupleE(())) for q in quals[stop:]), free_vars(head)) if not last else set()
                aggs, res = normalize_group(TupleE(tuple(exprs + tail)), lifted)
                keys = pattern_vars(group.pattern)
                env = self.env(bound)
                cols = [self.aggregate(m, to_column(e, env)).alias(f"x_{n}") for n, m, e in aggs]
                more = [v for v in bound if v in lifted & later]
                cols += [F.sort_array(F.collect_list(F.col(f"x_{v}"))).alias(f"x_{v}") for v in more]
                df = df.groupBy(*(F.col(f"x_{k}") for k in keys)).agg(*cols) if cols else df.select(*(f"x_{k}" for k in keys)).distinct()
                bound = [*keys, *(n for n, _, _ in aggs), *more]
                items = list(res.items)
                fixed = [(Where(x) if isinstance(q, Where) else Let(q.pattern, x)) for q, x in zip([q for q in part if isinstance(q, Where | Let)], items, strict=False)]
                other = iter(fixed)
                part = [next(other) if isinstance(q, Where | Let) else q for q in part]
                if last:
                    head = items[-1]
                elif quals[stop].expr is not None:
                    quals[stop] = Group(quals[stop].pattern, items[-1])
            conds = [q.cond for q in part if isinstance(q, Where)]
            for q in part:
                if isinstance(q, Gen):
                    df, bound = self.extend(df, bound, q, conds)
                elif isinstance(q, Let):
                    df, bound = self.let(df, bound, q)
                ready = [x for x in conds if free_vars(x) <= set(bound) | set(self.numbers)]
                if df is not None:
                    for x in ready:
                        df = df.where(to_column(x, self.env(bound)))
                        conds.remove(x)
            if conds:
                raise ComprehensionError(f"unbound names in {conds[0]}")
            if last:
                break
            g = quals[stop]
            if g.expr is not None:
                df, bound = self.let(df, bound, Let(g.pattern, g.expr))
            lifted = set(bound) - set(pattern_vars(g.pattern))
            at = stop + 1
        return self.finish(df, bound, head, c, raw)

    def aggregate(self, monoid: str, e: Column) -> Column:
        if monoid.startswith("bit"):
            e = e.cast("long")
        if not self.lists or monoid not in ("sum", "prod", "min", "max", "count"):
            return MONOIDS[monoid].column(e)
        # the costly form: whole lists are shuffled, then folded
        got = F.collect_list(e.cast("double"))
        return {
            "sum": F.aggregate(got, F.lit(0.0), lambda a, x: a + x),
            "prod": F.aggregate(got, F.lit(1.0), lambda a, x: a * x),
            "min": F.array_min(got),
            "max": F.array_max(got),
            "count": F.size(got).cast("long"),
        }[monoid]

    def let(self, df: DataFrame, bound: list[str], q: Let) -> tuple[DataFrame, list[str]]:
        p, value = q.pattern, to_column(q.expr, self.env(bound))
        if isinstance(p, PVar):
            return df.withColumn(f"x_{p.name}", value), [*(b for b in bound if b != p.name), p.name]
        if isinstance(p, PTuple) and isinstance(q.expr, TupleE):
            for x, e in zip(p.items, q.expr.items, strict=True):
                df, bound = self.let(df, bound, Let(x, e))
            return df, bound
        raise ComprehensionError("let takes a name, or a tuple of names for a tuple")

    def finish(self, df: DataFrame, bound: list[str], head: Expr, c: Comp, raw: bool) -> DataFrame:
        env = self.env(bound)
        if c.total:
            v = to_column(head, env)
            if c.total == "mean":
                return df.agg(F.avg(v).alias("v"))
            m = MONOIDS[c.total]
            got = m.column(v.cast("long") if c.total.startswith("bit") else v)
            if m.name != "list":
                got = F.coalesce(got, F.lit(m.identity))
            return df.agg(got.alias("v"))
        if c.builder in ("bag", "set") or (raw and c.builder is None):
            items = head.items if isinstance(head, TupleE) else (head,)
            out = df.select(*(to_column(e, env).alias(f"_{k}") for k, e in enumerate(items)))
            return out.distinct() if c.builder == "set" else out
        if not (isinstance(head, TupleE) and len(head.items) == 2):
            raise ComprehensionError("an array's head is a pair of index and value")
        key = head.items[0].items if isinstance(head.items[0], TupleE) else (head.items[0],)
        return df.select(*(to_column(e, env).cast("long").alias(f"i{k}") for k, e in enumerate(key)), to_column(head.items[1], env).alias("v"))

