"""The language: parsing, normal forms, and every plan against the reference interpreter."""

import numpy as np
import pytest

from tilecomp.lang import interp, rules
from tilecomp.lang.ast import BinOp, Comp, ComprehensionError, Const, Gen, RangeE, Var
from tilecomp.lang.exprs import to_column, to_numpy, to_value
from tilecomp.lang.monoids import MONOIDS
from tilecomp.lang.parser import parse
from tilecomp.measures import count_exchanges, max_abs_diff, plan_text, replication
from tilecomp.plan import Session, comp, explain
from tilecomp.plan.tiles import targets
from tilecomp.storage import Coord, LocalDense, LocalVector, PackedTiled, SparseTiled, Tiled, choose_storage, convert, register_storage, retile
from tilecomp.storage.arrays import from_numpy

A = [((0, 0), 1.0), ((0, 2), 2.0), ((1, 1), -3.0), ((3, 0), 4.0), ((3, 4), 5.0), ((4, 4), 6.0)]
B = [((0, 1), 2.0), ((1, 0), 1.0), ((2, 2), 7.0), ((4, 0), -1.0), ((4, 2), 3.0)]
V = [(0, 2.0), (2, 5.0), (3, -1.0), (4, 1.5)]
ENV = {"A": A, "B": B, "V": V, "n": 5, "m": 3}


def arrays(spark, kind):
    frame = lambda x, r: spark.createDataFrame([(*(k if r > 1 else (k,)), v) for k, v in x], ", ".join([*(f"i{k} long" for k in range(r)), "v double"]))
    make = (lambda x, d: Tiled.build(frame(x, len(d)), d, 2)) if kind == "tiled" else (lambda x, d: Coord(frame(x, len(d)), d))
    return {"A": make(A, (5, 5)), "B": make(B, (5, 3)), "V": make(V, (5,)), "n": 5, "m": 3}


QUERIES = [
    "tiled(n, n)[ ((i, j), x * 2 + i) for ((i, j), x) in A ]",
    "tiled(n, n)[ ((j, i), x) for ((i, j), x) in A if x > 1 ]",
    "tiled(n, n)[ ((i, j), x + y) for ((i, j), x) in A for ((ii, jj), y) in A if ii == i if jj == j ]",
    "tiled(n, n)[ ((i, j), x + A[i, j]) for ((i, j), x) in A ]",
    "tiled(n, m)[ ((i, j), sum(x * y)) for ((i, k), x) in A for ((h, j), y) in B if h == k group by (i, j) ]",
    "tiled(n, m)[ ((i, j), max(x - y)) for ((i, k), x) in A for ((h, j), y) in B if h == k group by (i, j) ]",
    "block(n)[ (i, sum(x)) for ((i, j), x) in A group by i ]",
    "block(n)[ (j, mean(x) + count(x)) for ((i, j), x) in A group by j ]",
    "block(n)[ (i, x) for ((i, j), x) in A if i == j ]",
    "block(n)[ (i, sum(x * y)) for ((i, j), x) in A for (k, y) in V if k == j group by i ]",
    "tiled(n, n)[ ((i, j), x * y) for ((i, j), x) in A for (k, y) in V if k == j ]",
    "tiled(n, n)[ (((i + 1) % n, j), x) for ((i, j), x) in A ]",
    "tiled(n, n)[ ((n - 1 - i, (j + 2) % n), x) for ((i, j), x) in A if x != 4 ]",
    "tiled(n, n)[ ((i, j), sum(x) + 1) for ((i, j), x) in A group by (i, j) ]",
    "tiled(n, n)[ ((i // 2, j), sum(x)) for ((i, j), x) in A group by (i, j) ]",
    "block(n)[ (p, sum(x)) for ((i, j), x) in A group by p = i // 2 ]",
    "block(n)[ (i, v) for (i, v) in block(n)[ (i, x * x) for (i, x) in V if x > 0 ] ]",
    "tiled(n, n)[ ((i, j), if_) for ((i, j), x) in A let if_ = x if x > 0 else 0 - x ]",
]


def as_dict(pairs):
    return {(k if isinstance(k, tuple) else (k,)): v for k, v in pairs}


@pytest.mark.parametrize("text", QUERIES)
@pytest.mark.parametrize("plan,kind", [("auto", "tiled"), ("coord", "coord")])
def test_plans_mean_what_the_interpreter_says(spark, text, plan, kind):
    if "i // 2, j" in text:
        pytest.skip("a key that is not unique is refused when it is built")
    want = as_dict(interp.run(parse(text), ENV))
    got = {tuple(r[:-1]): r[-1] for r in comp(text, spark, plan, side=2, **arrays(spark, kind)).lift().collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in got)


@pytest.mark.parametrize("text", ["sum[ x for ((i, j), x) in A ]", "max[ x * i for ((i, j), x) in A ]", "all[ x > 0 for (i, x) in V ]", "any[ x > 5 for (i, x) in V ]", "count[ x for (i, x) in V if x > 1 ]", "mean[ x for (i, x) in V ]"])
def test_total_reductions(spark, text):
    assert comp(text, spark, **arrays(spark, "coord")).first()[0] == interp.run(parse(text), ENV)


def test_total_reduction_of_nothing_is_the_identity(spark):
    for name in ("sum", "prod", "min", "max", "all", "any", "count"):
        value = "x" if name not in ("all", "any") else "x > 0"
        assert comp(f"{name}[ {value} for (i, x) in V if x > 99 ]", spark, **arrays(spark, "coord")).first()[0] == MONOIDS[name].identity


def test_other_builders(spark):
    env = arrays(spark, "coord")
    assert sorted(map(tuple, comp("set[ (i) for ((i, j), x) in A ]", spark, **env).collect())) == [(0,), (1,), (3,), (4,)]
    assert comp("matrix(n, m)[ ((i, j), y) for ((i, j), y) in B ]", spark, **env).lift()[1] == ((0, 1), 2.0)
    assert comp("vector(n)[ (i, x) for (i, x) in V ]", spark, **env).data.tolist() == [2.0, 0, 5.0, -1.0, 1.5]
    assert sorted(map(tuple, comp("bag[ (i, j) for i in range(0, 3) for j in span(i, 2) ]", spark).collect())) == [(i, j) for i in range(3) for j in range(i, 3)]


def test_relations_join_and_count(spark):
    people, depts = spark.createDataFrame([("a", 1), ("b", 1), ("c", 2), ("d", 9)], "name string, d int"), spark.createDataFrame([(1, "x"), (2, "y")], "id int, title string")
    out = comp("bag[ (t, count(p)) for (p, d) in P for (k, t) in D if d == k group by t ]", spark, P=people, D=depts)
    assert dict(map(tuple, out.collect())) == {"x": 2, "y": 1}
    assert "Cartesian" not in plan_text(out) and "NestedLoop" not in plan_text(out)


def test_nested_groups_lift_twice(spark):
    out = comp("bag[ (c, list(i)) for ((i, j), x) in A group by i let c = count(x) group by c ]", spark, A=arrays(spark, "coord")["A"])
    assert {r[0]: r[1] for r in out.collect()} == {1: [1, 4], 2: [0, 3]}


def test_index_access_equals_equalities():
    a = rules.normalize(parse("tiled(n, n)[ ((i, j), x + B[i, j]) for ((i, j), x) in A ]"))
    b = rules.normalize(parse("tiled(n, n)[ ((i, j), x + y) for ((i, j), x) in A for ((p, q), y) in B if p == i if q == j ]"))
    strip = lambda c: [type(q).__name__ for q in c.quals]
    assert strip(a) == strip(b)


def test_sortedness_fuses_to_one_range():
    c = rules.normalize(parse("all[ V[i] <= V[j] for i in range(0, 7) for j in range(0, 7) if j == i + 1 ]"))
    ranges = [q for q in c.quals if isinstance(q, Gen) and isinstance(q.source, RangeE)]
    assert ranges == [Gen(ranges[0].pattern, RangeE(Const(0), Const(6)))]
    for v, ok in ([1, 2, 3, 4, 5, 6, 7], True), ([1, 2, 3, 4, 3, 6, 7], False):
        assert interp.run(c, {"V": list(enumerate(v))}) is ok


def test_bad_input_is_named():
    for text in ("tiled(2)[ x for x in A for x in B ]", "tiled(2)[ (i, x) while i ]", "tiled(2)[ (i, x) for ((i, x) in A ]"):
        with pytest.raises(ComprehensionError):
            rules.normalize(parse(text))
    with pytest.raises(ComprehensionError):
        to_value(Var("nope"), {})


def test_parser_precedence():
    c = parse("bag[ a + b * c ** 2 == d and not e ]")
    assert isinstance(c, Comp) and c.head.op == "and" and c.head.left.op == "==" and c.head.left.left == BinOp("+", Var("a"), BinOp("*", Var("b"), BinOp("**", Var("c"), Const(2))))


@pytest.mark.parametrize("text", ["a + b * 2", "a // b", "a % b", "0 - a", "abs(a)", "least(a, b)", "greatest(a, b)", "sqrt(a * a)", "a if a > b else b", "sign(a)", "floor(a / b)", "int(a) - 1"])
def test_three_meanings_agree(spark, text):
    e = parse(f"bag[ {text} ]").head
    pairs = [(-7, 3), (7, 3), (0, 5), (-1, 4), (8, 2)]
    want = [to_value(e, {"a": a, "b": b}) for a, b in pairs]
    x = np.array(pairs)
    assert np.allclose(np.broadcast_to(to_numpy(e, {"a": x[:, 0], "b": x[:, 1]}), 5).astype(float), want)
    df = spark.createDataFrame([(k, *p) for k, p in enumerate(pairs)], "k int, a long, b long")
    got = [r[0] for r in df.orderBy("k").select(to_column(e, {"a": df.a, "b": df.b}).cast("double")).collect()]
    assert np.allclose(got, want)


@pytest.mark.parametrize("side", [1, 2, 5])
def test_targets(side):
    n = 3 * side
    assert targets(lambda i: i, 1, side, n) == [1]
    assert set(targets(lambda i: i + 1, 0, side, n)) == ({0, 1} if side > 1 else {1})
    assert set(targets(lambda i: (i + 1) % n, 2, side, n)) == ({2, 0} if side > 1 else {0})
    assert targets(lambda i: (i + 1) % (2 * side + 1), 2, side, 2 * side + 1) == [0]


def test_plans_shuffle_as_little_as_promised(spark):
    a = from_numpy(spark, np.arange(35.0).reshape(5, 7), 2)
    assert count_exchanges(comp("tiled(5, 7)[ ((i, j), x + 1) for ((i, j), x) in A ]", spark, A=a).df) == 0
    assert count_exchanges(comp("tiled(7, 5)[ ((j, i), x) for ((i, j), x) in A ]", spark, A=a).df) == 0
    assert count_exchanges(comp("tiled(5, 7)[ ((i, j), sum(x)) for ((i, j), x) in A group by (i, j) ]", spark, A=a).df) == 0
    assert count_exchanges(comp("tiled(5, 7)[ (((i + 1) % 5, j), x) for ((i, j), x) in A ]", spark, A=a).df) == 1
    assert replication(a, from_numpy(spark, np.ones((7, 3)), 2)) == (2, 3)


def test_explain_names_plan_and_costs(spark):
    env = arrays(spark, "tiled")
    text = explain(QUERIES[4], spark=spark, **env)
    assert "plan: " in text and "cost gbj_grid" in text and "a product" in text
    assert "plan: routing" in explain(QUERIES[11], spark=spark, **env)
    with pytest.raises(ComprehensionError):
        comp(QUERIES[0], spark, "gbj", **env)


def test_storages_round_trip(spark):
    env = arrays(spark, "tiled")
    want = as_dict(A)
    got = lambda x: {tuple(r[:-1]): r[-1] for r in x.lift().collect()}
    t = env["A"]
    assert got(t) == got(convert(t, "coord")) == got(PackedTiled.pack(t)) == got(convert(convert(t, "packed"), "tiled")) == want
    assert got(retile(t, 3)) == got(retile(retile(t, 3), 2)) == want
    sparse = SparseTiled.build(t.lift(), t.dims, 2)
    assert got(sparse) == got(sparse.dense()) == got(convert(sparse, "tiled", 3)) == want
    assert got(Tiled.build(spark.createDataFrame([(9, 9, 1.0), (-1, 0, 1.0), (0, 0, 2.0)], "i0 long, i1 long, v double"), (2, 2), 2)) == {(0, 0): 2.0}
    x = np.arange(6.0)
    assert LocalDense.build(2, 3, LocalDense(2, 3, x).lift()).data.tolist() == x.tolist()
    assert LocalVector.build(6, LocalVector(x).lift()).data.tolist() == x.tolist()
    assert max_abs_diff(t, convert(t, "coord")) == 0
    assert choose_storage(10, 1, 2) == "tiled" and choose_storage(1, 9, 100) == "coord"


def test_padding_is_never_seen(spark):
    t = from_numpy(spark, np.ones((3, 3)), 2)
    poisoned = Tiled(t.df.selectExpr("t0", "t1", "transform(cells, (x, k) -> if(t0 * 2 + k div 2 < 3 and t1 * 2 + k % 2 < 3, x, double('nan'))) cells", "mask"), t.dims, 2, True)
    for text in ("block(3)[ (i, sum(x)) for ((i, j), x) in A group by i ]", "block(3)[ (i, min(x)) for ((i, j), x) in A group by i ]"):
        assert {r[-1] for r in comp(text, spark, A=poisoned).lift().collect()} == ({3.0} if "sum" in text else {1.0})
    p = "tiled(3, 3)[ ((i, j), sum(x * y)) for ((i, k), x) in A for ((h, j), y) in A if h == k group by (i, j) ]"
    for plan in ("join_reduce", "gbj", "gbj_grid", "gbj_3d", "broadcast"):
        assert {r[-1] for r in comp(p, spark, plan, A=poisoned).lift().collect()} == {3.0}


def test_user_storage_and_session(spark):
    class Diagonal:
        dims = (3, 3)

    register_storage("diagonal", lambda _: spark.createDataFrame([(k, k, 1.0) for k in range(3)], "i0 long, i1 long, v double"), None, lambda x: isinstance(x, Diagonal))
    s = Session(spark, 2)
    s.put("D", Diagonal())
    s.put("M", from_numpy(spark, np.ones((3, 3)), 2))
    s.assign("M", "tiled(3, 3)[ ((i, j), x + y) for ((i, j), x) in M for ((p, q), y) in D if p == i if q == j ]")
    s.assign("M", "[ ((i, j), x * 2) for ((i, j), x) in M ]")
    assert {tuple(r) for r in s.arrays["M"].lift().collect()} == {(k, k, 4.0) for k in range(3)}
    s.create_view("m_view", "M")
    assert spark.sql("select sum(v) from m_view").first()[0] == 12.0
