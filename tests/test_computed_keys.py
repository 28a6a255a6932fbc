"""Groups by computed keys, products with several aggregates or conditions, and reductions in the JVM."""

import numpy as np
import pytest

from tilecomp import linalg as la
from tilecomp.lang.ast import ComprehensionError
from tilecomp.plan import comp, explain, scatter
from tilecomp.storage.arrays import Tiled, from_numpy


def cells(t):
    return {tuple(r[:-1]): r[-1] for r in t.lift().collect()}


@pytest.fixture(scope="module")
def a(spark):
    r = np.random.default_rng(3)
    x, held = r.integers(0, 50, (11, 7)).astype(float), r.random((11, 7)) < 0.7
    pairs = spark.createDataFrame([(int(i), int(j), float(x[i, j])) for i, j in np.argwhere(held)], "i0 long, i1 long, v double")
    return Tiled.build(pairs, x.shape, 4)


KEYED = [
    "tiled(11, 7)[ ((p, q), mean(x)) for ((i, j), x) in A for p in span(i - 1, i + 1) for q in span(j - 1, j + 1) group by (p, q) ]",
    "block(5)[ (b, count(x)) for ((i, j), x) in A let b = int(x / 10) group by b ]",
    "tiled(4, 2)[ ((q, p), sum(x) / max(x)) for ((i, j), x) in A group by (p, q) = (j // 4, i // 3) ]",
    "block(3)[ (b, min(x + i)) for ((i, j), x) in A if x > 5 group by b = (i + j) % 5 ]",
    "block(11)[ (p, sum(x) + p) for ((i, j), x) in A for p in range(0, i) if p % 2 == 0 group by p ]",
    "block(7)[ (b, sum(x * y)) for ((i, j), x) in A for ((ii, jj), y) in A if i == ii if j == jj group by b = (3 * j) % 7 ]",
]


@pytest.mark.parametrize("text", KEYED)
def test_computed_keys_equal_the_coordinate_plan(spark, a, text):
    assert "plan: computed_key" in explain(text, spark=spark, A=a)
    got, want = cells(comp(text, spark, A=a)), cells(comp(text, spark, "coord", A=a))
    assert got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) < 1e-9 for k in got)


def test_held_cells_are_merged():
    held = scatter._Held((np.add,))
    for _ in range(3):
        held.add(np.array([5, 1, 5]), [np.array([1.0, 2.0, 3.0])])
    held.merge()
    assert held.codes[0].tolist() == [1, 5] and held.parts[0][0].tolist() == [6.0, 12.0]


def test_an_empty_array_has_no_groups(spark):
    e = Tiled.build(spark.createDataFrame([], "i0 long, i1 long, v double"), (5, 5), 2)
    assert cells(comp("block(3)[ (b, sum(x)) for ((i, j), x) in A group by b = i // 2 ]", spark, A=e)) == {}


def test_forms_that_have_no_computed_key(spark, a):
    with pytest.raises(ComprehensionError):
        comp("tiled(11, 7)[ ((i, j), x) for ((i, j), x) in A ]", spark, "computed_key", A=a)


@pytest.mark.parametrize("plan", ["join_reduce", "gbj", "gbj_grid", "gbj_3d", "broadcast"])
@pytest.mark.parametrize("value, conds", [("mean(x * y)", ""), ("max(x + y) - min(x) + i", ""), ("sum(x * y)", "if x > 20 if j % 2 == 0 if y < 40"), ("count(x)", "if k < 8 if i > 1")])
def test_products_with_aggregates_and_conditions(spark, a, plan, value, conds):
    text = f"tiled(7, 7)[ ((i, j), {value}) for ((k, i), x) in A for ((kk, j), y) in A if k == kk {conds} group by (i, j) ]"
    assert f"plan: {plan}" in explain(text, plan, spark, A=a)
    got, want = cells(comp(text, spark, plan, A=a)), cells(comp(text, spark, "coord", A=a))
    assert got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) < 1e-9 for k in got)


def test_native_reductions(spark):
    x = np.random.default_rng(5).integers(-9, 9, (7, 10)).astype(float)
    t = from_numpy(spark, x, 4)
    for axis in (0, 1):
        for monoid, f in (("sum", np.sum), ("min", np.min), ("max", np.max)):
            out = la.reduce_native(t, axis, monoid)
            plans = [x._jdf.queryExecution().executedPlan().toString() for x in (out.df, t.df)]
            assert plans[0].count("InArrow") == plans[1].count("InArrow") and "EvalPython" not in plans[0]
            got = cells(out)
            assert np.allclose([got[(k,)] for k in range(x.shape[1 - axis])], f(x, axis=axis))
