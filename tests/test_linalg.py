"""Array operations against numpy, on shapes that blocks don't divide and arrays with absent cells."""

import numpy as np
import pytest

from tilecomp import linalg as la
from tilecomp.storage import BlockVector, Tiled
from tilecomp.storage.arrays import from_numpy


def pairs(spark, x, mask):
    return spark.createDataFrame([(*map(int, at), float(x[tuple(at)])) for at in np.argwhere(mask)], ", ".join([*(f"i{k} long" for k in range(x.ndim)), "v double"]))


def cells(t):
    return {tuple(r[:-1]): r[-1] for r in t.lift().collect()}


@pytest.fixture(scope="module")
def ab(spark):
    r = np.random.default_rng(0)
    a, b = (r.integers(-5, 6, (13, 8)).astype(float) for _ in range(2))
    ma, mb = r.random(a.shape) < 0.6, r.random(b.shape) < 0.5
    return a, ma, Tiled.build(pairs(spark, a, ma), a.shape, 4), b, mb, Tiled.build(pairs(spark, b, mb), b.shape, 4)


def expect(x, mask):
    return {tuple(map(int, at)): x[tuple(at)] for at in np.argwhere(mask)}


def close(got, want):
    assert got.keys() == want.keys()
    assert all(abs(got[k] - want[k]) < 1e-9 for k in got)


def test_cellwise(ab):
    a, ma, ta, b, mb, tb = ab
    close(cells(la.add(ta, tb)), expect(np.where(ma, a, 0) + np.where(mb, b, 0), ma | mb))
    close(cells(la.subtract(ta, tb)), expect(np.where(ma, a, 0) - np.where(mb, b, 0), ma | mb))
    close(cells(la.hadamard(ta, tb)), expect(a * b, ma & mb))
    close(cells(la.map_cells(ta, "x * x + c", c=2)), expect(a * a + 2, ma))
    close(cells(la.filter_cells(ta, "x > 1 and i < 9")), expect(a, ma & (a > 1) & (np.arange(13)[:, None] < 9)))
    close(cells(la.densify(ta, 7.0)), expect(np.where(ma, a, 7.0), np.ones_like(ma)))


@pytest.mark.parametrize("kernel", ["native", "numpy"])
def test_complete_arrays_under_both_kernels(spark, kernel):
    a, b = np.arange(30.0).reshape(5, 6), np.ones((5, 6))
    ta, tb = from_numpy(spark, a, 4), from_numpy(spark, b, 4)
    close(cells(la.add(ta, tb, kernel)), expect(a + b, a > -1))
    close(cells(la.hadamard(ta, tb, kernel)), expect(a * b, a > -1))
    close(cells(la.map_cells(ta, "x * 2 + 1", kernel)), expect(a * 2 + 1, a > -1))
    close(cells(la.divide(ta, la.map_cells(tb, "x + 1"))), expect(a / 2, a > -1))


@pytest.mark.parametrize("monoid,f", [("sum", np.sum), ("max", np.max), ("min", np.min), ("count", len), ("mean", np.mean)])
def test_reductions_see_present_cells_only(ab, monoid, f):
    a, ma, ta, *_ = ab
    close(cells(la.row_reduce(ta, monoid)), {(i,): float(f(a[i][ma[i]])) for i in range(13) if ma[i].any()})
    close(cells(la.col_reduce(ta, monoid)), {(j,): float(f(a[:, j][ma[:, j]])) for j in range(8) if ma[:, j].any()})


def test_totals(ab):
    a, ma, ta, *_ = ab
    assert la.total(ta).first()[0] == a[ma].sum()
    assert la.total(ta, "max").first()[0] == a[ma].max()
    assert la.total(ta, "count").first()[0] == ma.sum()
    assert la.total(ta, "all", "x > -6").first()[0] is True and la.total(ta, "any", "x > 5").first()[0] is False
    assert abs(la.frobenius(ta).first()[0] - np.sqrt((a[ma] ** 2).sum())) < 1e-9
    assert la.trace(ta).first()[0] == sum(a[i, i] for i in range(8) if ma[i, i])
    empty = ta.with_df(ta.df.limit(0))
    assert [la.total(empty, m).first()[0] for m in ("sum", "prod", "min", "max", "count")] == [0, 1, np.inf, -np.inf, 0]
    assert [la.total(empty, m, "x > 0").first()[0] for m in ("all", "any")] == [True, False]


def test_reindexing(ab):
    a, ma, ta, b, mb, tb = ab
    close(cells(la.transpose(ta)), expect(a.T, ma.T))
    for k in (1, 5, -2):
        close(cells(la.rotate(ta, k)), expect(np.roll(a, k, 0), np.roll(ma, k, 0)))
        close(cells(la.rotate(ta, k, 1)), expect(np.roll(a, k, 1), np.roll(ma, k, 1)))
    close(cells(la.shift(ta, 2)), {(i + 2, j): v for (i, j), v in expect(a, ma).items() if i + 2 < 13})
    close(cells(la.shift(ta, -3, 1)), {(i, j - 3): v for (i, j), v in expect(a, ma).items() if j >= 3})
    close(cells(la.reverse(ta)), expect(a[::-1], ma[::-1]))
    close(cells(la.slice_(ta, 3, 11, 2, 7)), expect(a[3:11, 2:7], ma[3:11, 2:7]))
    close(cells(la.slice_(ta, 4, 12, 0, 8)), expect(a[4:12], ma[4:12]))
    close(cells(la.concat(ta, tb, 0)), expect(np.vstack([a, b]), np.vstack([ma, mb])))
    close(cells(la.concat(ta, tb, 1)), expect(np.hstack([a, b]), np.hstack([ma, mb])))
    close(cells(la.diag(ta)), {(i,): a[i, i] for i in range(8) if ma[i, i]})


def test_two_writes_to_one_cell_are_refused(ab, spark):
    from tilecomp.plan import comp

    with pytest.raises(Exception, match="two cells have one index"):
        comp("tiled(13, 8)[ ((i // 2, j), x) for ((i, j), x) in A ]", spark, A=ab[2]).df.collect()


@pytest.mark.parametrize("plan", ["coord", "group_list", "join_reduce", "gbj", "gbj_grid", "gbj_3d", "broadcast", "gbj_coord"])
def test_products_with_transposed_operands(ab, plan):
    a, ma, ta, b, mb, tb = ab
    x, y = np.where(ma, a, 0), np.where(mb, b, 0)
    close(cells(la.matmul(ta, tb, plan, transpose_b=True)), expect(x @ y.T, (ma.astype(int) @ mb.T.astype(int)) > 0))
    close(cells(la.matmul(ta, ta, plan, transpose_a=True)), expect(x.T @ x, (ma.T.astype(int) @ ma.astype(int)) > 0))


def test_vectors(spark, ab):
    a, ma, ta, *_ = ab
    u, v = np.arange(13.0), np.arange(8.0) + 1
    tu, tv = from_numpy(spark, u, 4), from_numpy(spark, v, 4)
    x = np.where(ma, a, 0)
    close(cells(la.matvec(ta, tv)), {(i,): x[i] @ v for i in range(13) if ma[i].any()})
    close(cells(la.vecmat(tu, ta)), {(j,): u @ x[:, j] for j in range(8) if ma[:, j].any()})
    assert la.dot(tu, tu).first()[0] == u @ u
    close(cells(la.outer(tu, tv)), expect(np.outer(u, v), np.ones((13, 8), bool)))
    assert la.is_sorted(tu).first().ok is True
    assert la.is_sorted(from_numpy(spark, np.array([1.0, 2, 3, 4, 3.5]), 2)).first().ok is False
    assert la.is_sorted(from_numpy(spark, np.array([1.0]), 2)).first().ok is True
    assert la.is_sorted(BlockVector.build(pairs(spark, u, u > 99), 13, 4)).first().ok is True


def test_smoothing(spark, ab):
    x = np.arange(9.0).reshape(3, 3)
    t = from_numpy(spark, x, 2)
    got = cells(la.smooth(t))
    assert got[0, 0] == np.mean(x[:2, :2]) and got[0, 1] == np.mean(x[:2, :]) and got[1, 1] == np.mean(x)
    assert abs(cells(la.smooth(t, boundary="zero9"))[0, 0] - x[:2, :2].sum() / 9) < 1e-12
    a, ma, ta, *_ = ab
    want = {}
    for i in range(13):
        for j in range(8):
            at = np.s_[max(i - 2, 0) : i + 3, max(j - 2, 0) : j + 3]
            if ma[at].any():
                want[i, j] = a[at][ma[at]].mean()
    close(cells(la.smooth(ta, 2)), want)


def test_tensors(spark):
    r = np.random.default_rng(2)
    x = r.integers(0, 9, (5, 4, 7)).astype(float)
    mask = r.random(x.shape) < 0.7
    t, v = Tiled.build(pairs(spark, x, mask), x.shape, 3), np.arange(7.0)
    z = np.where(mask, x, 0)
    close(cells(la.tensor_mode_sum(t)), expect(z.sum(2), mask.any(2)))
    close(cells(la.tensor_mode_sum(t, 0)), expect(z.sum(0), mask.any(0)))
    close(cells(la.tensor_contract(t, 2, from_numpy(spark, v, 3))), expect(z @ v, mask.any(2)))
    close(cells(la.tensor_slice(t, 1, 2)), expect(x[:, 2], mask[:, 2]))


def test_lu_and_inverse(spark):
    r = np.random.default_rng(3)
    x = r.random((10, 10)) + 10 * np.eye(10)
    t = from_numpy(spark, x, 4)
    lower, upper = (p.to_numpy() for p in la.lu(t))
    assert np.abs(lower @ upper - x).max() < 1e-9 and np.abs(np.triu(lower, 1)).max() == 0 and np.abs(np.tril(upper, -1)).max() == 0
    assert np.abs(la.inverse(t).to_numpy() @ x - np.eye(10)).max() < 1e-9


@pytest.mark.parametrize("order", ["sequential", "jacobi"])
def test_factorization_step(spark, order):
    r = np.random.default_rng(4)
    x, mask = r.integers(1, 6, (9, 7)).astype(float), r.random((9, 7)) < 0.4
    p, q = r.random((9, 2)), r.random((7, 2))
    tr = Tiled.build(pairs(spark, x, mask), x.shape, 4)
    p2, q2, e = la.factorize_step(tr, from_numpy(spark, p, 4), from_numpy(spark, q, 4), order=order)
    res = np.where(mask, x, 0) - p @ q.T
    wp = p + 0.002 * (2 * res @ q - 0.02 * p)
    wq = q + 0.002 * (2 * res.T @ (wp if order == "sequential" else p) - 0.02 * q)
    assert np.abs(e.to_numpy() - res).max() < 1e-9 and np.abs(p2.to_numpy() - wp).max() < 1e-9 and np.abs(q2.to_numpy() - wq).max() < 1e-9


def test_factorization_lowers_the_residual(spark):
    r = la.rand_sparse(spark, (12, 10), 4, 0.5, 1, 5, seed=3)
    *_, norms = la.factorize(r, 2, gamma=0.01, iters=3)
    assert norms[2] < norms[1] < norms[0]


def test_random_fills_repeat(spark):
    a, b = (la.rand(spark, (9, 5), 4, 0, 10, seed=5).to_numpy() for _ in range(2))
    assert (a == b).all() and 0 <= a.min() and a.max() < 10 and len(np.unique(a)) == 45
    s = la.rand_sparse(spark, (40, 40), 16, 0.1, 1, 5).to_numpy()
    assert 0.05 < (s > 0).mean() < 0.16 and set(np.unique(s)) <= set(range(6))


def test_inverse_and_lu_need_no_leading_pivots(spark):
    r = np.random.default_rng(2)
    swap = np.array([[0.0, 1.0], [1.0, 0.0]])
    big = r.normal(size=(9, 9))
    big[0, 0] = 0.0
    for x, side in ((swap, 1), (big, 4), (big[::-1], 2)):
        t = from_numpy(spark, x, side)
        assert np.allclose(la.inverse(t).to_numpy() @ x, np.eye(len(x)), atol=1e-8)
        order, lower, upper = la.lu_pivoted(t)
        low, up = lower.to_numpy(), upper.to_numpy()
        assert np.allclose(low @ up, x[order]) and np.allclose(low, np.tril(low)) and np.allclose(up, np.triu(up))
        assert np.abs(low).max() <= 1 + 1e-12
    with pytest.raises(ZeroDivisionError):
        la.lu_pivoted(from_numpy(spark, np.ones((3, 3)), 2))


def test_gathers_reshape_and_diagonals(spark, ab):
    a, ma, ta, *_ = ab
    close(cells(la.gather_rows(ta, 1, 3, 4)), expect(a[1:11:3], ma[1:11:3]))
    rows = [(2 + 5 * k) % 13 for k in range(13)]
    close(cells(la.gather_rows(ta, 2, 5, 13)), expect(a[rows], ma[rows]))
    close(cells(la.reshape(ta, 4, 26)), expect(a.reshape(4, 26), ma.reshape(4, 26)))
    v = np.arange(8) + 0.5
    b, mb = a.copy(), ma.copy()
    b[range(8), range(8)], mb[range(8), range(8)] = v, True
    close(cells(la.set_diag(ta, from_numpy(spark, v, 4))), expect(b, mb))
    assert np.array_equal(la.eye(spark, 5, 2).to_numpy(), np.eye(5)) and not la.zeros(spark, (3, 5), 2).to_numpy().any()


def test_totals_of_means_and_bits(spark):
    x = np.array([[5.0, 6.0], [12.0, 3.0]])
    t = from_numpy(spark, x, 1)
    assert la.total(t, "mean").first()[0] == 6.5 and la.total(t, "bitor").first()[0] == 15 and la.total(t, "bitand").first()[0] == 0
    assert cells(la.row_reduce(t, "bitxor")) == {(0,): 3.0, (1,): 15.0}


@pytest.mark.parametrize("plan", ["auto", "gbj", "gbj_grid", "join_reduce"])
def test_chains_are_paired(spark, ab, plan):
    from tilecomp.plan import comp, explain

    a, ma, ta, b, mb, tb = ab
    text = "tiled(13, 13)[ ((i, j), sum(x * y * z) / 2) for ((i, k), x) in A for ((l, kk), y) in B for ((ll, j), z) in C if k == kk if l == ll group by (i, j) ]"
    c = np.arange(169.0).reshape(13, 13)
    tc = from_numpy(spark, c, 4)
    x, y = np.where(ma, a, 0), np.where(mb, b, 0)
    held = (((ma.astype(int) @ mb.T.astype(int)) > 0).astype(int) @ np.ones((13, 13), int)) > 0
    close(cells(comp(text, spark, plan, A=ta, B=tb, C=tc)), expect(x @ y.T @ c / 2, held))
    assert "a product" in explain(text, plan, spark, A=ta, B=tb, C=tc)


def test_what_would_go_wrong_is_refused(spark, ab):
    from tilecomp.lang.ast import ComprehensionError
    from tilecomp.plan import choose, comp

    ta = ab[2]
    twice = spark.createDataFrame([(0, 0, 1.0), (0, 0, 2.0)], "i0 long, i1 long, v double")
    with pytest.raises(Exception, match="two cells have one index"):
        Tiled.build(twice, (2, 2), 2).lift().collect()
    with pytest.raises(ComprehensionError):
        comp("matrix(100000, 100000)[ ((i, j), x) for ((i, j), x) in A ]", spark, A=ta)
    got = comp("tiled(13, 8)[ ((i, j), c + 1) for ((i, j), x) in A group by (i, j) let c = sum(x) ]", spark, A=ta)
    close(cells(got), {k: v + 1 for k, v in cells(ta).items()})
    old, choose.BROADCAST_BYTES = choose.BROADCAST_BYTES, 1
    try:
        with pytest.raises(ComprehensionError):
            la.matmul(ta, ta, "broadcast", transpose_a=True)
    finally:
        choose.BROADCAST_BYTES = old
