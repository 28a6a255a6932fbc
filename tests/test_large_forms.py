"""Forms that hold at size: what travels and what is stored, beside the results."""

import numpy as np
import pyarrow as pa
import pytest

from tilecomp import linalg as la
from tilecomp.baselines import block_matrix
from tilecomp.linalg import solve
from tilecomp.plan import comp
from tilecomp.plan import gbj
from tilecomp.storage import Tiled


def sparse(spark, x, side):
    rows = [(int(i), int(j), float(x[i, j])) for i, j in zip(*np.nonzero(x), strict=True)]
    return Tiled.build(spark.createDataFrame(rows, "i0 long, i1 long, v double"), x.shape, side)


@pytest.fixture(scope="module")
def rating():
    g = np.random.default_rng(5)
    return np.where(g.random((170, 130)) < 0.05, g.integers(1, 6, (170, 130)), 0).astype(float)


def test_steps_never_make_the_residual(spark, rating, monkeypatch):
    g = np.random.default_rng(6)
    p, q = g.random((170, 3)), g.random((130, 3))
    r, tp, tq = sparse(spark, rating, 64), la.fill(spark, (170, 3), 64, lambda i, k: p[np.minimum(i, 169), np.minimum(k, 2)]), la.fill(spark, (130, 3), 64, lambda i, k: q[np.minimum(i, 129), np.minimum(k, 2)])
    e = rating - p @ q.T
    monkeypatch.setattr(solve, "residual", lambda *_: pytest.fail("the residual was made"))
    want = p + 0.002 * (2 * e @ q - 0.02 * p)
    np.testing.assert_allclose(solve.moved_p(r, tp, tq).to_numpy(), want, atol=1e-9)
    np.testing.assert_allclose(solve.residual_extent(r, tp, tq).first(), (np.sqrt((e**2).sum()), np.abs(e).max()), rtol=1e-12)


def test_narrow_results_are_stored_without_padding(spark, rating):
    r, q = sparse(spark, rating, 64), la.fill(spark, (130, 3), 64, lambda i, k: i + k + 1.0)
    out = la.matmul(r, q, "gbj_grid")
    assert max(len(x[0]) for x in out.df.select("cells").collect()) <= 64 * 3
    np.testing.assert_allclose(out.to_numpy(), rating @ (np.arange(130)[:, None] + np.arange(3) + 1.0))


def test_grids_of_tall_results_use_every_task(spark):
    from tilecomp.lang.parser import parse
    from tilecomp.lang.rules import normalize
    from tilecomp.plan.choose import product_costs
    from tilecomp.plan.tiles import analyse

    a, b = la.fill(spark, (640, 640), 64, lambda i, k: i + k + 0.0), la.fill(spark, (640, 3), 64, lambda i, k: i + k + 0.0)
    c = normalize(parse("tiled(640, 3)[ ((i, j), sum(x * y)) for ((i, k), x) in A for ((kk, j), y) in B if k == kk group by (i, j) ]"))
    _, p, q, _ = product_costs(analyse(c, {"A": a, "B": b}, {}), (640, 3), 8)
    assert p * q >= 8


@pytest.mark.parametrize(("head", "cond"), [("mean(x * y)", ""), ("sum(x * y)", "if x > 2 if j % 2 == 0"), ("sum(x * y)", None)])
def test_blocks_only_go_where_they_meet_others(spark, monkeypatch, head, cond):
    """Two groups of rows and columns that share none, as in copies of a table with shifted keys."""
    g, x, sent = np.random.default_rng(7), np.zeros((640, 640)), []
    x[:320, :320], x[320:, 320:] = (np.where(g.random((320, 320)) < 0.02, g.integers(1, 6, (320, 320)), 0) for _ in range(2))
    a, bound = sparse(spark, x, 64), gbj.bound_for
    monkeypatch.setattr(gbj, "bound_for", lambda *s: sent.append(d := bound(*s)) or d)
    text = f"tiled(640, 640)[ ((i, j), {head}) for ((k, i), x) in A for ((kk, j), y) in A if k == kk {cond or ''} group by (i, j) ]"
    got = comp(text, spark, "gbj_3d" if cond is None else "gbj_grid", A=a)
    left = np.where(x > 2, x, 0) if cond else x
    want, n = left.T @ x, (left.T > 0).astype(float) @ (x > 0)
    if cond:
        want[:, 1::2] = 0
    if head.startswith("mean"):
        want = np.divide(want, n, out=np.zeros_like(want), where=n > 0)
    np.testing.assert_allclose(got.to_numpy(), want)
    stored = sum(len(r["cells"]) for d in sent for r in d.collect())
    assert 0 < stored < 64 * 64 * len(sent[0].select("k").distinct().collect())


def test_block_matrices_sum_products_before_they_travel(spark, monkeypatch):
    """Block diagonals, as in copies of a table: a task of Spark's multiply gets a range of the reduced index."""
    g, x = np.random.default_rng(8), np.zeros((128 * 32, 96))
    for c in range(3):
        x[c * 1300 : (c + 1) * 1300, c * 32 : (c + 1) * 32] = np.where(g.random((1300, 32)) < 0.3, g.integers(1, 6, (1300, 32)), 0)
    a = sparse(spark, x, 32)
    monkeypatch.setattr(block_matrix, "MIDDLE", 4)
    store = spark.sparkContext._jsc.sc().statusStore()

    def sent():
        found = store.stageList(None, *(getattr(store, f"stageList$default${k}")() for k in range(2, 6)))
        return {found.apply(k).stageId(): found.apply(k).shuffleWriteRecords() for k in range(found.size())}

    before = sent()
    got = {(r[0], r[1]): r[2] for r in block_matrix.multiply(la.transpose(a), a).collect()}
    want = x.T @ x
    assert got == {(i, j): want[i, j] for i, j in zip(*np.nonzero(want), strict=True)}
    products = min(n for k, n in sent().items() if k not in before and n)
    assert products <= 40  # 41 blocks of each of three parts; 100 where Spark deals them out by remainders


def test_ranges_of_rows_send_each_block_to_few_reducers(spark, monkeypatch):
    """Tall groups of rows that share their columns with no other group."""
    g, sent = np.random.default_rng(9), []
    x, y = np.zeros((32 * 96, 32 * 24)), np.zeros((32 * 24, 32 * 8))
    for c in range(8):
        x[c * 384 : (c + 1) * 384, c * 96 : (c + 1) * 96] = np.where(g.random((384, 96)) < 0.1, g.integers(1, 6, (384, 96)), 0)
        y[c * 96 : (c + 1) * 96, c * 32 : (c + 1) * 32] = np.where(g.random((96, 32)) < 0.1, g.integers(1, 6, (96, 32)), 0)
    a, b, bound = sparse(spark, x, 32), sparse(spark, y, 32), gbj.bound_for
    monkeypatch.setattr(gbj, "bound_for", lambda *s: sent.append(d := bound(*s)) or d)
    monkeypatch.setattr("tilecomp.plan.choose.TASK_BYTES", 8 * 32 * 32 * 32)  # at least 24 reducers
    got = la.matmul(a, b, "gbj_grid")
    np.testing.assert_allclose(got.to_numpy(), x @ y)
    assert sum(d.count() for d in sent) <= 288 + 24 * 4  # left blocks go to one reducer each; by turns each of the 24 right ones goes to 12


def test_square_products_take_finer_ranges(spark, monkeypatch):
    """Many small groups of rows and columns: ranges of the grid asked for would leave tasks idle."""
    g, x, sent = np.random.default_rng(10), np.zeros((32 * 64, 32 * 64)), []
    for c in range(16):
        x[c * 128 : (c + 1) * 128, c * 128 : (c + 1) * 128] = np.where(g.random((128, 128)) < 0.05, g.integers(1, 6, (128, 128)), 0)
    a, bound = sparse(spark, x, 32), gbj.bound_for
    monkeypatch.setattr(gbj, "bound_for", lambda *s: sent.append(d := bound(*s)) or d)
    monkeypatch.setattr("tilecomp.plan.choose.TASK_BYTES", 1 << 21)  # at least 16 reducers
    keep = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "12")
    try:
        np.testing.assert_allclose(la.matmul(a, a, "gbj_grid", transpose_a=True).to_numpy(), x.T @ x)
        assert sum(d.count() for d in sent) < 2 * 256 * 2  # by turns each block goes to four
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", keep)


def test_dense_blocks_go_to_python_in_small_batches(spark, sf):
    """Batches are built outside the heap, several to a task: a query's dense blocks would fill 64 MB each."""
    import __spark_entry__
    from tilecomp.session import BATCH_BYTES

    key, n = "spark.sql.execution.arrow.maxBytesPerBatch", 250
    keep = spark.conf.get(key)

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows])], ["n"])

    try:
        spark.conf.unset(key)
        __spark_entry__.queries()["add_tiled_numpy"](spark, sf)
        dense = la.fill(spark, (n * 40, n), n, lambda i, j: i + j).df.coalesce(1)
        got = [r[0] for r in dense.mapInArrow(sizes, "n long").collect()]
        assert sum(got) == 40
        assert max(got) * 8 * n * n <= BATCH_BYTES + 8 * n * n
        spark.conf.set(key, "1m")
        __spark_entry__.queries()["add_tiled_numpy"](spark, sf)
        assert spark.conf.get(key) == "1m"
    finally:
        spark.conf.set(key, keep)


def test_chains_write_an_operand_once(spark, sf, monkeypatch):
    """The matrix is in both products of a pair of products; its blocks are made and written for the first only."""
    from tilecomp.io import store
    from tilecomp.workloads.queries import QUERIES

    wrote, write = [], store.written_table
    monkeypatch.setattr(gbj, "WRITTEN_FROM", 1)
    monkeypatch.setattr(store, "written_table", lambda df, name, **options: wrote.append(name) or write(df, name, **options))
    got = {(r["i"], r["j"]): r["v"] for r in QUERIES["matmul_chain"](spark, sf).collect()}
    assert wrote == ["operand"] * 2  # the matrix and the first product
    cells = [(r["i"], r["j"], r["v"]) for r in QUERIES["table_to_matrix"](spark, sf).collect()]
    shape = [max(c[k] for c in cells) + 1 for k in range(2)]
    x = np.zeros(shape)
    for i, j, v in cells:
        x[i, j] = v
    want = x.T @ x @ x.T
    assert got == {(i, j): want[i, j] for i, j in zip(*np.nonzero(want), strict=True)}


@pytest.mark.parametrize("plan", ["gbj", "broadcast"])
def test_limits_count_the_blocks_that_are_there(spark, plan):
    """A grid whose blocks, were all there, could neither be replicated nor broadcast; forty are."""
    rows = [(k * 5000 + 3, k * 5000 + 7, k + 1.0) for k in range(40)]
    a = Tiled.build(spark.createDataFrame(rows, "i0 long, i1 long, v double"), (200_000, 200_000), 500)
    got = {(r["i0"], r["i1"]): r["v"] for r in la.matmul(a, a, plan, transpose_a=True).lift().collect()}
    assert got == {(k * 5000 + 7, k * 5000 + 7): (k + 1.0) ** 2 for k in range(40)}


@pytest.mark.parametrize("kernel", ["native", "numpy"])
def test_zero_filled_sums_store_only_cells_that_either_holds(spark, kernel):
    """Operands of few cells were filled to whole blocks before they were added."""
    n, side = 150, 40
    left = {(k * 7 % n, k * 11 % n): k + 1.0 for k in range(60)} | {(0, j): 2.0 for j in range(40)}
    right = {(k * 7 % n, k * 11 % n): 0.5 for k in range(40, 90)} | {(i, j): 1.0 for i in range(120, 150) for j in range(120, 150)}
    a, b = (Tiled.build(spark.createDataFrame([(*k, v) for k, v in x.items()], "i0 long, i1 long, v double"), (n, n), side) for x in (left, right))
    x, y = la.aligned(a, b)
    every = {k: left.get(k, 0.0) + right.get(k, 0.0) for k in left | right}
    held = {(r["t0"], r["t1"]): len(r["cells"]) for r in x.df.collect()}
    assert held == {(r["t0"], r["t1"]): len(r["cells"]) for r in y.df.collect()}
    assert sum(v for k, v in held.items() if k != (3, 3)) == sum(k[0] < 120 or k[1] < 120 for k in every)
    out = la.add(x, y, kernel)
    assert ("MapInArrow" in out.df._jdf.queryExecution().toString()) == (kernel == "numpy")
    assert {(r["i0"], r["i1"]): r["v"] for r in out.lift().collect()} == every


@pytest.mark.parametrize("held, in_place", [(4_000_000, 4_000_000), (100, 10)])
@pytest.mark.parametrize("plan", ["gbj", "gbj_grid"])
def test_blocks_of_few_cells_meet_by_their_cells(spark, monkeypatch, plan, held, in_place):
    """Every block is there, with a few cells: copies of blocks for each block of the result were refused, products of whole blocks took too long."""
    monkeypatch.setattr(gbj, "WRITTEN_FROM", 1)
    monkeypatch.setattr(gbj, "REPLICATION_BYTES", 1000)
    for name, value in (("DENSE_FROM", 0), ("HELD_CELLS", held), ("IN_PLACE", in_place), ("AT_ONCE", 150)):
        monkeypatch.setattr(gbj, name, value, raising=False)
    rng, dims, made = np.random.default_rng(1), ((430, 210), (430, 150)), []
    for (n, m), more in zip(dims, (0.0, 0.1), strict=True):
        made.append({(int(i), int(j)): float(v) + more for i, j, v in zip(rng.integers(0, n, 900), rng.integers(0, m, 900), rng.integers(-3, 400, 900), strict=True)})
    a, b = (Tiled.build(spark.createDataFrame([(*k, v) for k, v in x.items()], "i0 long, i1 long, v double"), d, 40) for x, d in zip(made, dims, strict=True))
    terms, some = {}, {}
    for (k, i), x in made[0].items():
        for (kk, j), y in made[1].items():
            if k == kk:
                terms.setdefault((i, j), []).append(x * y)
                if x > 20 and j % 2 == 0:
                    some.setdefault((i, j), []).append(x * y)
    text = "tiled(210, 150)[ ((i, j), mean(x * y) + i) for ((k, i), x) in A for ((kk, j), y) in B if k == kk if x > 20 if j % 2 == 0 group by (i, j) ]"
    for out, want in ((la.matmul(a, b, plan, transpose_a=True), {k: sum(v) for k, v in terms.items()}), (comp(text, spark, plan, A=a, B=b), {k: np.mean(v) + k[0] for k, v in some.items()})):
        for form in (out, Tiled(out.df, out.dims, out.side)):
            got = {(r["i0"], r["i1"]): r["v"] for r in form.lift().collect()}
            assert got.keys() == want.keys()
            assert all(abs(got[k] - want[k]) < 1e-7 for k in want)
