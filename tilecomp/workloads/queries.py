"""Registered queries of the paper's methods, variants, baselines and measures, one physical plan per key."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecomp import linalg as la
from tilecomp.baselines import block_matrix, rdd
from tilecomp.io import store
from tilecomp.linalg import solve
from tilecomp.plan import comp
from tilecomp.plan.gbj import coordinate_gbj, replicated
from tilecomp.plan.tiles import targets
from tilecomp.storage import Coord, PackedTiled, SparseTiled, Tiled, retile
from tilecomp.workloads import catalog as cat

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def cells(x: Tiled | Coord, names: str = "i j", digits: int | None = None) -> DataFrame:
    v = F.col("v").cast("double")
    v = v if digits is None else F.round(v, digits) + 0.0
    return x.lift().select(*(F.col(f"i{k}").alias(n) for k, n in enumerate(names.split())), v.alias("v"))


def _qty(spark, d) -> Tiled:
    return cat.tiled(cat.qty(spark, d))


@query
def row_sums_tiled(spark, d):
    return cells(la.row_reduce(_qty(spark, d)), "i")


@query
def row_sums_coord(spark, d):
    q = cat.qty(spark, d)
    return cells(comp(f"coord({q.dims[0]})[ (i, sum(x)) for ((i, j), x) in M group by i ]", spark, M=q), "i")


@query
def row_sums_lists(spark, d):
    q = cat.qty(spark, d)
    return cells(comp(f"coord({q.dims[0]})[ (i, sum(x)) for ((i, j), x) in M group by i ]", spark, "group_list", M=q), "i")


@query
def col_sums_tiled(spark, d):
    return cells(la.col_reduce(_qty(spark, d)), "i")


@query
def row_max_tiled(spark, d):
    return cells(la.row_reduce(_qty(spark, d), "max"), "i")


@query
def row_mean_tiled(spark, d):
    return cells(la.row_reduce(_qty(spark, d), "mean"), "i", 6)


def _zero_filled_add(spark, d, kernel: str) -> DataFrame:
    """Operands filled with zeros at the cells that only the other holds, under either kernel."""
    return cells(la.add(*la.aligned(cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d))), kernel))


@query
def add_tiled_native(spark, d):
    return _zero_filled_add(spark, d, "native")


@query
def add_tiled_numpy(spark, d):
    return _zero_filled_add(spark, d, "numpy")


@query
def add_coord(spark, d):
    a, b = cat.qty_a(spark, d), cat.qty_f(spark, d)
    both = Coord(a.df.unionByName(b.df), a.dims)
    return cells(comp(f"coord({a.dims[0]}, {a.dims[1]})[ ((i, j), sum(x)) for ((i, j), x) in S group by (i, j) ]", spark, S=both.df))


@query
def add_unfused(spark, d):
    """Pairs are made, joined and built into blocks again."""
    a, b = cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d))
    both = a.lift().unionByName(b.lift()).groupBy("i0", "i1").agg(F.sum("v").alias("v"))
    return cells(Tiled.build(both, a.dims, a.side))


@query
def subtract_tiled(spark, d):
    return cells(la.subtract(cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d))))


@query
def hadamard_tiled(spark, d):
    return cells(la.hadamard(cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d))))


@query
def map_cells(spark, d):
    return cells(la.map_cells(_qty(spark, d), "x * 2 + 1"))


@query
def transpose_filter_inc(spark, d):
    q = _qty(spark, d)
    return cells(comp(f"tiled({q.dims[1]}, {q.dims[0]})[ ((j, i), x + 1) for ((i, j), x) in M if x > 10 ]", spark, M=q))


def _gram(plan: str):
    def run(spark, d):
        q = cat.qty(spark, d)
        if plan in ("coord", "group_list"):
            text = f"coord({q.dims[1]}, {q.dims[1]})[ ((i, j), sum(x * y)) for ((k, i), x) in A for ((kk, j), y) in A if k == kk group by (i, j) ]"
            return cells(comp(text, spark, plan, A=q))
        if plan == "gbj_coord":
            return cells(Coord(coordinate_gbj(q.df.selectExpr("i1 as i0", "i0 as i1", "v"), q.df, 2, 4), (q.dims[1],) * 2))
        t = cat.tiled(q)
        return cells(la.matmul(t, t, plan, transpose_a=True))

    return run


QUERIES |= {f"matmul_{p}": _gram(p) for p in ("coord", "join_reduce", "gbj", "gbj_grid", "gbj_3d", "broadcast", "gbj_coord", "group_list")}


@query
def matmul_blockmatrix(spark, d):
    q = store.written_array(_qty(spark, d), "operand")
    return block_matrix.multiply(la.transpose(q), q).where("v <> 0").select(F.col("i0").alias("i"), F.col("i1").alias("j"), "v")


@query
def matmul_rdd(spark, d):
    t = store.written_array(_qty(spark, d), "operand")
    return cells(rdd.matmul(la.transpose(t), t)).where("v <> 0")


@query
def sparse_tile_matmul(spark, d):
    q = cat.qty(spark, d)
    t = SparseTiled.build(q.df, q.dims, 64).dense()
    return cells(la.matmul(t, t, "gbj_grid", transpose_a=True))


@query
def matmul_rate_qty(spark, d):
    r, q = cat.rate(spark, d), cat.qty(spark, d)
    side = 256 if max(*r.dims, *q.dims) <= 4000 else 500
    return cells(la.matmul(cat.tiled(r, side), cat.tiled(q, side), "gbj_grid"))


@query
def gram_embeddings(spark, d):
    t = cat.emb(spark, d).to_tiled(64)
    return cells(la.matmul(t, t, transpose_a=True), digits=6)


@query
def matvec(spark, d):
    q = _qty(spark, d)
    v = Tiled.build(cat.vector(spark, d, "supplier", "s_suppkey", (F.col("s_suppkey") + 1).cast("double")).df, (q.dims[1],), q.side)
    return cells(la.matvec(q, v), "i")


@query
def vecmat(spark, d):
    q = _qty(spark, d)
    v = Tiled.build(cat.vector(spark, d, "part", "p_partkey", (F.col("p_partkey") + 1).cast("double")).df, (q.dims[0],), q.side)
    return cells(la.vecmat(v, q), "i")


@query
def semiring_min_plus(spark, d):
    t = cat.tiled(cat.nn(spark, d), 7)
    return cells(la.semiring_matmul(t, t, "min", "x + y", "join_reduce"))


@query
def semiring_min_plus_grid(spark, d):
    t = cat.tiled(cat.nn(spark, d), 4)
    return cells(la.semiring_matmul(t, t, "min", "x + y", "gbj_grid"))


@query
def dot_product(spark, d):
    price = cat.vector(spark, d, "part", "p_partkey", F.col("p_retailprice"))
    sold = cat.qty(spark, d)
    u = Tiled.build(price.df, price.dims, 128)
    v = la.row_reduce(cat.tiled(sold, 128))
    return la.dot(u, v).select(F.round("v", 2).alias("v"))


@query
def outer_product(spark, d):
    u = cat.vector(spark, d, "nation", "n_nationkey", (F.col("n_nationkey") + 1).cast("double"))
    t = Tiled.build(u.df, u.dims, 8)
    return cells(la.outer(t, t))


@query
def rotate_rows(spark, d):
    return cells(la.rotate(cat.tiled(cat.eu(spark, d), 16)))


@query
def rotate_rows_months(spark, d):
    return cells(la.rotate(cat.tiled(cat.mp(spark, d), 32)))


@query
def rotate_cols(spark, d):
    return cells(la.rotate(cat.tiled(cat.eu(spark, d), 16), 1, 1))


@query
def shift_rows(spark, d):
    return cells(la.shift(cat.tiled(cat.eu(spark, d), 16)))


@query
def reverse_rows(spark, d):
    return cells(la.reverse(cat.tiled(cat.eu(spark, d), 16)))


@query
def slice_matrix(spark, d):
    return cells(la.slice_(_qty(spark, d), 100, 1100, 10, 60))


@query
def concat_rows(spark, d):
    return cells(la.concat(cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d)), 0))


@query
def concat_cols(spark, d):
    return cells(la.concat(cat.tiled(cat.qty_a(spark, d)), cat.tiled(cat.qty_f(spark, d)), 1))


@query
def diagonal(spark, d):
    return cells(la.diag(cat.tiled(cat.nn(spark, d), 7)), "i")


@query
def trace(spark, d):
    return la.trace(cat.tiled(cat.nn(spark, d), 7))


@query
def frobenius(spark, d):
    return la.frobenius(cat.tiled(cat.nn(spark, d), 7)).select(F.round("v", 6).alias("v"))


@query
def smooth_count(spark, d):
    return cells(la.smooth(cat.tiled(cat.nn(spark, d), 7)), digits=4)


@query
def smooth_zero9(spark, d):
    return cells(la.smooth(cat.tiled(cat.nn(spark, d), 7), boundary="zero9"), digits=4)


@query
def smooth_coord(spark, d):
    """The definition: neighbours by two dependent ranges, grouped by the cell that they surround."""
    text = "coord(25, 25)[ ((p, q), mean(x)) for ((i, j), x) in A for p in span(i - 1, i + 1) for q in span(j - 1, j + 1) if p >= 0 and p < 25 and q >= 0 and q < 25 group by (p, q) ]"
    return cells(comp(text, spark, A=cat.nn(spark, d)), digits=4)


@query
def smooth_comprehension(spark, d):
    """The same definition on blocks, where it is a group by a computed key."""
    text = "tiled(25, 25)[ ((p, q), mean(x)) for ((i, j), x) in A for p in span(i - 1, i + 1) for q in span(j - 1, j + 1) group by (p, q) ]"
    return cells(comp(text, spark, "computed_key", A=cat.tiled(cat.nn(spark, d), 7)), digits=4)


@query
def histogram_tiles(spark, d):
    """Cells of each ten of values."""
    q = _qty(spark, d)
    top = int((la.total(q, "max").first()[0] or 0) // 10) + 1
    return cells(comp(f"block({top})[ (b, count(x)) for ((i, j), x) in M let b = int(x / 10) group by b ]", spark, "computed_key", M=q), "i")


@query
def coarsen_tiles(spark, d):
    """Sums of squares of ten by ten cells."""
    q = _qty(spark, d)
    n, m = (-(-x // 10) for x in q.dims)
    return cells(comp(f"tiled({n}, {m})[ ((p, q), sum(x)) for ((i, j), x) in M group by (p, q) = (i // 10, j // 10) ]", spark, "computed_key", M=q))


@query
def gbj_mean(spark, d):
    """Two aggregates in one group-by-join: the mean of products over common parts."""
    q = _qty(spark, d)
    text = f"tiled({q.dims[1]}, {q.dims[1]})[ ((i, j), mean(x * y)) for ((k, i), x) in A for ((kk, j), y) in A if k == kk group by (i, j) ]"
    return cells(comp(text, spark, "gbj_grid", A=q), digits=6)


@query
def gbj_conditions(spark, d):
    """Conditions of one operand each, checked on its blocks before they are multiplied."""
    q = _qty(spark, d)
    text = f"tiled({q.dims[1]}, {q.dims[1]})[ ((i, j), sum(x * y)) for ((k, i), x) in A for ((kk, j), y) in A if k == kk if x > 20 if j % 2 == 0 group by (i, j) ]"
    return cells(comp(text, spark, "gbj_grid", A=q))


@query
def row_sums_native(spark, d):
    """Reduced by Spark's vector summaries, without a Python kernel; absent cells are zero."""
    return cells(la.reduce_native(la.densify(_qty(spark, d))), "i", 6)


@query
def col_max_native(spark, d):
    return cells(la.reduce_native(la.densify(_qty(spark, d)), 0, "max"), "i", 6)


def _sorted(spark, d, table: str, key: str, value: str) -> DataFrame:
    v = cat.vector(spark, d, table, key, F.unix_micros(F.col(value).cast("timestamp")).cast("double"))
    return la.is_sorted(Tiled.build(v.df, v.dims, 1000))


@query
def sorted_vector_true(spark, d):
    return _sorted(spark, d, "events", "event_id", "ts")


@query
def sorted_vector_false(spark, d):
    return _sorted(spark, d, "orders", "o_orderkey", "o_orderdate")


def _departments(spark, d, table: str, key: str) -> DataFrame:
    people, nations = cat.load(spark, d, table, key), cat.load(spark, d, "nation", "n_nationkey", "n_name")
    out = comp("bag[ (name, count(k)) for k in P for (n, name) in D if k == n group by name ]", spark, P=people, D=nations)
    return out.toDF("n_name", "cnt")


@query
def department_count(spark, d):
    return _departments(spark, d, "customer", "c_nationkey")


@query
def department_count_suppliers(spark, d):
    return _departments(spark, d, "supplier", "s_nationkey")


@query
def group_elim_map(spark, d):
    q = _qty(spark, d)
    return cells(comp(f"tiled({q.dims[0]}, {q.dims[1]})[ ((i, j), sum(x) + 1) for ((i, j), x) in M group by (i, j) ]", spark, M=q))


@query
def nested_group_by(spark, d):
    out = comp("bag[ (c, count(i)) for ((i, j), x) in M group by i let c = count(x) group by c ]", spark, M=cat.qty(spark, d))
    return out.toDF("i", "cnt")


@query
def tensor_mode_sum(spark, d):
    return cells(la.tensor_mode_sum(cat.tiled(cat.t3(spark, d), 8)))


@query
def tensor_contract(spark, d):
    t = cat.tiled(cat.t3(spark, d), 8)
    w = la.fill(spark, (t.dims[2],), 8, lambda k: k + 1.0)
    return cells(la.tensor_contract(t, 2, w))


@query
def tensor_slice(spark, d):
    return cells(la.tensor_slice(cat.tiled(cat.t3(spark, d), 8), 2, 10))


def _factorization(spark, d) -> tuple[Tiled, Tiled, Tiled]:
    r = cat.rate(spark, d)
    side = 256 if max(r.dims) <= 4000 else 1000
    p, q = cat.factors(spark, *r.dims, 8, side)
    return cat.tiled(r, side), p, q


@query
def factorize_error(spark, d):
    return solve.residual_extent(*_factorization(spark, d)).select(F.round("fro", 4).alias("fro"), F.round("mx", 6).alias("mx"))


@query
def factorize_P(spark, d):  # noqa: N802
    return cells(solve.moved_p(*_factorization(spark, d)), "i r", 6)


@query
def factorize_Q(spark, d):  # noqa: N802
    r, p, q = _factorization(spark, d)
    r = store.written_array(r, "operand")
    return cells(la.factorize_step(r, p, q)[1], "j r", 4)


def _shifted_nn(spark, d) -> Tiled:
    t = la.densify(cat.tiled(cat.nn(spark, d), 7))
    scale = la.total(t, "max").first()[0] * 25
    n = t.dims[0]
    return store.written_array(comp(f"tiled({n}, {n})[ ((i, j), x + (s if i == j else 0)) for ((i, j), x) in A ]", spark, kernel="numpy", A=t, s=scale), "nn")


@query
def lu_residual(spark, d):
    """Largest difference between the matrix and the product of its factors, relative to its largest cell."""
    a = _shifted_nn(spark, d)
    lower, upper = la.lu(a)
    off = store.written_array(la.subtract(a.with_df(a.df, complete=False), la.matmul(lower, upper)), "lu")
    return la.total(off, "max", "abs(x)").crossJoin(la.total(a, "max", "abs(x)").toDF("top")).select((F.col("v") / F.col("top") < 1e-9).alias("ok"))


@query
def lu_product(spark, d):
    """The factors' product, which is the matrix again."""
    return cells(la.matmul(*la.lu(_shifted_nn(spark, d))), digits=3)


@query
def lu_pivoted_product(spark, d):
    """The same for the matrix with its rows turned round, whose corner is no pivot; rows go back to where they were."""
    a = la.reverse(_shifted_nn(spark, d))
    order, lower, upper = la.lu_pivoted(store.written_array(a, "nn"))
    back = F.broadcast(spark.createDataFrame(list(enumerate(order)), "k long, row long"))
    rows = la.matmul(lower, upper).lift().join(back, F.col("i0") == F.col("k"))
    return rows.select((F.lit(a.dims[0] - 1) - F.col("row")).alias("i"), F.col("i1").alias("j"), (F.round("v", 3) + 0.0).alias("v"))


@query
def inverse_product(spark, d):
    a = _shifted_nn(spark, d)
    return cells(la.matmul(la.inverse(a), a), digits=6)


@query
def matmul_chain(spark, d):
    """Three matrices in one comprehension; the cheapest pair goes first, so both products are group-by-joins."""
    q = store.written_array(_qty(spark, d), "operand")
    n, m = q.dims
    text = f"tiled({m}, {n})[ ((i, j), sum(x * y * z)) for ((k, i), x) in A for ((kk, l), y) in B for ((j, ll), z) in C if k == kk if l == ll group by (i, j) ]"
    return cells(comp(text, spark, A=q, B=q, C=q))


@query
def reshape_matrix(spark, d):
    return cells(la.reshape(cat.tiled(cat.eu(spark, d), 16), 31, cat.count_of(spark, d, "events", "user_id")))


@query
def gather_rows(spark, d):
    """Every third row from the second on."""
    eu = cat.tiled(cat.eu(spark, d), 16)
    return cells(la.gather_rows(eu, 1, 3, (eu.dims[0] - 2) // 3 + 1))


@query
def set_diagonal(spark, d):
    t = cat.tiled(cat.nn(spark, d), 7)
    v = la.fill(spark, (25,), 7, lambda i: i + 1.0)
    return cells(la.set_diag(t, v))


@query
def identity_product(spark, d):
    t = cat.tiled(cat.nn(spark, d), 7)
    return cells(la.matmul(la.eye(spark, 25, 7), t))


@query
def matmul_rdd_cogroup(spark, d):
    t = store.written_array(_qty(spark, d), "operand")
    return cells(rdd.cogroup_matmul(la.transpose(t), t)).where("v <> 0")


def _block_matrices(f):
    def run(spark, d):
        a, b = (cat.tiled(x(spark, d)) for x in (cat.qty_a, cat.qty_f))
        return f(a, b).where("v <> 0").select(F.col("i0").alias("i"), F.col("i1").alias("j"), "v")

    return run


QUERIES |= {"add_blockmatrix": _block_matrices(block_matrix.add), "subtract_blockmatrix": _block_matrices(block_matrix.subtract), "transpose_blockmatrix": _block_matrices(lambda a, b: block_matrix.transpose(a))}


@query
def inverse_residual(spark, d):
    a = _shifted_nn(spark, d)
    one = la.matmul(la.inverse(a), a)
    n = a.dims[0]
    off = comp(f"tiled({n}, {n})[ ((i, j), abs(x - (1 if i == j else 0))) for ((i, j), x) in A ]", spark, kernel="numpy", A=one)
    return la.total(off, "max").select((F.col("v") < 1e-9).alias("ok"))


@query
def tiled_roundtrip(spark, d):
    return cells(_qty(spark, d))


@query
def retile_roundtrip(spark, d):
    return cells(retile(retile(_qty(spark, d), 50), 96))


@query
def packed_roundtrip(spark, d):
    return cells(PackedTiled.pack(_qty(spark, d)).unpack())


@query
def sparse_roundtrip(spark, d):
    q = cat.qty(spark, d)
    return SparseTiled.build(q.df, q.dims, 64).lift().select(F.col("i0").alias("i"), F.col("i1").alias("j"), "v")


@query
def array_store_roundtrip(spark, d):
    t = store.written_array(_qty(spark, d), "store")
    return cells(t)


@query
def triples_text(spark, d):
    path = f"{store.shared_dir(spark)}/triples-{np.random.default_rng().integers(1 << 60)}"
    q = cat.qty(spark, d)
    store.write_triples(q, path)
    return cells(store.read_triples(spark, path))


@query
def table_to_matrix(spark, d):
    return cells(cat.qty(spark, d))


@query
def storage_footprint(spark, d):
    q = cat.qty(spark, d)
    t = cat.tiled(q, 64)
    tiles = t.df.agg(F.count("*").alias("tiles"), (F.count("*") * 8 * t.side**2).alias("tile_bytes"))
    return q.df.agg(F.count("*").alias("cells"), (F.count("*") * 24).alias("pair_bytes")).crossJoin(tiles)


@query
def gbj_replication_count(spark, d):
    from tilecomp.lang.parser import parse
    from tilecomp.lang.rules import normalize
    from tilecomp.plan.tiles import analyse

    t = cat.tiled(cat.qty(spark, d), 64)
    n = t.dims[1]
    c = normalize(parse(f"tiled({n}, {n})[ ((i, j), sum(x * y)) for ((k, i), x) in A for ((kk, j), y) in B if k == kk group by (i, j) ]"))
    left, right = replicated(analyse(c, {"A": t, "B": t}, {}), (n, n))
    return left.agg(F.count("*").alias("left_copies")).crossJoin(right.agg(F.count("*").alias("right_copies")))


@query
def routing_targets(spark, d):
    """How many blocks each block's rows go to under a rotation by one."""
    n = cat.count_of(spark, d, "events", "user_id")
    rows = [(t, len(targets(lambda i: (i + 1) % n, t, 16, n))) for t in range(-(-n // 16))]
    return spark.createDataFrame(rows, "t long, targets long")


@query
def synthetic_add(spark, d):
    a = store.written_array(cat.dense(spark, d, 16, 16), "operand")
    return cells(la.add(a, a))


@query
def synthetic_matmul(spark, d):
    """Dense columns by each other: few cells from many rows, so reducers share the reduced index."""
    a = cat.dense(spark, d, 16, 16)
    return cells(la.matmul(a, a, "gbj_3d", transpose_a=True), digits=4)

