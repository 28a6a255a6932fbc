"""The catalogue of test arrays: each a group of rows of the given tables, so that keys are unique."""

from __future__ import annotations

from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecomp.linalg import fill
from tilecomp.storage import Coord, RowMatrix, Tiled


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def count_of(spark: SparkSession, sf_dir: str, name: str, key: str) -> int:
    top = load(spark, sf_dir, name, key).agg(F.max(key)).first()[0]
    return 0 if top is None else top + 1


def side_for(*dims: int) -> int:
    """Small blocks for small arrays, so that edge blocks occur; larger ones above."""
    return 64 if max(dims) <= 4000 else 500


def tiled(c: Coord, side: int | None = None) -> Tiled:
    return Tiled.build(c.df, c.dims, side or side_for(*c.dims))


def qty(spark: SparkSession, sf_dir: str, cond: Column | None = None) -> Coord:
    """(part, supplier) -> quantity sold."""
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag", "l_linestatus")
    li = li if cond is None else li.where(cond)
    shape = (count_of(spark, sf_dir, "part", "p_partkey"), count_of(spark, sf_dir, "supplier", "s_suppkey"))
    return Coord.from_table(li, [F.col("l_partkey"), F.col("l_suppkey")], F.sum("l_quantity"), shape)


def qty_a(spark: SparkSession, sf_dir: str) -> Coord:
    return qty(spark, sf_dir, F.col("l_returnflag") == "A")


def qty_f(spark: SparkSession, sf_dir: str) -> Coord:
    return qty(spark, sf_dir, F.col("l_linestatus") == "F")


def rate(spark: SparkSession, sf_dir: str) -> Coord:
    """(customer, part) -> an integer rating from 1 to 5."""
    li = load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_quantity").join(load(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    shape = (count_of(spark, sf_dir, "customer", "c_custkey"), count_of(spark, sf_dir, "part", "p_partkey"))
    return Coord.from_table(li, [F.col("o_custkey"), F.col("l_partkey")], (1 + F.sum("l_quantity").cast("long") % 5).cast("double"), shape)


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_partkey", "l_quantity", "l_shipdate")
    o = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))


def nn(spark: SparkSession, sf_dir: str) -> Coord:
    """(customer's nation, supplier's nation) -> quantity."""
    s = load(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    rows = _sales(spark, sf_dir).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return Coord.from_table(rows, [F.col("c_nationkey"), F.col("s_nationkey")], F.sum("l_quantity"), (25, 25))


def eu(spark: SparkSession, sf_dir: str) -> Coord:
    """(user, day) -> events."""
    ev = load(spark, sf_dir, "events", "user_id", "ts")
    return Coord.from_table(ev, [F.col("user_id"), F.dayofmonth("ts") - 1], F.count("*").cast("double"), (count_of(spark, sf_dir, "events", "user_id"), 31))


def mp(spark: SparkSession, sf_dir: str) -> Coord:
    """(month since 1995, part) -> quantity."""
    li = load(spark, sf_dir, "lineitem", "l_partkey", "l_quantity", "l_shipdate")
    return Coord.from_table(li, [(F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1, F.col("l_partkey")], F.sum("l_quantity"))


def brand_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tilecomp.relops.queries import index_dimension

    return index_dimension(load(spark, sf_dir, "part", "p_brand"), "p_brand").withColumnsRenamed({"p_brand": "pb", "dimension_index": "bi"})


def t3(spark: SparkSession, sf_dir: str) -> Coord:
    """(customer's nation, brand, month) -> quantity."""
    p = load(spark, sf_dir, "part", "p_partkey", "p_brand").join(brand_index(spark, sf_dir), F.col("p_brand") == F.col("pb"))
    rows = _sales(spark, sf_dir).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return Coord.from_table(rows, [F.col("c_nationkey"), F.col("bi"), (F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1], F.sum("l_quantity"))


def emb(spark: SparkSession, sf_dir: str) -> RowMatrix:
    df = load(spark, sf_dir, "embeddings", "vec_id", "embedding").select(F.col("vec_id").alias("i0"), F.col("embedding").alias("vector"))
    return RowMatrix(df, (count_of(spark, sf_dir, "embeddings", "vec_id"), 64))


def vector(spark: SparkSession, sf_dir: str, table: str, key: str, value: Column) -> Coord:
    df = load(spark, sf_dir, table).select(F.col(key).cast("long").alias("i0"), value.alias("v"))
    return Coord(df, (count_of(spark, sf_dir, table, key),))


def synthetic(spark: SparkSession, n: int, m: int, side: int) -> Tiled:
    """A dense matrix with values in [0, 10) by a formula that any engine can repeat."""
    return fill(spark, (n, m), side, lambda i, j: ((7919 * i + 104729 * j) % 101) / 10)


def dense(spark: SparkSession, sf_dir: str, cols: int, side: int) -> Tiled:
    """A row for each customer and a value in [0, 10) in every column, by the synthetic formula and the customer's nation."""
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    pairs = c.select(F.col("c_custkey").alias("i0"), "c_nationkey", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(cols - 1).cast("long"))).alias("i1"))
    pairs = pairs.select("i0", "i1", (((7919 * F.col("i0") + 104729 * F.col("i1") + F.col("c_nationkey")) % 101) / 10).alias("v"))
    return Tiled.build(pairs, (count_of(spark, sf_dir, "customer", "c_custkey"), cols), side)


def factors(spark: SparkSession, rows: int, cols: int, k: int, side: int) -> tuple[Tiled, Tiled]:
    """Starting factors by formula, in [0, 1)."""
    p = fill(spark, (rows, k), side, lambda i, r: ((31 * i + 17 * r) % 97) / 97)
    q = fill(spark, (cols, k), side, lambda j, r: ((13 * j + 29 * r) % 97) / 97)
    return p, q


@cache
def sizes(n: int = 5, top: int = 1000) -> tuple[int, ...]:
    """Sizes of a sweep, evenly spaced."""
    return tuple(top * (k + 1) // n for k in range(n))
