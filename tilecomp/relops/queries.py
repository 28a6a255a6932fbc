"""Scans, joins, aggregates, windows, sets, functions and UDFs that prepare or consume arrays, each with its SQL."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
SMALL_DIMENSION = 100_000


def op(sql: str | None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def index_dimension(df: DataFrame, column: str) -> DataFrame:
    """A dense zero-based index of a column's distinct values in order.

    A few values are ranked in one window. More are sorted by range into
    partitions whose sizes give each partition's first index: two passes, and no
    task holds them all.
    """
    values = df.select(column).where(F.col(column).isNotNull()).distinct()
    if values.limit(SMALL_DIMENSION + 1).count() <= SMALL_DIMENSION:
        return values.select(column, (F.row_number().over(Window.orderBy(column)) - 1).cast("long").alias("dimension_index"))
    from tilecomp.io.store import written_table

    ranged = written_table(values.repartitionByRange(column).withColumn("part", F.spark_partition_id()), "dimension")
    first = ranged.groupBy("part").agg(F.count("*").alias("n"))
    first = first.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy("part").orderBy(column)) - 1
    return ranged.withColumn("r", inside).join(first, "part").select(column, (F.col("before") + F.col("r")).cast("long").alias("dimension_index"))


def _folder(spark: SparkSession, name: str) -> str:
    from tilecomp.io.store import shared_dir

    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


# scans, sources, sinks


@op("select l_partkey, l_quantity from lineitem where l_shipdate >= timestamp '1996-01-01' and l_shipdate < timestamp '1996-02-01'")
def scan_parquet(spark, d):
    li = load(spark, d, "lineitem")
    return li.where((F.col("l_shipdate") >= F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.lit("1996-02-01").cast("timestamp_ntz"))).select("l_partkey", "l_quantity")


def _round_trip(fmt: str, sql: str):
    def run(spark, d):
        cells = load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j")).agg(F.sum("l_quantity").alias("v"))
        path = _folder(spark, fmt)
        cells.write.format(fmt).save(path)
        return spark.read.format(fmt).schema("i long, j long, v double").load(path)

    QUERIES[f"scan_{fmt}_roundtrip"], ORACLE_SQL[f"scan_{fmt}_roundtrip"] = run, sql


for _fmt in ("csv", "json", "orc"):
    _round_trip(_fmt, "select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2")


@op("select cast(i as bigint) i from (select unnest(range((select coalesce(max(o_orderkey) + 1, 0) from orders))) i) z")
def range_source(spark, d):
    """Every index of a dimension, whether an order has it or not."""
    top = load(spark, d, "orders", "o_orderkey").agg(F.max("o_orderkey")).first()[0]
    return spark.range(0 if top is None else top + 1).select(F.col("id").alias("i"))


@op("select o_orderkey i, cast(o_orderkey as double) * o_orderkey v from orders")
def pairs_source(spark, d):
    """Pairs of an index and a value as they lie in a table."""
    return load(spark, d, "orders", "o_orderkey").select(F.col("o_orderkey").alias("i"), (F.col("o_orderkey").cast("double") * F.col("o_orderkey")).alias("v"))


@op("select p_brand, cast(row_number() over (order by p_brand) - 1 as bigint) dimension_index from (select distinct p_brand from part) z")
def dimension_index(spark, d):
    return index_dimension(load(spark, d, "part", "p_brand"), "p_brand")


# projection, filters


@op("select o_orderkey, round(o_totalprice * 0.9, 4) net, o_orderkey % 7 bucket from orders")
def project_expr(spark, d):
    return load(spark, d, "orders").select("o_orderkey", F.round(F.col("o_totalprice") * 0.9, 4).alias("net"), (F.col("o_orderkey") % 7).alias("bucket"))


@op("select p_partkey from part where (p_size between 10 and 20 and p_brand in ('Brand#11','Brand#22','Brand#33') or p_type like '%A%') and p_name is not null and not p_size = 15")
def filter_predicates(spark, d):
    p = load(spark, d, "part")
    return p.where((F.col("p_size").between(10, 20) & F.col("p_brand").isin("Brand#11", "Brand#22", "Brand#33") | F.col("p_type").like("%A%")) & F.col("p_name").isNotNull() & ~(F.col("p_size") == 15)).select("p_partkey")


@op("select c_custkey, case when c_acctbal < 0 then 'debt' when c_acctbal < 5000 then 'low' else 'high' end band, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') segment from customer")
def conditional_expr(spark, d):
    band = F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "low").otherwise("high")
    return load(spark, d, "customer").select("c_custkey", band.alias("band"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"))


@op("select distinct c_nationkey, c_mktsegment from customer")
def distinct_rows(spark, d):
    return load(spark, d, "customer").select("c_nationkey", "c_mktsegment").distinct()


@op("with q as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select i, j, v from q where i >= 64 and i < 128")
def slice_pruned(spark, d):
    from tilecomp.workloads import catalog as cat

    t = cat.tiled(cat.qty(spark, d), 64)
    return t.with_df(t.df.where("t0 = 1")).lift().select(F.col("i0").alias("i"), F.col("i1").alias("j"), "v")


# joins

_INNER = "select n_name, count(*) as n, sum(c_acctbal * 0 + 1) as ones from customer join nation on c_nationkey = n_nationkey group by n_name"


def _inner(hint: str | None):
    def run(spark, d):
        n = load(spark, d, "nation", "n_nationkey", "n_name")
        n = n if hint is None else n.hint(hint)
        c = load(spark, d, "customer", "c_nationkey", "c_acctbal")
        return c.join(n, c.c_nationkey == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("n"), F.sum(F.col("c_acctbal") * 0 + 1).alias("ones"))

    return run


for _name, _hint in (("join_inner", None), ("join_broadcast", "broadcast"), ("join_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    QUERIES[_name], ORACLE_SQL[_name] = _inner(_hint), _INNER


@op("with a as (select l_partkey i, sum(l_quantity) v from lineitem where l_returnflag='A' group by 1), b as (select l_partkey i, sum(l_quantity) v from lineitem where l_returnflag='R' group by 1) select coalesce(a.i, b.i) i, coalesce(a.v, 0) + coalesce(b.v, 0) v from a full outer join b on a.i = b.i")
def join_full_outer_add(spark, d):
    li = load(spark, d, "lineitem")
    part = lambda flag, i, v: li.where(F.col("l_returnflag") == flag).groupBy(F.col("l_partkey").alias(i)).agg(F.sum("l_quantity").alias(v))
    a, b = part("A", "ai", "av"), part("R", "bi", "bv")
    return a.join(b, F.col("ai") == F.col("bi"), "full").select(F.coalesce("ai", "bi").alias("i"), (F.coalesce("av", F.lit(0.0)) + F.coalesce("bv", F.lit(0.0))).alias("v"))


@op("select c_custkey, count(o_orderkey) as n from customer left join orders on c_custkey = o_custkey group by 1")
def join_left_outer(spark, d):
    c, o = load(spark, d, "customer", "c_custkey"), load(spark, d, "orders", "o_custkey", "o_orderkey")
    return c.join(o, c.c_custkey == o.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@op("select count(*) as n, count(o_orderkey) as matched from orders right join customer on c_custkey = o_custkey")
def join_right_outer(spark, d):
    c, o = load(spark, d, "customer", "c_custkey"), load(spark, d, "orders", "o_custkey", "o_orderkey")
    return o.join(c, c.c_custkey == o.o_custkey, "right").agg(F.count("*").alias("n"), F.count("o_orderkey").alias("matched"))


@op("select p_partkey from part where exists (select 1 from lineitem where l_partkey = p_partkey and l_quantity > 49)")
def join_semi(spark, d):
    li = load(spark, d, "lineitem").where("l_quantity > 49")
    return load(spark, d, "part", "p_partkey").join(li, F.col("p_partkey") == F.col("l_partkey"), "left_semi")


@op("select p_partkey from part where not exists (select 1 from lineitem where l_partkey = p_partkey and l_quantity > 49)")
def join_anti(spark, d):
    li = load(spark, d, "lineitem").where("l_quantity > 49")
    return load(spark, d, "part", "p_partkey").join(li, F.col("p_partkey") == F.col("l_partkey"), "left_anti")


@op("select a.r_name l, b.r_name r from region a, region b where a.r_regionkey <= b.r_regionkey")
def join_theta(spark, d):
    r = load(spark, d, "region")
    a, b = r.toDF("ak", "l"), r.toDF("bk", "r")
    return a.join(b, F.col("ak") <= F.col("bk")).select("l", "r")


@op("select a.p_partkey i, count(*) as n from part a join part b on b.p_retailprice between a.p_retailprice - 1 and a.p_retailprice + 1 group by 1")
def join_range_band(spark, d):
    """Bands as wide as the range: each left row looks into three of them."""
    p = load(spark, d, "part", "p_partkey", "p_retailprice")
    a = p.select(F.col("p_partkey").alias("i"), F.col("p_retailprice").alias("x"), F.explode(F.array(*(F.floor(F.col("p_retailprice") / 2) + k for k in (-1, 0, 1)))).alias("band"))
    b = p.select(F.col("p_retailprice").alias("y"), F.floor(F.col("p_retailprice") / 2).alias("band"))
    return a.join(b, "band").where(F.col("y").between(F.col("x") - 1, F.col("x") + 1)).groupBy("i").agg(F.count("*").alias("n"))


@op("select event_id, (select max(b.event_id) from events b where b.user_id = a.user_id and b.event_type = 'click' and b.ts <= a.ts) last_click from events a where a.event_type = 'purchase'")
def join_asof(spark, d):
    """The latest click at or before each purchase: one window over both kinds by user."""
    e = load(spark, d, "events", "event_id", "ts", "user_id", "event_type").where("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)
    last = F.max(F.when(F.col("event_type") == "click", F.col("event_id"))).over(w)
    return e.withColumn("last_click", last).where("event_type = 'purchase'").select("event_id", "last_click")


@op("select a.event_id, count(*) as near from events a join events b on a.user_id = b.user_id and b.ts between a.ts and a.ts + interval 1 hour and a.event_id <> b.event_id group by 1")
def join_interval(spark, d):
    """Hours are buckets: each event looks into its own and the next."""
    e = load(spark, d, "events", "event_id", "ts", "user_id").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    hour = 3600 * 1000000
    a = e.select("event_id", F.col("user_id").alias("u"), F.col("s").alias("a"), F.explode(F.array(F.expr(f"s div {hour}"), F.expr(f"s div {hour} + 1"))).alias("bucket"))
    b = e.select(F.col("event_id").alias("other"), F.col("user_id").alias("bu"), F.col("s").alias("b"), F.expr(f"s div {hour}").alias("b_bucket"))
    met = a.join(b, (F.col("u") == F.col("bu")) & (F.col("bucket") == F.col("b_bucket"))).where(F.col("b").between(F.col("a"), F.col("a") + hour) & (F.col("event_id") != F.col("other")))
    return met.groupBy("event_id").agg(F.count("*").alias("near"))


@op("select count(*) as descents from orders a join orders b on b.o_orderkey = a.o_orderkey + 1 where b.o_orderdate < a.o_orderdate")
def self_join_adjacent(spark, d):
    o = load(spark, d, "orders", "o_orderkey", "o_orderdate")
    a, b = o.toDF("ak", "ad"), o.select((F.col("o_orderkey") - 1).alias("bk"), F.col("o_orderdate").alias("bd"))
    return a.join(b, F.col("ak") == F.col("bk")).where("bd < ad").agg(F.count("*").alias("descents"))


@op("select cast(c_nationkey as bigint) i, p_brand, cast((extract(year from l_shipdate)-1995)*12 + extract(month from l_shipdate)-1 as bigint) k, sum(l_quantity) v from lineitem join orders on l_orderkey=o_orderkey join customer on o_custkey=c_custkey join part on l_partkey=p_partkey group by 1,2,3")
def star_join_tensor(spark, d):
    li = load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_quantity", "l_shipdate")
    o, c = load(spark, d, "orders", "o_orderkey", "o_custkey"), load(spark, d, "customer", "c_custkey", "c_nationkey")
    p = load(spark, d, "part", "p_partkey", "p_brand")
    rows = li.join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(p, li.l_partkey == p.p_partkey)
    month = ((F.year("l_shipdate") - 1995) * 12 + F.month("l_shipdate") - 1).cast("long")
    return rows.groupBy(F.col("c_nationkey").cast("long").alias("i"), "p_brand", month.alias("k")).agg(F.sum("l_quantity").alias("v"))


@op("select cast(n_nationkey as bigint) i, cast(k as bigint) k from nation, lateral (select unnest(range(n_nationkey - 1, n_nationkey + 2)) k) z where k >= 0 and k < 25")
def lateral_neighbours(spark, d):
    n = load(spark, d, "nation", "n_nationkey")
    n.createOrReplaceTempView("tilecomp_nation")
    return spark.sql("select cast(n_nationkey as bigint) i, cast(k as bigint) k from tilecomp_nation, lateral (select explode(sequence(n_nationkey - 1, n_nationkey + 1)) k) where k >= 0 and k < 25")


@op("with qty as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select x.j i, y.j j, sum(x.v*y.v) v from qty x join qty y on x.i=y.i group by 1,2")
def cogroup_gbj(spark, d):
    from tilecomp.workloads.queries import QUERIES as methods

    return methods["matmul_gbj"](spark, d)


# aggregation

_NN = "select cast(l_partkey % 25 as bigint) k, l_quantity v, l_orderkey ok from lineitem"
_MONOIDS = {
    "sum": (lambda: F.sum("v"), "sum(v)"),
    "count": (lambda: F.count("v"), "count(v)"),
    "min": (lambda: F.min("v"), "min(v)"),
    "max": (lambda: F.max("v"), "max(v)"),
    "avg": (lambda: F.round(F.avg("v"), 6), "round(avg(v), 6)"),
    "all": (lambda: F.bool_and(F.col("v") > 0), "bool_and(v > 0)"),
    "any": (lambda: F.bool_or(F.col("v") > 49), "bool_or(v > 49)"),
    "bitand": (lambda: F.bit_and(F.col("v").cast("long") + 64), "bit_and(cast(v as bigint) + 64)"),
    "bitor": (lambda: F.bit_or(F.col("v").cast("long")), "bit_or(cast(v as bigint))"),
    "bitxor": (lambda: F.bit_xor(F.col("v").cast("long")), "bit_xor(cast(v as bigint))"),
}


def _monoid(column):
    def run(spark, d):
        return load(spark, d, "lineitem").select((F.col("l_partkey") % 25).alias("k"), F.col("l_quantity").alias("v")).groupBy("k").agg(column().alias("v"))

    return run


for _name, (_column, _sql) in _MONOIDS.items():
    QUERIES[f"monoid_{_name}"], ORACLE_SQL[f"monoid_{_name}"] = _monoid(_column), f"select k, {_sql} v from ({_NN}) z group by k"


@op("select l_partkey k, round(product(1 + l_discount / 100), 6) v from lineitem group by 1")
def monoid_prod_by_part(spark, d):
    """A part has few rows, so no product overflows as the table grows."""
    return load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("k")).agg(F.round(F.product(1 + F.col("l_discount") / 100), 6).alias("v"))


@op("select o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') as orders from orders group by 1")
def lift_to_list(spark, d):
    return load(spark, d, "orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("orders"))


@op("select count(distinct l_partkey) parts, count(distinct l_suppkey) suppliers from lineitem")
def count_distinct(spark, d):
    return load(spark, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@op("with q as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select i, j, v from (select *, row_number() over (partition by i order by v desc, j) r from q) z where r = 1")
def argmax_by_row(spark, d):
    q = load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j")).agg(F.sum("l_quantity").alias("v"))
    best = q.groupBy("i").agg(F.max_by(F.struct("j", "v"), F.struct("v", -F.col("j"))).alias("b"))
    return best.select("i", "b.j", "b.v")


@op("select l_returnflag, round(stddev_samp(l_quantity),4) sd, round(var_pop(l_quantity),4) vp, round(corr(l_quantity, l_extendedprice),4) c, round(covar_pop(l_quantity, l_discount),4) cv, quantile_cont(l_quantity, 0.5) med from lineitem group by 1")
def column_stats(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(
        F.round(F.stddev_samp("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("c"),
        F.round(F.covar_pop("l_quantity", "l_discount"), 4).alias("cv"), F.percentile("l_quantity", F.lit(0.5)).alias("med"),
    )


_SALES = "lineitem join part on l_partkey = p_partkey"


def _marginal(kind: str):
    def run(spark, d):
        df = load(spark, d, "lineitem").join(load(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
        if kind == "sets":
            df.createOrReplaceTempView("tilecomp_sales")
            return spark.sql("select p_brand, l_returnflag, sum(l_quantity) v from tilecomp_sales group by grouping sets ((p_brand), (l_returnflag), ())")
        return getattr(df, kind)("p_brand", "l_returnflag").agg(F.sum("l_quantity").alias("v"))

    return run


for _name, _kind, _sql in (("rollup_tensor", "rollup", "rollup(p_brand, l_returnflag)"), ("cube_marginals", "cube", "cube(p_brand, l_returnflag)"), ("grouping_sets_marginals", "sets", "grouping sets ((p_brand), (l_returnflag), ())")):
    QUERIES[_name], ORACLE_SQL[_name] = _marginal(_kind), f"select p_brand, l_returnflag, sum(l_quantity) v from {_SALES} group by {_sql}"


@op("select user_id, cast(count(*) filter (event_type='click') as bigint) click, cast(count(*) filter (event_type='purchase') as bigint) purchase from events group by 1")
def pivot_matrix(spark, d):
    out = load(spark, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1)))
    return out.na.fill(0).select("user_id", F.col("click").cast("long").alias("click"), F.col("purchase").cast("long").alias("purchase"))


@op("select p_partkey, 'size' as name, cast(p_size as double) as v from part union all select p_partkey, 'price', p_retailprice from part")
def unpivot_matrix(spark, d):
    p = load(spark, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price"))
    return p.unpivot("p_partkey", ["size", "price"], "name", "v")


@op("select o_custkey, count(*) as n, cast(sum(case when o_orderstatus='F' then 1 else 0 end) as bigint) as finished from orders group by 1 having count(*) > 8")
def having_filter(spark, d):
    g = load(spark, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum(F.when(F.col("o_orderstatus") == "F", 1).otherwise(0)).cast("long").alias("finished"))
    return g.where("n > 8")


@op("select cast(0 as double) as v")
def empty_identity(spark, d):
    from tilecomp.plan import comp

    rows = load(spark, d, "lineitem", "l_partkey", "l_quantity").where("l_partkey < 0")
    return comp("sum[ q for (p, q) in L ]", spark, L=rows).select(F.col("v").cast("double").alias("v"))


# windows, sort, sets


@op("select s_suppkey, rank() over (partition by s_nationkey order by s_acctbal desc) rk, dense_rank() over (partition by s_nationkey order by s_acctbal desc) dr, row_number() over (partition by s_nationkey order by s_acctbal desc, s_suppkey) rn, ntile(3) over (partition by s_nationkey order by s_acctbal desc, s_suppkey) nt, round(percent_rank() over (partition by s_nationkey order by s_acctbal desc), 6) pr from supplier")
def window_rank(spark, d):
    w = Window.partitionBy("s_nationkey").orderBy(F.col("s_acctbal").desc())
    u = w.orderBy(F.col("s_acctbal").desc(), "s_suppkey")
    cols = {"rk": F.rank().over(w), "dr": F.dense_rank().over(w), "rn": F.row_number().over(u), "nt": F.ntile(3).over(u)}
    return load(spark, d, "supplier").select("s_suppkey", *(c.cast("long").alias(k) for k, c in cols.items()), F.round(F.percent_rank().over(w), 6).alias("pr"))


@op("select o_orderkey, lag(o_orderkey) over w p, lead(o_orderkey) over w n, first_value(o_orderkey) over w f from orders window w as (partition by o_custkey order by o_orderkey)")
def window_lead_sorted(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return load(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("p"), F.lead("o_orderkey").over(w).alias("n"), F.first("o_orderkey").over(w).alias("f"))


@op("select l_orderkey, l_linenumber, l_partkey, sum(l_quantity) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice rows unbounded preceding) v from lineitem")
def window_running_sum(spark, d):
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.sum("l_quantity").over(w).alias("v"))


@op("select user_id, d, round(avg(n) over (partition by user_id order by d rows between 1 preceding and 1 following), 4) v from (select user_id, cast(extract(day from ts) as bigint) d, count(*) n from events group by 1,2) z")
def window_moving_avg(spark, d):
    g = load(spark, d, "events").groupBy("user_id", F.dayofmonth("ts").cast("long").alias("d")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("user_id").orderBy("d").rowsBetween(-1, 1)
    return g.select("user_id", "d", F.round(F.avg("n").over(w), 4).alias("v"))


@op("with q as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select * from q order by v desc, i, j limit 50")
def topk_cells(spark, d):
    q = load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j")).agg(F.sum("l_quantity").alias("v"))
    return q.orderBy(F.col("v").desc(), "i", "j").limit(50)


@op("with q as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select i, j, v from (select *, row_number() over (partition by i order by v desc, j) r from q) z where r <= 3")
def topk_per_row(spark, d):
    q = load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j")).agg(F.sum("l_quantity").alias("v"))
    r = F.row_number().over(Window.partitionBy("i").orderBy(F.col("v").desc(), "j"))
    return q.withColumn("r", r).where("r <= 3").select("i", "j", "v")


def _key_sets(method: str):
    """Set queries over whole tables; their keys differ by themselves and repeat."""

    def run(spark, d):
        x = load(spark, d, "lineitem").select(F.col("l_partkey").alias("k"))
        y = load(spark, d, "orders").select(F.col("o_custkey").alias("k"))
        return getattr(x, method)(y)

    return run


for _name, _method, _sql in (("union_all", "unionAll", "union all"), ("intersect", "intersect", "intersect"), ("intersect_all", "intersectAll", "intersect all"), ("except", "subtract", "except"), ("except_all", "exceptAll", "except all")):
    QUERIES[f"set_{_name}_keys"] = _key_sets(_method)
    ORACLE_SQL[f"set_{_name}_keys"] = f"select l_partkey k from lineitem {_sql} select o_custkey from orders"


@op("select l_partkey k from lineitem union select o_custkey from orders")
def set_union_keys(spark, d):
    return _key_sets("union")(spark, d).distinct()


# functions


@op("select p_partkey, round(sqrt(p_size) + ln(p_size) + exp(-p_size) + sin(p_size) + cos(p_size), 6) f, round(pow(p_size, 1.5), 6) p, sign(p_size - 25) s, floor(p_retailprice / 7) fl, ceil(p_retailprice / 7) ce, greatest(p_size, 25) g, least(p_size, 25) l, abs(p_size - 25) a from part")
def math_functions(spark, d):
    x, y = F.col("p_size"), F.col("p_retailprice") / 7
    return load(spark, d, "part").select(
        "p_partkey", F.round(F.sqrt(x) + F.ln(x) + F.exp(-x) + F.sin(x) + F.cos(x), 6).alias("f"), F.round(F.pow(x, F.lit(1.5)), 6).alias("p"), F.signum(x - 25).cast("int").alias("s"),
        F.floor(y).cast("double").alias("fl"), F.ceil(y).cast("double").alias("ce"), F.greatest(x, F.lit(25)).alias("g"), F.least(x, F.lit(25)).alias("l"), F.abs(x - 25).alias("a"),
    )


@op("select cast(i as bigint) i, cast(floor(i / 7.0) as bigint) q, cast(i - 7 * floor(i / 7.0) as bigint) m from (select o_custkey - o_orderkey i from orders) z")
def index_arithmetic_negative(spark, d):
    """Offsets of orders' keys from their customers', most of them negative."""
    from tilecomp.plan import comp

    offsets = load(spark, d, "orders").select((F.col("o_custkey") - F.col("o_orderkey")).alias("i"))
    return comp("bag[ (i, i // 7, i % 7) for i in S ]", spark, S=offsets).toDF("i", "q", "m")


@op("select p_partkey, length(p_name) n, lower(p_brand) lo, upper(substr(p_name, 1, 3)) up, replace(p_type, 'A', 'b') re, string_split(p_brand, '#')[2] num, trim('  ' || p_type || ' ') tr, concat_ws('-', p_brand, p_type) cw, cast(levenshtein(p_brand, 'Brand#11') as bigint) le from part")
def string_functions(spark, d):
    return load(spark, d, "part").select(
        "p_partkey", F.length("p_name").cast("long").alias("n"), F.lower("p_brand").alias("lo"), F.upper(F.substring("p_name", 1, 3)).alias("up"), F.replace("p_type", F.lit("A"), F.lit("b")).alias("re"),
        F.split("p_brand", "#")[1].alias("num"), F.trim(F.concat(F.lit("  "), "p_type", F.lit(" "))).alias("tr"), F.concat_ws("-", "p_brand", "p_type").alias("cw"), F.levenshtein("p_brand", F.lit("Brand#11")).cast("long").alias("le"),
    )


@op("select o_orderkey, date_trunc('month', o_orderdate)::timestamp m, cast(extract(year from o_orderdate) as bigint) y, cast(date_diff('day', timestamp '1995-01-01', o_orderdate) as bigint) dd, cast(extract(dow from o_orderdate) as bigint) dw from orders")
def date_functions(spark, d):
    o = F.col("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.date_trunc("month", o).cast("timestamp_ntz").alias("m"), F.year(o).cast("long").alias("y"), F.datediff(o, F.lit("1995-01-01")).cast("long").alias("dd"), (F.dayofweek(o) - 1).cast("long").alias("dw"))


@op("select user_id i, cast(date_diff('day', timestamp '2024-01-01', ts) as bigint) j, count(*) v from events group by 1,2")
def event_day_matrix(spark, d):
    day = F.datediff("ts", F.lit("2024-01-01")).cast("long")
    return load(spark, d, "events").groupBy(F.col("user_id").alias("i"), day.alias("j")).agg(F.count("*").alias("v"))


@op("select vec_id, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * x)), 6) sq, cast(len(list_filter(embedding, lambda x: x > 0)) as bigint) pos, cast(embedding[1] as double) first from embeddings")
def array_hof(spark, d):
    e = F.col("embedding").cast("array<double>")
    return load(spark, d, "embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 6).alias("sq"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"), F.element_at(e, 1).alias("first"))


@op("with a as (select l_partkey i,l_suppkey j,sum(l_quantity) v from lineitem where l_returnflag='A' group by 1,2), b as (select l_partkey i,l_suppkey j,sum(l_quantity) v from lineitem where l_linestatus='F' group by 1,2) select coalesce(a.i,b.i) i, coalesce(a.j,b.j) j, coalesce(a.v,0)+coalesce(b.v,0) v from a full outer join b on a.i=b.i and a.j=b.j")
def tile_zip_add_native(spark, d):
    from tilecomp.workloads.queries import QUERIES as methods

    return methods["add_tiled_native"](spark, d)


@op("select user_id, event_type, count(*) n from events group by 1, 2")
def map_functions(spark, d):
    g = load(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    doubled = g.select("user_id", F.transform_values("m", lambda _, v: v * 2).alias("m"))
    return doubled.select("user_id", F.explode("m").alias("event_type", "n")).select("user_id", "event_type", (F.col("n") / 2).cast("long").alias("n"))


@op("select event_id i, cast(json_extract_string(props, '$.k') as bigint) v from events where json_extract_string(props, '$.k') is not null")
def json_props_vector(spark, d):
    e = load(spark, d, "events", "event_id", "props").select(F.col("event_id").alias("i"), F.get_json_object("props", "$.k").cast("long").alias("v"))
    return e.where("v is not null")


@op("select page_id, cast(len(regexp_extract_all(html, '<[a-zA-Z]')) as bigint) tags, cast(len(regexp_extract_all(html, '<p[ >]')) as bigint) paragraphs from pages")
def page_tag_matrix(spark, d):
    return load(spark, d, "pages").select("page_id", F.regexp_count("html", F.lit("<[a-zA-Z]")).cast("long").alias("tags"), F.regexp_count("html", F.lit("<p[ >]")).cast("long").alias("paragraphs"))


@op("select true as near_tenth, true as same_again")
def sample_rows(spark, d):
    """A tenth of the rows by a hash of their key: the same rows in every run, however the table is split."""
    li = load(spark, d, "lineitem", "l_orderkey", "l_linenumber")
    draw = lambda: F.pmod(F.xxhash64("l_orderkey", "l_linenumber", F.lit(7)), F.lit(1 << 20)) < (1 << 20) // 10
    first, second = li.where(draw()).agg(F.count("*").alias("n")), li.repartition(3).where(draw()).agg(F.count("*").alias("m"))
    both = first.crossJoin(second).crossJoin(li.agg(F.count("*").alias("all")))
    return both.select((F.col("n").between(0.08 * F.col("all"), 0.12 * F.col("all"))).alias("near_tenth"), (F.col("n") == F.col("m")).alias("same_again"))


@op("select o_orderkey, md5(o_orderstatus || '|' || cast(o_orderkey as varchar)) h_md5, sha256(cast(o_custkey as varchar)) h_sha, cast(('0x' || substr(md5(cast(o_orderkey as varchar)), 1, 8)) as bigint) % 16 bucket from orders")
def hash_functions(spark, d):
    """Digests and a bucket that any engine gives alike."""
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderstatus")
    bucket = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 8), 16, 10).cast("long") % 16
    return o.select("o_orderkey", F.md5(F.concat("o_orderstatus", F.lit("|"), F.col("o_orderkey").cast("string"))).alias("h_md5"), F.sha2(F.col("o_custkey").cast("string"), 256).alias("h_sha"), bucket.alias("bucket"))


@op("select conv_id i, turn j, cast(sum(length(text)) as bigint) v from conversations group by 1,2")
def conversation_turn_matrix(spark, d):
    return load(spark, d, "conversations").groupBy(F.col("conv_id").alias("i"), F.col("turn").alias("j")).agg(F.sum(F.length("text")).alias("v"))


@op("with w as (select item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) t from benchmark), d as (select distinct item_id, t from w) select t, count(*) as items from d group by t")
def benchmark_term_overlap(spark, d):
    w = load(spark, d, "benchmark").select("item_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"))).alias("t")).distinct()
    return w.groupBy("t").agg(F.count("*").alias("items"))


@op("with w as (select doc_id, unnest(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')) t from documents) select doc_id, t, count(*) as v from w group by 1,2")
def doc_term_matrix(spark, d):
    w = load(spark, d, "documents").select("doc_id", F.explode(F.regexp_extract_all("text", F.lit(r"([^\x20\x09-\x0D]+)"))).alias("t"))
    return w.groupBy("doc_id", "t").agg(F.count("*").alias("v"))


# UDF surface


@op("select l_partkey i, l_suppkey j, sum(l_quantity) * 3 + 1 v from lineitem group by 1,2")
def udf_cell_map(spark, d):
    @F.pandas_udf(T.DoubleType())
    def scale(v: pd.Series) -> pd.Series:
        return v * 3 + 1

    q = load(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j")).agg(F.sum("l_quantity").alias("v"))
    return q.select("i", "j", scale("v").alias("v"))


@op("with q as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select i, round(sqrt(sum(v*v)), 6) v from q group by 1")
def monoid_custom(spark, d):
    """A user's monoid, the length of the hypotenuse, merged in each task before the shuffle."""
    from tilecomp import linalg as la
    from tilecomp.lang.monoids import Monoid, register_monoid
    from tilecomp.workloads import catalog as cat

    register_monoid(Monoid("hypot", 0.0, lambda c: F.sqrt(F.sum(c * c)), lambda a, b: float(np.hypot(a, b)), np.hypot))
    out = la.row_reduce(cat.tiled(cat.qty(spark, d)), "hypot")
    return out.lift().select(F.col("i0").alias("i"), F.round("v", 6).alias("v"))


@op("with nn as (select cast(c_nationkey as bigint) i, cast(s_nationkey as bigint) j, sum(l_quantity) v from lineitem join orders on l_orderkey=o_orderkey join customer on o_custkey=c_custkey join supplier on l_suppkey=s_suppkey group by 1,2) select i, j, v from nn where v > 0")
def udtf_sparsify(spark, d):
    """The lift as a table function for SQL users."""
    from tilecomp import linalg as la
    from tilecomp.workloads import catalog as cat

    @F.udtf(returnType="i bigint, j bigint, v double")
    class Cells:
        def eval(self, cells: list, ti: int, tj: int, side: int, rows: int, cols: int):
            for k, v in enumerate(cells):
                i, j = ti * side + k // side, tj * side + k % side
                if i < rows and j < cols:
                    yield i, j, v

    t = la.densify(cat.tiled(cat.nn(spark, d), 7))
    spark.udtf.register("tilecomp_cells", Cells)
    t.df.createOrReplaceTempView("tilecomp_blocks")
    return spark.sql("select c.i, c.j, c.v from tilecomp_blocks b, lateral tilecomp_cells(b.cells, b.t0, b.t1, 7, 25, 25) c where c.v > 0")


@op("with qty as (select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2) select i, count(*) as n, max(v) as top from qty where j < 5 group by i")
def sql_over_array(spark, d):
    from tilecomp.plan import Session
    from tilecomp.workloads import catalog as cat

    s = Session(spark, 64)
    s.put("M", cat.tiled(cat.qty(spark, d)))
    s.create_view("tilecomp_m", "M")
    return spark.sql("select i0 i, count(*) n, max(v) top from tilecomp_m where i1 < 5 group by i0")


# windows of event time, as batch


@op("select date_trunc('hour', ts)::timestamp w, event_type, count(*) n from events group by 1,2")
def events_tumbling(spark, d):
    e = load(spark, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "1 hour"), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("w"), "event_type", "n")


@op("select w::timestamp w, count(*) n from (select unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) w from events) z group by 1")
def events_sliding(spark, d):
    e = load(spark, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("t", "2 hours", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("w"), "n")


@op("select user_id, min(ts) as begins, count(*) as n from (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) s from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 6 hour then 0 else 1 end new from events) a) b group by user_id, s")
def events_session(spark, d):
    e = load(spark, d, "events").withColumn("t", F.col("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("t", "6 hours")).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("begins"), "n")
