"""Registered queries that read whole tables, against their SQL in DuckDB."""

import duckdb
import pytest

from tilecomp.relops.queries import ORACLE_SQL, QUERIES
from tilecomp.workloads import oracles
from tilecomp.workloads import queries as methods


def oracle(sf, name, *tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return con.execute(ORACLE_SQL[name]).fetchall()


def test_product_over_all_parts(spark, sf):
    got = sorted(tuple(r) for r in QUERIES["monoid_prod_by_part"](spark, sf).collect())
    assert got == sorted(oracle(sf, "monoid_prod_by_part", "lineitem"))
    assert len(got) == spark.read.parquet(f"{sf}/lineitem.parquet").select("l_partkey").distinct().count() > 50


@pytest.mark.parametrize("name", ["union", "union_all", "intersect", "intersect_all", "except", "except_all"])
def test_sets_of_whole_tables(spark, sf, name):
    got = sorted(tuple(r) for r in QUERIES[f"set_{name}_keys"](spark, sf).collect())
    assert got == sorted(oracle(sf, f"set_{name}_keys", "lineitem", "orders")) != []


@pytest.mark.parametrize("name", ["range_source", "pairs_source", "index_arithmetic_negative"])
def test_sources_are_as_large_as_their_table(spark, sf, name):
    got = sorted(tuple(r) for r in QUERIES[name](spark, sf).collect())
    assert got == sorted(oracle(sf, name, "orders"))
    assert len(got) == spark.read.parquet(f"{sf}/orders.parquet").count()


@pytest.mark.parametrize("name", ["synthetic_add", "synthetic_matmul"])
def test_dense_arrays_come_from_a_table(spark, sf, name):
    con = duckdb.connect()
    con.execute(f"create view customer as select * from read_parquet('{sf}/customer.parquet')")
    got = sorted(tuple(r) for r in methods.QUERIES[name](spark, sf).collect())
    want = sorted(con.execute(oracles.METHODS[name]).fetchall())
    assert [r[:2] for r in got] == [r[:2] for r in want]
    assert [r[2] for r in got] == pytest.approx([r[2] for r in want])
    assert len(got) == 16 * (16 if name == "synthetic_matmul" else spark.read.parquet(f"{sf}/customer.parquet").count())
