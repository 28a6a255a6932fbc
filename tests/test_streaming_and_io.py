"""Streams against batches, the array store, baselines, entry points."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilecomp import streaming
from tilecomp.baselines import block_matrix, rdd
from tilecomp.io import store
from tilecomp.measures import count_exchanges, time_plan
from tilecomp.relops.queries import index_dimension
from tilecomp.storage import Coord
from tilecomp.storage.arrays import from_numpy


@pytest.fixture
def events(spark, tmp_path):
    src = spark.read.parquet("/root/testdata/sf0.001/events.parquet")
    src.repartition(3).write.parquet(str(tmp_path / "in"))
    return src.withColumn("ts", F.col("ts").cast("timestamp")), str(tmp_path / "in"), str(tmp_path)


def rows(df):
    return sorted(map(str, df.collect()))


def test_windows_of_a_stream_equal_the_batch(spark, events):
    batch, folder, tmp = events
    stream = streaming.event_stream(spark, folder)
    for name, make in (("tumbling", lambda s: streaming.user_window_counts(s)), ("sliding", lambda s: streaming.user_window_counts(s, "2 hours", "1 hour")), ("sessions", streaming.with_sessions)):
        streaming.run_to_table(make(stream).select("user_id", "begins", "n"), f"got_{name}", f"{tmp}/{name}", "complete")
        assert rows(spark.table(f"got_{name}")) == rows(make(batch).select("user_id", "begins", "n"))


def test_stream_dedup_and_enrichment(spark, events):
    batch, folder, tmp = events
    batch.withColumn("ts", F.col("ts").cast("timestamp_ntz")).limit(50).write.mode("append").parquet(folder)
    streaming.run_to_table(streaming.deduplicated(streaming.event_stream(spark, folder, "400 days"), "event_id").select("event_id"), "got_ids", f"{tmp}/dedup")
    assert rows(spark.table("got_ids")) == rows(batch.select("event_id"))
    weights = spark.createDataFrame([(k, k * 2.0) for k in range(5)], "user_id long, w double")
    streaming.run_to_table(streaming.enriched(streaming.event_stream(spark, folder), weights, "user_id").select("user_id", "w"), "got_w", f"{tmp}/enrich")
    assert spark.table("got_w").where("user_id < 5 and w <> user_id * 2").count() == 0


def test_row_sums_folded_batch_by_batch(spark, events):
    batch, folder, tmp = events
    sums = {}

    def fold(df, _):
        for r in df.groupBy("user_id").agg(F.sum("value").alias("v")).collect():
            sums[r.user_id] = sums.get(r.user_id, 0.0) + r.v

    streaming.run_to_table(streaming.event_stream(spark, folder), "", f"{tmp}/fold", fold=fold)
    want = {r.user_id: r.v for r in batch.groupBy("user_id").agg(F.sum("value").alias("v")).collect()}
    assert sums.keys() == want.keys() and all(abs(sums[k] - want[k]) < 1e-6 for k in sums)


def test_tile_updates_keep_running_cells(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    rows_ = [(i, j, float(k)) for k, (i, j) in enumerate([(0, 0), (5, 7), (0, 0), (2, 3), (5, 7)])]
    spark.createDataFrame(rows_, "i long, j long, delta double").write.parquet(str(tmp_path / "u"))
    updates = spark.readStream.schema("i long, j long, delta double").parquet(str(tmp_path / "u"))
    streaming.run_to_table(streaming.tile_updates(updates, 4), "got_cells", str(tmp_path / "c"), "update")
    assert {(r.i, r.j): r.v for r in spark.table("got_cells").collect()} == {(0, 0): 2.0, (5, 7): 5.0, (2, 3): 3.0}


def test_bucketed_arrays_join_without_a_shuffle(spark):
    t = from_numpy(spark, np.arange(64.0).reshape(8, 8), 2)
    store.save_array(t, "tilecomp_a", 4)
    store.save_array(t, "tilecomp_b", 4)
    a, b = store.load_array(spark, "tilecomp_a"), store.load_array(spark, "tilecomp_b")
    assert a.dims == (8, 8) and a.side == 2 and a.complete
    from tilecomp.linalg import add

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        both = add(a, b)
        assert count_exchanges(both.df) == 0
        assert np.array_equal(both.to_numpy(), 2 * t.to_numpy())
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    for name in ("tilecomp_a", "tilecomp_b"):
        spark.sql(f"drop table {name}")


def test_triples(spark, tmp_path):
    c = Coord(spark.createDataFrame([(0, 1, 2.5), (3, 0, -1.0)], "i0 long, i1 long, v double"), (4, 2))
    store.write_triples(c, str(tmp_path / "t"))
    back = store.read_triples(spark, str(tmp_path / "t"))
    assert back.dims == (4, 2) and rows(back.lift()) == rows(c.lift())


def test_baselines_agree_with_numpy(spark):
    x, y = np.arange(15.0).reshape(5, 3), np.arange(12.0).reshape(3, 4)
    a, b = from_numpy(spark, x, 2), from_numpy(spark, y, 2)
    as_array = lambda df, shape: np.array([[{(r.i0, r.i1): r.v for r in df.collect()}[i, j] for j in range(shape[1])] for i in range(shape[0])])
    assert np.array_equal(as_array(block_matrix.multiply(a, b), (5, 4)), x @ y)
    assert np.array_equal(as_array(block_matrix.add(a, a), (5, 3)), 2 * x)
    assert np.array_equal(as_array(block_matrix.transpose(a), (3, 5)), x.T)
    assert np.array_equal(rdd.matmul(a, b).to_numpy(), x @ y)
    assert np.array_equal(rdd.cogroup_matmul(a, b).to_numpy(), x @ y)


def test_large_dimensions_are_indexed_in_two_passes(spark, monkeypatch):
    from tilecomp.relops import queries

    monkeypatch.setattr(queries, "SMALL_DIMENSION", 3)
    df = spark.createDataFrame([(c,) for c in "hgfedcbaabc"] + [(None,)], "k string")
    assert sorted(map(tuple, index_dimension(df, "k").collect())) == [(c, i) for i, c in enumerate("abcdefgh")]


def test_entry_and_registry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())
    assert time_plan(lambda: spark.range(10), 2)["reps"] == 2
