"""Structured Streaming over event files."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, folder: str, delay: str = "1 hour") -> DataFrame:
    """Parquet files of events as a stream with a watermark; ``ts`` becomes a timestamp, which watermarks need."""
    df = spark.readStream.schema(EVENTS).parquet(folder)
    return df.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def user_window_counts(stream: DataFrame, length: str = "1 hour", step: str | None = None) -> DataFrame:
    """The (user, window) matrix: tumbling, or sliding if a step is given."""
    w = F.window("ts", length, step) if step else F.window("ts", length)
    return stream.groupBy(w, "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("v")).select("user_id", F.col("window.start").alias("begins"), "n", "v")


def with_sessions(stream: DataFrame, gap: str = "6 hours") -> DataFrame:
    return stream.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("begins"), "n")


def deduplicated(stream: DataFrame, *keys: str) -> DataFrame:
    """Later copies within the watermark go."""
    return stream.dropDuplicatesWithinWatermark(list(keys))


def enriched(stream: DataFrame, vector: DataFrame, key: str) -> DataFrame:
    """Each event with the cell of a stored vector: stream joined to a static table."""
    return stream.join(vector, key, "left")


class TileState(StatefulProcessor):
    """Cells of one block, added to as updates arrive; every batch emits the block's changed cells."""

    def __init__(self, side: int):
        self.side = side

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.cells = handle.getMapState("cells", T.StructType([T.StructField("pos", T.IntegerType())]), T.StructType([T.StructField("v", T.DoubleType())]))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:  # noqa: N802, ARG002
        sums: dict[int, float] = {}
        for pdf in rows:
            for p, v in zip((pdf["i"] % self.side * self.side + pdf["j"] % self.side).astype(int), pdf["delta"], strict=True):
                sums[p] = sums.get(p, 0.0) + v
        out = []
        for p, v in sums.items():
            now = v + (self.cells.getValue((p,))[0] if self.cells.containsKey((p,)) else 0.0)
            self.cells.updateValue((p,), (float(now),))
            out.append((key[0] * self.side + p // self.side, key[1] * self.side + p % self.side, now))
        yield pd.DataFrame(out, columns=["i", "j", "v"]).astype({"i": np.int64, "j": np.int64})

    def close(self) -> None:
        pass


def tile_updates(updates: DataFrame, side: int) -> DataFrame:
    """Running cells (i, j, v) of a matrix from a stream of (i, j, delta); state is kept by block. Needs the RocksDB state store."""
    keyed = updates.withColumn("ti", F.floor(F.col("i") / side)).withColumn("tj", F.floor(F.col("j") / side))
    return keyed.groupBy("ti", "tj").transformWithStateInPandas(TileState(side), "i long, j long, v double", "update", "none")


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append", fold=None) -> None:
    """Runs over what is there now. Into a table in memory, or through ``fold(batch, id)`` for every batch."""
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    w = w.foreachBatch(fold) if fold else w.format("memory").queryName(name)
    w.start().awaitTermination()
