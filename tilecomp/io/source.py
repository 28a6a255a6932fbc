"""A data source that makes the blocks of a random matrix, and block functions for SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RandomTiles(DataSource):
    """Options rows, cols, side, seed: ``spark.read.format("random_tiles").options(...).load()``."""

    @classmethod
    def name(cls) -> str:
        return "random_tiles"

    def schema(self) -> str:
        return "t0 long, t1 long, cells array<double>, mask binary"

    def reader(self, schema) -> "RandomTilesReader":  # noqa: ARG002
        return RandomTilesReader(self.options)


class RandomTilesReader(DataSourceReader):
    def __init__(self, options):
        self.rows, self.cols, self.side, self.seed = (int(options.get(k, d)) for k, d in (("rows", 100), ("cols", 100), ("side", 50), ("seed", 1)))

    def partitions(self) -> list[InputPartition]:
        """One for each row of blocks."""
        return [InputPartition(t) for t in range(-(-self.rows // self.side))]

    def read(self, partition: InputPartition):
        n, t = self.side, partition.value
        for u in range(-(-self.cols // n)):
            x = np.random.default_rng((self.seed, t, u)).random((n, n))
            x[max(0, self.rows - t * n) :] = 0
            x[:, max(0, self.cols - u * n) :] = 0
            yield t, u, x.reshape(-1).tolist(), None


def register(spark: SparkSession) -> None:
    """The source, and ``tile_matmul(a, b, side)`` for SQL."""
    spark.dataSource.register(RandomTiles)

    @F.pandas_udf("array<double>")
    def tile_matmul(a: pd.Series, b: pd.Series, side: pd.Series) -> pd.Series:
        return pd.Series([(np.reshape(x, (n, n)) @ np.reshape(y, (n, n))).reshape(-1) for x, y, n in zip(a, b, side, strict=True)])

    spark.udf.register("tile_matmul", tile_matmul)
