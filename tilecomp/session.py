"""What the engine needs from a running Spark session; it never changes settings fixed at start."""

from __future__ import annotations

import os
from pathlib import Path

from pyspark.sql import SparkSession


def reach(spark: SparkSession) -> SparkSession:
    """Lets Python workers on this machine import the package from where the driver found it.

    On a cluster ship the package with ``--py-files`` or install it; an extra
    path that does not exist there does no harm.
    """
    root = str(Path(__file__).resolve().parents[1])
    env = spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in paths:
        env["PYTHONPATH"] = os.pathsep.join([root, *paths])
    for name in ("OMP_NUM_THREADS", "OPENBLAS_NUM_THREADS", "MKL_NUM_THREADS"):
        if name not in env and name not in os.environ:  # a task's kernels use the cores that the task was given
            env[name] = spark.conf.get("spark.task.cpus", "1")
    return spark


#: Bytes that Spark may put into one Arrow batch for a Python worker.
BATCH_BYTES = 8 << 20


def small_batches(spark: SparkSession) -> SparkSession:
    """Blocks go to Python workers in small batches, which are built outside the heap; a smaller bound set by the user stays."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(key, "1g")) > BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))
    return spark
