"""Time, shuffle volume, plan shape and error of plans."""

from __future__ import annotations

import json
import re
import statistics
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.storage.arrays import Coord, Tiled


def time_plan(make: Callable[[], DataFrame], reps: int = 4) -> dict[str, float]:
    """Seconds to make the whole result, which goes nowhere: the mean of some repetitions and the least."""
    took = []
    for _ in range(reps):
        t = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - t)
    return {"mean": statistics.mean(took), "least": min(took), "reps": reps}


def compare(times: dict[str, float], base: str) -> dict[str, float]:
    """How many times as fast as the base each is."""
    return {k: times[base] / v for k, v in times.items()}


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame) -> int:
    """Shuffles in the physical plan; broadcasts don't count."""
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange ", plan_text(df)))


def shuffle_bytes(event_log: str) -> int:
    """Bytes that tasks wrote to shuffles, from an application's event log."""
    total = 0
    for line in Path(event_log).open():
        e = json.loads(line)
        if e["Event"] == "SparkListenerTaskEnd":
            total += (e.get("Task Metrics") or {}).get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    return total


def footprint(x: Tiled | Coord) -> int:
    """Bytes of a storage: 8 per cell of a block, 24 per pair of a matrix."""
    if isinstance(x, Tiled):
        return x.df.agg(F.coalesce(F.sum(F.size("cells") * 8), F.lit(0))).first()[0]
    return x.df.count() * 8 * (x.rank + 1)


def replication(a: Tiled, b: Tiled) -> tuple[int, int]:
    """Copies of each left and right block that a fully replicated group-by-join makes."""
    return b.grid[1], a.grid[0]


def flops(n: int, m: int, inner: int) -> int:
    return 2 * n * m * inner


def factorization_flops(n: int, m: int, k: int) -> int:
    return 6 * n * m * k


def max_abs_diff(a: Tiled | Coord, b: Tiled | Coord) -> float:
    """The largest difference of two arrays, absent cells as zero."""
    keys = [f"i{k}" for k in range(len(a.dims))]
    x, y = a.lift().withColumnRenamed("v", "x"), b.lift().withColumnRenamed("v", "y")
    return x.join(y, keys, "full").agg(F.max(F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))))).first()[0] or 0.0


def rmse(e: Tiled) -> float:
    """Root of the mean square of an array's cells, absent cells as zero."""
    from tilecomp.linalg import total

    n = 1
    for d in e.dims:
        n *= d
    return (total(e, "sum", "x * x").first()[0] / n) ** 0.5
