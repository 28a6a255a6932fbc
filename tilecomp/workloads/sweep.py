"""Addition, multiplication and a factorization step over evenly spaced sizes, each plan beside Spark's block matrices.

Run as ``python -m tilecomp.workloads.sweep``; SWEEP_TOP, SWEEP_SIDE and SWEEP_REPS
choose the largest order, the side of blocks and the repetitions. Inputs are in
memory for both sides before a clock starts. One line of JSON per measurement.
"""

from __future__ import annotations

import json
import os
import statistics
import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

from tilecomp import linalg as la
from tilecomp.baselines import block_matrix as bm
from tilecomp.measures import count_exchanges, factorization_flops, flops, time_plan
from tilecomp.storage import Tiled
from tilecomp.workloads import catalog as cat


def held(x: Tiled) -> Tiled:
    """The array with its blocks in memory."""
    df = x.df.persist()
    df.count()
    return x.with_df(df, complete=x.complete)


def _blocks(m) -> int:
    return m._java_matrix_wrapper._java_model.blocks().count()


def _clock(run: Callable[[], None], reps: int) -> dict[str, float]:
    took = []
    for _ in range(reps):
        t = time.perf_counter()
        run()
        took.append(time.perf_counter() - t)
    return {"mean": statistics.mean(took), "least": min(took), "reps": reps}


def measure(spark: SparkSession, n: int, side: int, reps: int) -> Iterator[dict]:
    """Rows of one size. R has a tenth of integers up to 5, the factors a tenth of its order as rank."""

    def row(work: str, plan: str, times: dict[str, float], df: DataFrame | None, operations: int) -> dict:
        return {"work": work, "plan": plan, "n": n, "side": side, **{k: round(v, 3) for k, v in times.items()}, "exchanges": None if df is None else count_exchanges(df), "gflops": round(operations / times["mean"] / 1e9, 2)}

    a = held(cat.synthetic(spark, n, n, side))
    block = bm.to_block_matrix(a).cache()
    _blocks(block)
    for kernel in ("native", "numpy"):
        yield row("add", kernel, time_plan(lambda kernel=kernel: la.add(a, a, kernel).df, reps), la.add(a, a, kernel).df, n * n)
    yield row("add", "block_matrix", _clock(lambda: _blocks(block.add(block)), reps), None, n * n)
    for plan in ("join_reduce", "gbj", "gbj_grid", "broadcast"):
        yield row("multiply", plan, time_plan(lambda plan=plan: la.matmul(a, a, plan).df, reps), la.matmul(a, a, plan).df, flops(n, n, n))
    yield row("multiply", "block_matrix", _clock(lambda: _blocks(block.multiply(block)), reps), None, flops(n, n, n))
    k = max(1, n // 10)
    r = held(la.rand_sparse(spark, (n, n), side, 0.1, 1, 5))
    p, q = (held(x) for x in cat.factors(spark, n, n, k, side))
    br, bp, bq = (bm.to_block_matrix(x).cache() for x in (r, p, q))
    for x in (br, bp, bq):
        _blocks(x)

    def ours() -> None:
        for x in la.factorize_step(r, p, q, plan="gbj_grid")[:2]:
            x.df.write.format("noop").mode("overwrite").save()

    def theirs() -> None:
        e = br.subtract(bp.multiply(bq.transpose())).cache()
        p2 = bp.add(e.multiply(bq))
        _blocks(p2), _blocks(bq.add(e.transpose().multiply(p2)))

    yield row("factorization_step", "gbj_grid", _clock(ours, reps), None, factorization_flops(n, n, k))
    yield row("factorization_step", "block_matrix", _clock(theirs, reps), None, factorization_flops(n, n, k))
    for x in (a, r, p, q):
        x.df.unpersist()


def main() -> None:
    for name in ("OMP_NUM_THREADS", "OPENBLAS_NUM_THREADS", "MKL_NUM_THREADS"):
        os.environ.setdefault(name, "1")
    top, side, reps = (int(os.environ.get(f"SWEEP_{k}", v)) for k, v in (("TOP", "3000"), ("SIDE", "500"), ("REPS", "4")))
    spark = (
        SparkSession.builder.master(os.environ.get("SWEEP_MASTER", "local[8]"))
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for n in cat.sizes(5, top):
        for x in measure(spark, n, side, reps):
            print(json.dumps(x), flush=True)


if __name__ == "__main__":
    main()
