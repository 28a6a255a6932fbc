"""Times the headline queries and the comparisons with Spark's block matrices; prints one line of JSON.

BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores. Dense inputs are
made by formula and kept in memory, for both sides, before the clock starts;
names with ``from_files`` read ours from Parquet instead.
"""

from __future__ import annotations

import json
import os
import sys
import time

for _name in ("OMP_NUM_THREADS", "OPENBLAS_NUM_THREADS", "MKL_NUM_THREADS"):
    os.environ.setdefault(_name, "1")
sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
SIZE, SIDE, RANK = int(os.environ.get("BENCH_SIZE", "3000")), int(os.environ.get("BENCH_SIDE", "1000")), int(os.environ.get("BENCH_RANK", "300"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tilecomp import linalg as la
    from tilecomp.baselines import block_matrix as bm
    from tilecomp.io.store import written_array
    from tilecomp.relops.queries import QUERIES as relational
    from tilecomp.session import reach
    from tilecomp.workloads import catalog as cat
    from tilecomp.workloads.sweep import held
    from tilecomp.workloads.queries import QUERIES as methods

    reach(spark)
    took: dict[str, float] = {}

    def clock(name: str, run, reps: int = 2) -> None:
        best = float("inf")
        for _ in range(reps):
            t = time.perf_counter()
            run()
            best = min(best, time.perf_counter() - t)
        took[name] = round(best, 3)

    def drain(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    count = lambda m: m._java_matrix_wrapper._java_model.blocks().count()
    for name in ("row_sums_tiled", "row_sums_coord", "matmul_gbj_grid", "matmul_join_reduce", "rotate_rows_months", "smooth_count", "department_count"):
        clock(name, lambda name=name: drain(methods[name](spark, SF)))
    for name in ("star_join_tensor", "join_asof", "topk_per_row", "cube_marginals"):
        clock(name, lambda name=name: drain(relational[name](spark, SF)))

    stored = written_array(cat.synthetic(spark, SIZE, SIZE, SIDE), "bench")
    a = held(stored)
    block = bm.to_block_matrix(a).cache()
    count(block)
    clock("add_native", lambda: drain(la.add(a, a, "native").df))
    clock("add_numpy", lambda: drain(la.add(a, a, "numpy").df))
    clock("add_numpy_from_files", lambda: drain(la.add(stored, stored, "numpy").df))
    clock("multiply_gbj_grid_from_files", lambda: drain(la.matmul(stored, stored, "gbj_grid").df))
    clock("add_block_matrix", lambda: count(block.add(block)))
    for plan in ("join_reduce", "gbj", "gbj_grid", "gbj_3d", "broadcast"):
        clock(f"multiply_{plan}", lambda plan=plan: drain(la.matmul(a, a, plan).df))
    clock("multiply_block_matrix", lambda: count(block.multiply(block)))

    p, q = (held(x) for x in cat.factors(spark, SIZE, SIZE, RANK, SIDE))
    bp, bq = (bm.to_block_matrix(x).cache() for x in (p, q))
    count(bp), count(bq)

    def ours() -> None:
        p2, q2, _ = la.factorize_step(a, p, q, plan="gbj_grid")
        drain(p2.df), drain(q2.df)

    def theirs() -> None:
        e = block.subtract(bp.multiply(bq.transpose())).cache()
        p2 = bp.add(e.multiply(bq))
        q2 = bq.add(e.transpose().multiply(p2))
        count(p2), count(q2)

    clock("factorization_step", ours, 1)
    clock("factorization_step_block_matrix", theirs, 1)
    ratio = lambda base, own: round(took[base] / took[own], 2)
    best = min((k for k in took if k.startswith("multiply_") and "block" not in k and "files" not in k), key=took.get)
    out = {
        "metric": "headline_total",
        "value": round(sum(v for k, v in took.items() if "block_matrix" not in k and "from_files" not in k), 3),
        "unit": "sec",
        "queries": took,
        "sf": os.path.basename(SF.rstrip("/")),
        "ratios_over_block_matrix": {"add": ratio("add_block_matrix", "add_numpy"), "multiply_gbj": ratio("multiply_block_matrix", "multiply_gbj"), "multiply_gbj_grid": ratio("multiply_block_matrix", "multiply_gbj_grid"), "multiply_best": ratio("multiply_block_matrix", best), "factorization": ratio("factorization_step_block_matrix", "factorization_step")},
        "dense": {"size": SIZE, "side": SIDE, "rank": RANK},
    }
    print(json.dumps(out))


if __name__ == "__main__":
    main()
