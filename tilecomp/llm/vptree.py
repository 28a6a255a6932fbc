"""Nearest neighbours by cosine with a vantage-point tree per shard.

On unit vectors the largest cosine is the least chord, a metric. Each shard (a
hash range of ids of bounded size) gets a tree: a vantage point, the median of
distances from it, and the least and largest distance on either side. A subtree
is passed over when ``factor`` times the triangle-inequality bound exceeds the
query's k-th distance so far; factor one is exact, larger factors prune more.
Queries go through in blocks, each shard with each block, and shards' best meet
by query. The final score is computed in double precision on the given vectors.

Defined results: vectors that are null, zero, or hold null or non-finite
components take no part; vectors of other lengths than the query's are not
compared; repeated rows of one id and vector count once, and rows that give an
id other vectors are candidates and queries of their own; ties go to smaller ids
(equal vectors are one point of the tree with its least ids); fewer candidates
than k give them all; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

K, FACTOR = 5, 1.15
SHARD_ROWS, BLOCK_QUERIES, LEAF = 4096, 2048, 96
SPARE = 4


@dataclass
class Node:
    points: np.ndarray | None = None  # of a leaf
    vantage: np.ndarray | None = None
    near: "Node | None" = None
    far: "Node | None" = None
    near_span: tuple[float, float] = (0.0, 0.0)
    far_span: tuple[float, float] = (0.0, 0.0)


def chord(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(2 - 2 * (x @ y), 0))


def build(unit: np.ndarray, points: np.ndarray, seed: int = 7) -> Node:
    """A tree over the rows ``points`` of ``unit``; vantage points are drawn by a fixed seed."""
    rng = np.random.default_rng(seed)

    def grow(at: np.ndarray) -> Node:
        if len(at) <= LEAF:
            return Node(points=at)
        v = unit[at[rng.integers(len(at))]]
        d = chord(unit[at], v)
        order = np.argsort(d, kind="stable")
        half = len(at) // 2
        a, b = order[:half], order[half:]
        return Node(None, v, grow(at[a]), grow(at[b]), (d[a[0]], d[a[-1]]), (d[b[0]], d[b[-1]]))

    return grow(points)


def search(root: Node, unit: np.ndarray, queries: np.ndarray, k: int, factor: float) -> tuple[np.ndarray, np.ndarray]:
    """By query the k nearest rows of ``unit`` found and their chords (-1 and inf where there are fewer)."""
    best = np.full((len(queries), k), np.inf)
    who = np.full((len(queries), k), -1)

    def visit(node: Node, q: np.ndarray) -> None:
        if node.points is not None:
            d = np.hstack([best[q], np.sqrt(np.maximum(2 - 2 * queries[q] @ unit[node.points].T, 0))])
            ids = np.hstack([who[q], np.broadcast_to(node.points, (len(q), len(node.points)))])
            top = np.argpartition(d, k - 1, axis=1)[:, :k]
            d = np.take_along_axis(d, top, 1)
            order = np.argsort(d, axis=1, kind="stable")
            best[q] = np.take_along_axis(d, order, 1)
            who[q] = np.take_along_axis(np.take_along_axis(ids, top, 1), order, 1)
            return
        d = chord(queries[q], node.vantage)
        low = [np.maximum.reduce([np.zeros(len(q)), d - span[1], span[0] - d]) for span in (node.near_span, node.far_span)]
        first_near = d < (node.near_span[1] + node.far_span[0]) / 2
        for mine, order in ((first_near, (0, 1)), (~first_near, (1, 0))):
            for side in order:
                go = mine & (factor * low[side] <= best[q, k - 1])
                if go.any():
                    visit(node.near if side == 0 else node.far, q[go])

    if len(unit) and len(queries):
        visit(root, np.arange(len(queries)))
    return who, best


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row by row, in double precision."""
    dot = lambda x, y: (x * y).sum(axis=1)
    return dot(a, b) / (np.sqrt(dot(a, a)) * np.sqrt(dot(b, b)))


def _matrix(column: pa.ChunkedArray, dim: int) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), dim)


def nearest_in(ids: np.ndarray, x: np.ndarray, q_ids: np.ndarray, q: np.ndarray, k: int, factor: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, id, score) of the k best candidates of each query among the given rows."""
    order = np.argsort(ids, kind="stable")
    ids, x = ids[order], x[order]
    _, first, same = np.unique(x.view(np.dtype((np.void, x.dtype.itemsize * x.shape[1]))).ravel(), return_index=True, return_inverse=True)
    distinct = x[first]
    # Rows of each distinct vector by id; its k + 1 least ids are enough.
    by = np.lexsort((ids, same))
    by = by[np.append(True, (same[by][1:] != same[by][:-1]) | (ids[by][1:] != ids[by][:-1]))]
    starts = np.searchsorted(same[by], np.arange(len(distinct) + 1))
    unit = distinct / np.linalg.norm(distinct, axis=1, keepdims=True)
    # Distinct vectors of one direction are one point of the tree.
    _, point, direction = np.unique(np.round(unit, 12) + 0.0, axis=0, return_index=True, return_inverse=True)
    direction = direction.ravel()
    lines = np.argsort(direction, kind="stable")
    line_at = np.searchsorted(direction[lines], np.arange(len(point) + 1))
    want = min(k + 1 + SPARE, len(point))
    who, _ = search(build(unit[point], np.arange(len(point))), unit[point], q / np.linalg.norm(q, axis=1, keepdims=True), want, factor)
    out_q, out_v = [], []
    for i, found in enumerate(who):
        for g in found[found >= 0]:
            for d in lines[line_at[g] : line_at[g + 1]]:
                rows = by[starts[d] : min(starts[d + 1], starts[d] + k + 1)]
                rows = rows[ids[rows] != q_ids[i]]
                out_q.append(np.full(len(rows), i))
                out_v.append(rows)
    qi, vi = (np.concatenate(z) if z else np.zeros(0, int) for z in (out_q, out_v))
    s = cosines(q[qi], x[vi]) if len(qi) else np.zeros(0)
    order = np.lexsort((ids[vi], -s, qi))
    qi, vi, s = qi[order], vi[order], s[order]
    rank = np.arange(len(qi)) - np.searchsorted(qi, qi)
    keep = rank < k
    return qi[keep], ids[vi[keep]], s[keep]


def usable(embedding: Column) -> Column:
    """Neither null nor zero, and every component finite."""
    finite = F.forall(embedding, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return embedding.isNotNull() & (F.size(embedding) > 0) & finite & F.exists(embedding, lambda x: x != 0)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = K, factor: float = FACTOR, shard_rows: int = SHARD_ROWS, block: int = BLOCK_QUERIES) -> DataFrame:
    """(query_id, rank, vec_id, score) for every query row against every vector row but its own."""
    good = lambda df: df.select("vec_id", "embedding").where(F.col("vec_id").isNotNull() & usable(F.col("embedding"))).withColumn("dim", F.size("embedding"))
    rows, asks = good(vectors), good(queries).distinct()
    n, m = rows.count(), asks.count()
    shards, blocks = max(1, -(-n // shard_rows)), max(1, -(-m // block))
    part = lambda count: F.pmod(F.xxhash64("vec_id"), F.lit(count)).cast("int")
    every = lambda count: F.explode(F.sequence(F.lit(0), F.lit(count - 1)))
    left = rows.select(part(shards).alias("shard"), every(blocks).alias("block"), "dim", "vec_id", "embedding")
    right = asks.select(every(shards).alias("shard"), part(blocks).alias("block"), "dim", F.col("vec_id").alias("query_id"), F.xxhash64("embedding").alias("ask"), F.col("embedding").alias("query"))

    def run(key: tuple, x: pa.Table, y: pa.Table) -> pa.Table:
        dim = key[2].as_py()
        if not x.num_rows or not y.num_rows:
            got = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
        else:
            got = nearest_in(x["vec_id"].to_numpy(), _matrix(x["embedding"], dim), y["query_id"].to_numpy(), _matrix(y["query"], dim), k, factor)
        at = pa.array(got[0])
        return pa.table({"query_id": y["query_id"].take(at), "ask": y["ask"].take(at), "vec_id": got[1], "score": got[2]})

    keys = ["shard", "block", "dim"]
    met = left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(run, "query_id long, ask long, vec_id long, score double")
    order = Window.partitionBy("query_id", "ask").orderBy(F.col("score").desc(), "vec_id")
    return met.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
