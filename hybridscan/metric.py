"""Similarity range and nearest neighbours on a metric tree of vectors, with the same choice between walk and span scan.

Vectors are assigned to the nearest of at most PIVOTS pivots, ordered by (pivot, distance, id) and
packed in pages; upper nodes take the mean of their pages' centroids.  A ball node's share is the
share of its diameter that the query ball reaches.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .collide import MOST_RANGES, closed, coalesce_spans
from .costs import CostParams, breakeven
from .packing import _div, global_order
from .storage import written

PIVOTS = 1024
BLOCK = 256


def distance(a: Column, b: Column) -> Column:
    """Euclidean distance of two vectors, summed in order."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double"))), F.lit(0.0), lambda s, x: s + x))


@dataclass
class BallIndex:
    """leaves (vec_id, embedding, pos) and, for each level, centres and covering radii on the driver (n/fan rows)."""

    fan: int
    leaves: DataFrame
    centres: list[np.ndarray]
    radii: list[np.ndarray]
    counts: list[np.ndarray]


def _assigned(vectors: DataFrame, ids: np.ndarray, at: np.ndarray) -> DataFrame:
    """vectors with their nearest pivot (ties: the first) and its distance."""
    norms = (at**2).sum(axis=1)

    def nearest(batches):
        for batch in batches:
            x = batch.column(1).combine_chunks() if isinstance(batch.column(1), pa.ChunkedArray) else batch.column(1)
            x = x.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(batch.num_rows, -1)
            best = np.argmin(norms - 2 * (x @ at.T), axis=1) if batch.num_rows else np.empty(0, int)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids[best]), pa.array(np.sqrt(((x - at[best]) ** 2).sum(axis=1)))], names=["vec_id", "embedding", "pivot", "d"])

    return vectors.mapInArrow(nearest, f"vec_id long, embedding {vectors.schema['embedding'].dataType.simpleString()}, pivot long, d double")


def build(vectors: DataFrame, fan: int = 16) -> BallIndex:
    """The pivots, at most PIVOTS, are the vectors of least hash."""
    n = vectors.count()
    rows = vectors.select("vec_id", "embedding")
    most = min(PIVOTS, int(np.ceil(np.sqrt(n))))
    share = min(1.0, (1.5 * most + 64) / max(n, 1))
    near = rows.filter(F.xxhash64("vec_id") <= F.lit(int(min(2**63 - 1, -(2**63) + share * 2**64)))).orderBy(F.xxhash64("vec_id"), "vec_id").limit(most).collect()
    pivots = near or rows.limit(1).collect()
    best = _assigned(rows, np.array([r[0] for r in pivots]), np.array([r[1] for r in pivots], float)) if pivots else rows.select("*", F.lit(0).cast("long").alias("pivot"), F.lit(0.0).alias("d"))
    packed = global_order(best, ["pivot", "d", "vec_id"]).withColumn("pos", _div(F.col("rank"), fan))
    leaves = written(packed.select("vec_id", "embedding", "pos"), "balls")
    dims = len(leaves.first()["embedding"]) if n else 0
    means = leaves.groupBy("pos").agg(F.array(*[F.avg(F.col("embedding")[k].cast("double")) for k in range(dims)]).alias("c"), F.count("*").alias("n"))
    reach = leaves.join(means, "pos").groupBy("pos").agg(F.max(distance(F.col("embedding"), F.col("c"))).alias("r"), F.first("c").alias("c"), F.first("n").alias("n")).orderBy("pos").collect()
    centres, radii, counts = [np.array([r["c"] for r in reach])], [np.array([r["r"] for r in reach])], [np.array([r["n"] for r in reach])]
    while len(centres[-1]) > 1:
        groups = np.arange(len(centres[-1])) // fan
        size = np.bincount(groups, counts[-1])
        mean = np.stack([np.bincount(groups, counts[-1] * centres[-1][:, k]) / size for k in range(dims)], axis=1)
        radius = np.zeros(len(mean))
        np.maximum.at(radius, groups, np.linalg.norm(centres[-1] - mean[groups], axis=1) + radii[-1])
        centres.append(mean)
        radii.append(radius)
        counts.append(size)
    return BallIndex(fan, leaves, centres, radii, counts)


def plan_range(index: BallIndex, q: np.ndarray, eps: float, tau: float) -> tuple[list[tuple[int, int, int]], int]:
    """Leaf ranges (first, last, covered) to read, and pages opened."""
    ranges, opened = [], 0
    frontier = np.arange(len(index.centres[-1]))
    for level in range(len(index.centres) - 1, -1, -1):
        d, r = np.linalg.norm(index.centres[level][frontier] - q, axis=1), index.radii[level][frontier]
        frontier, d, r = frontier[d - r <= eps + 1e-9], d[d - r <= eps + 1e-9], r[d - r <= eps + 1e-9]
        share = np.clip(np.where(r > 0, (eps + r - d) / np.maximum(2 * r, 1e-300), 1.0), 0, 1)
        scan = (share > tau) if level else np.ones(len(frontier), bool)
        width = index.fan**level
        for k in frontier[scan]:
            ranges.append((int(k) * width, min((int(k) + 1) * width, len(index.centres[0])) - 1, 0))
        opened += int((~scan).sum()) if level else len(frontier)
        frontier = (frontier[~scan][:, None] * index.fan + np.arange(index.fan)).ravel()
        frontier = frontier[frontier < len(index.centres[level - 1])] if level else frontier
    return ranges, opened


def _in_reach(index: BallIndex, ids: np.ndarray, at: np.ndarray, eps: np.ndarray, tau: float | None) -> DataFrame:
    """(query_id, vec_id, distance) within each query's eps: pages by the plans of all, one pass over them for the block."""
    tau = breakeven(CostParams(index.fan, index.fan)) if tau is None else tau
    ranges = coalesce_spans([(a, b) for q, e in zip(at, eps) for a, b, _ in plan_range(index, q, e, tau)[0]])
    wanted = index.leaves.filter(F.lit(False)) if not ranges else index.leaves.filter(" OR ".join(f"pos BETWEEN {a} AND {b}" for a, b in closed(ranges, MOST_RANGES)))

    def judge(batches):
        for batch in batches:
            x = np.array(batch.column(1).to_pylist(), float).reshape(batch.num_rows, -1)
            for k in range(len(ids)):
                # Summed one component after the other, as the engines do.
                d = np.sqrt(np.add.accumulate((at[k] - x) ** 2, axis=1)[:, -1]) if len(x) else np.empty(0)
                good = d <= eps[k]
                yield pa.record_batch([pa.array(np.full(int(good.sum()), ids[k], np.int64)), batch.column(0).filter(pa.array(good)), pa.array(d[good])], names=["query_id", "vec_id", "distance"])

    return wanted.select("vec_id", "embedding").mapInArrow(judge, "query_id long, vec_id long, distance double")


def _blocks(queries: DataFrame, block: int):
    """queries (query_id, embedding) in blocks of a fixed size."""
    held = []
    for r in queries.select("query_id", "embedding").orderBy("query_id").toLocalIterator():
        held.append(r)
        if len(held) == block:
            yield np.array([r[0] for r in held]), np.array([r[1] for r in held], float)
            held = []
    if held:
        yield np.array([r[0] for r in held]), np.array([r[1] for r in held], float)


def ball_batch(index: BallIndex, queries: DataFrame, eps: float, tau: float | None = None, block: int = BLOCK) -> DataFrame:
    """(query_id, vec_id, distance) within eps for all queries (query_id, embedding)."""
    parts = [_in_reach(index, ids, at, np.full(len(ids), eps), tau) for ids, at in _blocks(queries, block)]
    return reduce(DataFrame.unionAll, parts) if parts else index.leaves.sparkSession.createDataFrame([], "query_id long, vec_id long, distance double")


def knn_batch(index: BallIndex, queries: DataFrame, k: int, block: int = BLOCK) -> DataFrame:
    """(query_id, vec_id, distance) of each query's k nearest, ties by id."""
    parts = [_in_reach(index, ids, at, np.array([reach(index, q, k) for q in at]), None) for ids, at in _blocks(queries, block)]
    if not parts:
        return ball_batch(index, queries, 0.0)
    order = Window.partitionBy("query_id").orderBy("distance", "vec_id")
    return reduce(DataFrame.unionAll, parts).withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).drop("rank")


def reach(index: BallIndex, q: np.ndarray, k: int) -> float:
    """A distance within which k vectors lie: level by level the k-th least farthest point, each node counted with its vectors; nodes beyond it are left."""
    bound, rows = float("inf"), np.arange(len(index.centres[-1]))
    for level in range(len(index.centres) - 1, -1, -1):
        d, r = np.linalg.norm(index.centres[level][rows] - q, axis=1), index.radii[level][rows]
        order = np.argsort(d + r)
        enough = np.searchsorted(np.cumsum(index.counts[level][rows][order]), k)
        bound = min(bound, float((d + r)[order][enough]) + 1e-9 if enough < len(order) else float("inf"))
        rows = rows[d - r <= bound]
        if level:
            rows = (rows[:, None] * index.fan + np.arange(index.fan)).ravel()
            rows = rows[rows < len(index.centres[level - 1])]
    return bound


def ball_range(index: BallIndex, q, eps: float, tau: float | None = None) -> DataFrame:
    """(vec_id, distance) within eps."""
    q = np.asarray(q, float)
    ranges, _ = plan_range(index, q, eps, breakeven(CostParams(index.fan, index.fan)) if tau is None else tau)
    wanted = index.leaves.filter(F.lit(False)) if not ranges else index.leaves.filter(" OR ".join(f"pos BETWEEN {a} AND {b}" for a, b in closed(coalesce_spans([r[:2] for r in ranges]), MOST_RANGES)))
    return wanted.select("vec_id", distance(F.col("embedding"), F.lit(q.tolist())).alias("distance")).filter(F.col("distance") <= eps)


def knn(index: BallIndex, q, k: int) -> DataFrame:
    """(vec_id, distance) of the k nearest, ties by id."""
    return ball_range(index, q, reach(index, np.asarray(q, float), k)).orderBy("distance", "vec_id").limit(k)
