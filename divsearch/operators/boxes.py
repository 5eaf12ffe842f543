"""Search over any table of boxes: two waves in place of a priority queue.

A box table has (leaf_id, lo, hi, n); points carry (id, vec, f, leaf_id).  (1) bounds of all
boxes to all queries, kept where they are within a threshold from upper bounds; (2) exact
distances in the boxes of least lower bound that hold k points give a better threshold;
(3) exact distances in every box whose lower bound is within it.  A constant number of jobs.
Where leaves name a ``bucket`` (index files), only directories of chosen leaves are read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from ..functions.bounds import BOUNDS, SLACK, box_bounds
from ..functions.generators import UNROLL, Generator
from ..shipping import ship_code
from ..storage import stored
from .search import BLOCK_QUERIES, BLOCK_ROWS, listed, projection, top_k

#: Bucket directories that a search names one by one; beyond, the join alone selects.
MOST_BUCKETS = 10_000


#: Cells of a block of bounds that a task holds at once.
BLOCK_CELLS = 1 << 19


def np_bounds(lo: np.ndarray, hi: np.ndarray, q: np.ndarray, v: np.ndarray, offset: np.ndarray, gen: Generator, d: int, bound: str) -> tuple[np.ndarray, np.ndarray]:
    """``box_bounds`` of every box with every query, as (boxes, queries) arrays."""
    if bound not in BOUNDS:
        raise ValueError(f"bound must be one of {BOUNDS}")
    if bound == "separable" and not gen.separable:
        raise ValueError(f"{gen.key} is not separable: only naive bounds hold")
    low = high = None
    with np.errstate(all="ignore"):
        if bound != "separable":
            up, down = np.maximum(v, 0).T, np.minimum(v, 0).T
            low, high = offset + lo @ up + hi @ down, offset + hi @ up + lo @ down
        if bound != "naive" and gen.separable:
            least, most = np.zeros((len(lo), len(q))), np.zeros((len(lo), len(q)))
            for i in range(d):
                a, b, y = lo[:, i, None], hi[:, i, None], q[None, :, i]
                if gen.domain == "nonneg":
                    a, b = np.maximum(a, 0.0), np.maximum(b, 0.0)
                gy, slope = gen.np_g(y), gen.np_dg(y)
                at = np.clip(y, a, b)
                least += np.maximum(gen.np_g(at) - gy - slope * (at - y), 0.0)
                ends = [np.where(_open(t, gen), np.inf, gen.np_g(t) - gy - slope * (t - y)) for t in (a, b)]
                most += np.maximum(*ends)
            low, high = (least, most) if low is None else (np.maximum(low, least), np.minimum(high, most))
    return low * (1 - SLACK) - SLACK, high * (1 + SLACK) + SLACK


def _open(t: np.ndarray, gen: Generator) -> np.ndarray:
    """Whether an end lies on or beyond the open border of the domain."""
    if gen.domain == "unit":
        return (t <= 0) | (t >= 1)
    return t <= 0 if gen.domain == "pos" else np.zeros(t.shape, dtype=bool)


def block_bounds(boxes: DataFrame, vectors: DataFrame, gen: Generator, d: int, bound: str, reach: DataFrame | None = None) -> DataFrame:
    """(qid, columns of the boxes but lo and hi, lb, ub) for each box and query, by arrays: for
    many coordinates, where generated code is too long to be compiled.  ``reach`` (qid, t): pairs
    with a lower bound beyond t are dropped at once."""
    ship_code(boxes.sparkSession)
    keys = [c for c in boxes.columns if c not in ("lo", "hi")]
    rows = vectors.select("qid", "q", "v", "offset").collect()  # at most a block
    limit = {r["qid"]: r["t"] for r in reach.select("qid", "t").collect()} if reach is not None else {}
    far = np.array([limit.get(r["qid"], np.inf) for r in rows])
    qid_type = vectors.schema["qid"].dataType
    qids = pa.array([r["qid"] for r in rows], to_arrow_type(qid_type))
    m = len(rows)
    sent = boxes.sparkSession.sparkContext.broadcast((
        qids, np.array([r["q"] for r in rows]).reshape(m, d), np.array([r["v"] for r in rows]).reshape(m, d + 1), np.array([r["offset"] for r in rows]), far))
    schema = StructType([StructField("qid", qid_type), *[boxes.schema[c] for c in keys], StructField("lb", DoubleType()), StructField("ub", DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids, q, v, offset, far = sent.value
        size = max(1, BLOCK_CELLS // max(1, len(qids)))
        for b in batches:
            for at in range(0, b.num_rows if len(qids) else 0, size):
                part = b.slice(at, size)
                ends = [part.column(len(keys) + i).flatten().to_numpy(zero_copy_only=False).reshape(part.num_rows, d + 1) for i in (0, 1)]
                low, high = np_bounds(*ends, q, v, offset, gen, d, bound)
                i, j = np.nonzero(low <= far)
                at_box = pa.array(i)
                yield pa.RecordBatch.from_arrays(
                    [qids.take(pa.array(j)), *[part.column(c).take(at_box) for c in range(len(keys))], pa.array(low[i, j]), pa.array(high[i, j])], names=schema.names)

    return boxes.select(*keys, "lo", "hi").mapInArrow(run, schema)


def block_counts(boxes: DataFrame, vectors: DataFrame, limits: DataFrame, gen: Generator, d: int, bound: str, weights: list[str]) -> DataFrame:
    """(value, qid, boxes, sums of the weights) of the boxes (lo, hi, weights) whose lower bound
    is within the limit (value, qid, t) of a query; none where there are none.

    Blocks of boxes meet blocks of queries as matrix products.  A naive bound that is beyond a
    query's largest limit decides; separable ones are made for the pairs that are left.  Tasks
    give sums only."""
    if bound not in BOUNDS:
        raise ValueError(f"bound must be one of {BOUNDS}")
    if bound == "separable" and not gen.separable:
        raise ValueError(f"{gen.key} is not separable: only naive bounds hold")
    ship_code(boxes.sparkSession)
    found, far = vectors.select("qid", "q", "v", "offset").toArrow(), limits.select("value", "qid", "t").distinct().toArrow().to_pandas()  # at most a block
    m = found.num_rows
    qids = pa.concat_arrays(found["qid"].chunks) if m else pa.array([], to_arrow_type(vectors.schema["qid"].dataType))
    q, v = listed(found["q"], m, d), listed(found["v"], m, d + 1)
    table = far.pivot(index="value", columns="qid", values="t").reindex(columns=qids.to_pandas())
    values, reach = table.index.to_numpy(dtype=float), np.nan_to_num(table.to_numpy(dtype=float), nan=-np.inf, posinf=np.inf, neginf=-np.inf).reshape(-1, m)
    matrix = np.vstack([np.maximum(v, 0).T, np.minimum(v, 0).T, found["offset"].to_numpy()[None, :]])
    sent = boxes.sparkSession.sparkContext.broadcast((qids, q, matrix, values, reach))
    names = ["boxes", *weights]
    schema = StructType([StructField("value", DoubleType()), StructField("qid", vectors.schema["qid"].dataType), *[StructField(n, LongType()) for n in names]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids, q, matrix, values, reach = sent.value
        m, sums = len(qids), np.zeros((len(values), len(names), len(qids)))
        # a bound within a limit after the slack is taken off
        limit = (reach + SLACK) / (1 - SLACK)
        most = limit.max(axis=0) if len(values) else limit
        separable = bound != "naive" and gen.separable
        with np.errstate(all="ignore"):
            gq, slope = (gen.np_g(q), gen.np_dg(q)) if separable else (q, q)

        def least(lo: np.ndarray, hi: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
            """Separable lower bounds of pairs of a box and a query."""
            low = np.zeros(len(i))
            for c in range(d):
                a, b, y = lo[i, c], hi[i, c], q[j, c]
                if gen.domain == "nonneg":
                    a, b = np.maximum(a, 0.0), np.maximum(b, 0.0)
                at = np.clip(y, a, b)
                low += np.maximum(gen.np_g(at) - gq[j, c] - slope[j, c] * (at - y), 0.0)
            return low

        for b in batches:
            n = b.num_rows
            ends = [listed(b.column(i), n, d + 1) for i in (0, 1)]
            x = np.hstack([*ends, np.ones((n, 1))])
            w = np.vstack([np.ones(n), *[b.column(2 + i).to_numpy() for i in range(len(weights))]])
            for at in range(0, m if len(values) else 0, BLOCK_QUERIES):
                to = slice(at, at + BLOCK_QUERIES)
                part, top, own = np.ascontiguousarray(matrix[:, to]), most[to], limit[:, to]
                width = part.shape[1]
                cells, flags = np.empty((BLOCK_ROWS, width)), np.empty((BLOCK_ROWS, width), dtype=bool)
                for start in range(0, n, BLOCK_ROWS):
                    these = slice(start, min(n, start + BLOCK_ROWS))
                    size = these.stop - start
                    with np.errstate(all="ignore"):
                        low = np.matmul(x[these], part, out=cells[:size])
                        near = np.less_equal(low, top, out=flags[:size]) if bound != "separable" else np.ones(low.shape, dtype=bool)
                        hits = np.count_nonzero(near)
                        if not hits:
                            continue
                        if not separable and 16 * hits > near.size:
                            for s in range(len(values)):
                                sums[s, :, to] += w[:, these] @ (low <= own[s]).astype(float)
                            continue
                        flat = np.flatnonzero(near)
                        i, j = np.divmod(flat, width)
                        got = low.ravel()[flat]
                        if separable:
                            near = least(ends[0][these], ends[1][these], i, j + at)
                            got = near if bound == "separable" else np.maximum(got, near)
                    for s in range(len(values)):
                        hit = got <= own[s, j]
                        if 16 * hits > low.size:
                            mask = np.zeros(low.size)
                            mask[flat[hit]] = 1.0
                            sums[s, :, to] += w[:, these] @ mask.reshape(low.shape)
                        elif hit.any():
                            for c in range(len(names)):
                                sums[s, c, to] += np.bincount(j[hit], None if c == 0 else w[c, these][i[hit]], width)
        for s, value in enumerate(values):
            some = np.flatnonzero(sums[s, 0])
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(some), value)), qids.take(pa.array(some)), *[pa.array(np.rint(c[some]).astype(np.int64)) for c in sums[s]]], names=schema.names)

    counted = boxes.select("lo", "hi", *[F.col(x).cast("double") for x in weights]).mapInArrow(run, schema)
    return counted.groupBy("value", "qid").agg(*[F.sum(x).alias(x) for x in names])


def bound_table(boxes: DataFrame, vectors: DataFrame, gen: Generator, d: int, bound: str) -> DataFrame:
    """(qid, leaf_id, n, lb, ub) for each box and broadcast query."""
    if d > UNROLL:
        return block_bounds(boxes.select("leaf_id", "n", "lo", "hi"), vectors, gen, d, bound)
    return bounds_of(boxes.join(vectors, how="cross"), gen, d, bound)


def bounds_of(met: DataFrame, gen: Generator, d: int, bound: str) -> DataFrame:
    """(qid, leaf_id, n, lb, ub) of boxes that have met their queries."""
    c = F.col
    low, high = box_bounds(c("lo"), c("hi"), c("q"), c("v"), c("offset"), gen, d, bound)
    return met.select("qid", "leaf_id", "n", low.alias("lb"), high.alias("ub"))


def _first(bounds: DataFrame, by: str, k: int) -> DataFrame:
    """The first k boxes of each query in an order, with ``held``, the points of them and those
    before.  No more are needed to hold k points, as no box is empty; tasks keep k rows a query."""
    order = Window.partitionBy("qid").orderBy(by, "leaf_id")
    few = bounds.select("qid", "leaf_id", "n", by).withColumn("r", F.row_number().over(order)).where(F.col("r") <= k)
    return few.withColumn("held", F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)))


def within_reach(bounds: DataFrame, k: int) -> DataFrame:
    """Boxes whose lower bound is within the least upper bound that holds k points."""
    limit = _first(bounds, "ub", k).where(F.col("held") >= k).groupBy("qid").agg(F.min("ub").alias("t0"))
    return bounds.join(F.broadcast(limit), "qid", "left").where("t0 is null or lb <= t0").drop("t0")


def members(points: DataFrame, chosen: DataFrame, leaves: DataFrame) -> DataFrame:
    """The points of chosen leaves (leaf_id, ...)."""
    if "bucket" not in leaves.columns:
        return points.join(chosen, "leaf_id")
    chosen = stored(chosen.join(leaves.select("leaf_id", "bucket"), "leaf_id"), "chosen")
    used = [r[0] for r in chosen.select("bucket").distinct().limit(MOST_BUCKETS + 1).collect()]
    if len(used) <= MOST_BUCKETS:
        points = points.where(F.col("bucket").isin(used))  # reaches the scan as a partition filter
    return points.join(chosen, ["bucket", "leaf_id"])


def distances(points: DataFrame, chosen: DataFrame, vectors: DataFrame, d: int, leaves: DataFrame) -> DataFrame:
    """(qid, id, distance) of the points of chosen (qid, leaf_id)."""
    score = projection(F.col("vec"), F.col("f"), F.col("v"), d) + F.col("offset")
    return members(points, chosen, leaves).join(vectors, "qid").select("qid", "id", F.greatest(score, F.lit(0.0)).alias("distance"))


def knn(points: DataFrame, leaves: DataFrame, vectors: DataFrame, k: int, gen: Generator, d: int, bound: str) -> DataFrame:
    """Exact k nearest neighbours: (qid, id, distance, rank)."""
    return knn_over(points, leaves, bound_table(leaves, vectors, gen, d, bound), vectors, k, d)


def knn_over(points: DataFrame, leaves: DataFrame, bounds: DataFrame, vectors: DataFrame, k: int, d: int) -> DataFrame:
    """The answer from bounds of all boxes that may hold one."""
    if k <= 0:
        raise ValueError("k must be positive")
    near = stored(within_reach(bounds, k), "near")
    seeds = _first(near, "lb", k).where(F.col("held") - F.col("n") < k).select("qid", "leaf_id")
    kth = top_k(distances(points, seeds, vectors, d, leaves), k).where(F.col("rank") == k).select("qid", (F.col("distance") + 1e-9).alias("theta"))
    kth = stored(kth, "kth")
    chosen = near.join(F.broadcast(kth), "qid", "left").where("theta is null or lb <= theta").select("qid", "leaf_id")
    # most points of chosen boxes are beyond the threshold: they are dropped before any is sorted
    found = distances(points, chosen, vectors, d, leaves).join(F.broadcast(kth), "qid", "left").where("theta is null or distance <= theta").drop("theta")
    return top_k(found, k)


def in_waves(ranked: DataFrame, fetch: Callable[[DataFrame], DataFrame], k: int, first: int = 2) -> tuple[DataFrame, DataFrame]:
    """Best-first search: keys (qid, key, lb) are visited in order of their lower bounds, until
    a query's next bound is beyond its k-th distance.

    A wave visits the next keys of every open query at once and waves double, so a directory
    of n keys takes at most log2(n) jobs.  ``fetch`` gives (qid, id, distance) of chosen (qid,
    key).  Returns (answers with rank, (qid, visited) counts of keys visited)."""
    if k <= 0:
        raise ValueError("k must be positive")
    order = Window.partitionBy("qid").orderBy("lb", "key")
    ranked = stored(ranked.select("qid", "key", "lb").withColumn("r", F.row_number().over(order)), "ranked")
    most = ranked.agg(F.max("r")).first()[0] or 0
    found = visited = None
    low, size = 0, first
    while low < max(most, 1):
        wave = ranked.where((F.col("r") > low) & (F.col("r") <= low + size))
        if found is not None:
            kth = found.where(F.col("rank") == k).select("qid", (F.col("distance") + 1e-9).alias("theta"))
            wave = wave.join(F.broadcast(kth), "qid", "left").where("theta is null or lb <= theta")
            wave = stored(wave.select("qid", "key"), "wave")
            if wave.isEmpty():
                break
        wave = wave.select("qid", "key")
        new = fetch(wave)
        found = stored(top_k(new if found is None else found.drop("rank").unionByName(new), k), "found")
        seen = wave.groupBy("qid").agg(F.count(F.lit(1)).alias("visited"))
        visited = seen if visited is None else visited.unionByName(seen)
        low, size = low + size, size * 2
    return found, visited.groupBy("qid").agg(F.sum("visited").alias("visited"))


def within(points: DataFrame, leaves: DataFrame, vectors: DataFrame, theta: float, gen: Generator, d: int, bound: str) -> DataFrame:
    """Range search: boxes beyond theta are dropped, boxes wholly within are taken without
    a test, points of the others are tested by projection.  (qid, id, distance, tested)."""
    if theta < 0:
        raise ValueError("theta must not be negative")
    chosen = bound_table(leaves, vectors, gen, d, bound).where(F.col("lb") <= theta).select("qid", "leaf_id", (F.col("ub") > theta).alias("tested"))
    score = projection(F.col("vec"), F.col("f"), F.col("v"), d)
    hit = members(points, chosen, leaves).join(vectors, "qid").where(~F.col("tested") | (score <= F.lit(float(theta)) - F.col("offset")))
    final = projection(F.col("vec"), F.col("f"), F.col("v"), d) + F.col("offset")
    return hit.select("qid", "id", F.greatest(final, F.lit(0.0)).alias("distance"), "tested")
