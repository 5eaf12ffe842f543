"""Searches of many queries in tables of groups of points, by arrays.

Points lie in the order of their leaves, each with the ends of its leaf's box.  A task reads
runs of leaves; the bounds of their boxes to a block of queries are one matrix product (and
separable terms for those that it leaves), and the points of a leaf meet only the queries that
its bound lets through.  No pair of a box or a point with a query becomes a row but the answers.

The k nearest take two passes.  In the first each task looks into the few leaves whose bounds
have the least middle: the k-th distance there is a limit that holds whatever the leaves are,
and the least limit of all tasks is the query's reach.  The second visits every leaf whose
lower bound is within reach, which shrinks as the task finds points.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import DoubleType, StructField, StructType

from ..functions.bounds import BOUNDS, SLACK
from ..functions.generators import Generator
from ..shipping import ship_code
from ..storage import stored
from .search import BLOCK_QUERIES, BLOCK_ROWS, HELD_ROWS, MAX_QUERIES, MAX_SENT, listed

#: Rows of points that a task takes at once, queries of a block, numbers of query vectors that
#: are sent at once, and points of a leaf that the first pass looks at.
CHUNK_ROWS, WIDTH, SENT_CELLS, FIRST_ROWS = 1 << 16, 1024, 1 << 22, 64
#: Kept (query, point) rows that a task may hold, over all queries that are sent at once.
MOST_KEPT = 1 << 23
#: Distance from a radius below which the order of a sum may decide.
EDGE = 1e-12
#: Rows of a file of points in the order of their leaves.
FILE_ROWS = 1 << 18


def most_sent(d: int, k: int | None = None) -> int:
    """Queries that are sent at once: few enough for their vectors and answers to be held."""
    most = min(MAX_SENT, SENT_CELLS // (d + 1))
    return max(MAX_QUERIES, most if k is None else min(most, MOST_KEPT // (2 * k)))


class Asked:
    """The queries of a block as arrays: ids, vectors, their lifted form with the offset last."""

    def __init__(self, vectors: DataFrame, d: int):
        found = vectors.select("qid", "q", "v", "offset").toArrow()
        m = found.num_rows
        self.qids = pa.concat_arrays(found["qid"].chunks) if m else pa.array([], to_arrow_type(vectors.schema["qid"].dataType))
        self.q, self.v = (listed(found["q"], m, d), listed(found["v"], m, d + 1)) if d else (np.zeros((m, 0)), np.ones((m, 1)))
        self.offset = found["offset"].to_numpy().astype(float)
        self.t = np.ascontiguousarray(np.hstack([self.v, self.offset[:, None]]).T)


class Found:
    """What a task has found for its queries: with ``k`` no more than may be among the k nearest."""

    def __init__(self, qids: pa.Array, reach: np.ndarray, k: int | None):
        self.qids, self.reach, self.k, self.m = qids, reach, k, len(qids)
        self.new: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []  # query, row of the chunk, distance
        self.held: tuple[np.ndarray, pa.Array, np.ndarray] | None = None
        self.waiting = self.known = 0

    def add(self, j: np.ndarray, i: np.ndarray, x: np.ndarray) -> None:
        self.new.append((j, i, x))
        self.waiting += len(j)

    def full(self) -> bool:
        return self.waiting - self.known > HELD_ROWS

    def _cut(self, j: np.ndarray, x: np.ndarray) -> np.ndarray:
        """Which rows to keep: those within the k-th distance of their query, the new reach."""
        order = np.lexsort((x, j))
        by = j[order]
        first = np.flatnonzero(np.diff(by, prepend=-1))
        kth = order[first[np.diff(first, append=len(by)) >= self.k] + self.k - 1]
        self.reach[j[kth]] = np.minimum(self.reach[j[kth]], x[kth] + 2e-9)
        return np.flatnonzero(x <= self.reach[j])

    def tighten(self) -> None:
        """Cut what is new; the reach shrinks."""
        if self.k is None or not self.new:
            return
        j, i, x = (np.concatenate(c) for c in zip(*self.new))
        keep = self._cut(j, x)
        self.new, self.known = [(j[keep], i[keep], x[keep])], len(keep)
        self.waiting = self.known

    def _rows(self, j: np.ndarray, ids: pa.Array, x: np.ndarray) -> Iterator[pa.RecordBatch]:
        for at in range(0, len(j), HELD_ROWS):
            part = slice(at, at + HELD_ROWS)
            yield pa.RecordBatch.from_arrays([self.qids.take(pa.array(j[part])), ids[part], pa.array(x[part])], names=["qid", "id", "distance"])

    def drain(self, ids: pa.Array) -> Iterator[pa.RecordBatch]:
        """Give what is found within a radius; of nearest ones what is too many to be held, as
        where very many distances are equal."""
        self.tighten()
        if self.new and (self.k is None or self.known > 4 * self.k * self.m + HELD_ROWS):
            j, i, x = (np.concatenate(c) for c in zip(*self.new))
            yield from self._rows(j, ids.take(pa.array(i)), x)
            self.new, self.waiting, self.known = [], 0, 0

    def close(self, ids: pa.Array) -> Iterator[pa.RecordBatch]:
        """End of a chunk of points, whose rows ``ids`` names."""
        yield from self.drain(ids)
        if not self.new:
            return
        j, i, x = (np.concatenate(c) for c in zip(*self.new))
        ids = ids.take(pa.array(i))
        self.new, self.waiting, self.known = [], 0, 0
        if self.held is not None:
            j, ids, x = np.concatenate([self.held[0], j]), pa.concat_arrays([self.held[1], ids]), np.concatenate([self.held[2], x])
            keep = self._cut(j, x)
            j, ids, x = j[keep], ids.take(pa.array(keep)), x[keep]
        self.held = (j, ids, x)
        if len(j) > 4 * self.k * self.m + HELD_ROWS:
            yield from self.rest()

    def rest(self) -> Iterator[pa.RecordBatch]:
        if self.held is not None:
            yield from self._rows(*self.held)
            self.held = None


class Boxes:
    """Lower and upper bounds of boxes to blocks of queries."""

    def __init__(self, asked: Asked, gen: Generator, d: int, bound: str):
        if bound not in BOUNDS:
            raise ValueError(f"bound must be one of {BOUNDS}")
        if bound == "separable" and not gen.separable:
            raise ValueError(f"{gen.key} is not separable: only naive bounds hold")
        self.asked, self.gen, self.d, self.bound = asked, gen, d, bound
        self.separable, self.naive = bound != "naive" and gen.separable, bound != "separable"
        up, down = np.maximum(asked.v, 0), np.minimum(asked.v, 0)
        self.ends = np.ascontiguousarray(np.hstack([up, down, asked.offset[:, None]]).T)
        if self.separable:
            with np.errstate(all="ignore"):
                self.g, self.slope = gen.np_g(asked.q).T.copy(), gen.np_dg(asked.q).T.copy()
            self.y = asked.q.T.copy()

    def middles(self, lo: np.ndarray, hi: np.ndarray, to: slice) -> np.ndarray:
        """Means of the naive bounds."""
        x = np.hstack([(lo + hi) / 2, np.ones((len(lo), 1))])
        return x @ self.asked.t[:, to]

    def low(self, lo: np.ndarray, hi: np.ndarray, to: slice, reach: np.ndarray) -> np.ndarray:
        """Lower bounds (boxes, queries), less the slack.  Separable terms are made for the boxes
        that some query reaches by the naive ones."""
        low = np.full((len(lo), len(reach)), -np.inf)
        with np.errstate(all="ignore"):
            if self.naive:
                low = np.hstack([lo, hi, np.ones((len(lo), 1))]) @ self.ends[:, to]
            if self.separable:
                some = np.flatnonzero((low <= (reach + SLACK) / (1 - SLACK)).any(axis=1)) if self.naive else np.arange(len(lo))
                for at in range(0, len(some), 32):  # few boxes at a time stay in the cache
                    rows = some[at:at + 32]
                    low[rows] = np.maximum(low[rows], self._terms(lo[rows], hi[rows], to))
        return low * (1 - SLACK) - SLACK

    def _terms(self, lo: np.ndarray, hi: np.ndarray, to: slice) -> np.ndarray:
        """Sums over the coordinates of the least term in an interval: at the end next to the
        query, 0 inside."""
        least = np.zeros((len(lo), self.y[:, to].shape[1]))
        if self.gen.domain == "nonneg":
            lo, hi = np.maximum(lo, 0.0), np.maximum(hi, 0.0)
        ga, gb = self.gen.np_g(lo[:, :self.d]), self.gen.np_g(hi[:, :self.d])
        for c in range(self.d):
            a, b, y = lo[:, c, None], hi[:, c, None], self.y[c, to]
            base = self.slope[c, to] * y - self.g[c, to]
            below, above = y < a, y > b
            end, value = np.where(below, a, b), np.where(below, ga[:, c, None], gb[:, c, None])
            end *= self.slope[c, to]
            value -= end
            value += base
            value[~(below | above)] = 0.0
            least += np.maximum(value, 0.0, out=value)
        return least


def in_leaf_order(points: DataFrame, leaves: DataFrame, paths: bool = False) -> DataFrame:
    """(leaf_id, id, vec, f, lo, hi, and with ``paths`` path) of points, in the order of leaves."""
    keep = ["lo", "hi", *(["path"] if paths else [])]
    boxed = points.select("leaf_id", "id", "vec", "f").join(leaves.select("leaf_id", *keep), "leaf_id")
    n = leaves.agg(F.sum("n")).first()[0] or 0
    parts = max(2 * points.sparkSession.sparkContext.defaultParallelism, n // FILE_ROWS)
    return stored(boxed.repartitionByRange(parts, "leaf_id").sortWithinPartitions("leaf_id"), "in-order")


class Chunk:
    """Rows of points in leaf order: lifted points with a 1, the first row of each leaf, boxes."""

    def __init__(self, parts: list[pa.RecordBatch], d: int):
        column = lambda c: pa.concat_arrays([b.column(c) for b in parts])
        n = sum(b.num_rows for b in parts)
        leaf, self.ids = column(0).to_numpy(zero_copy_only=False), column(1)
        self.x = np.hstack([listed(column(2), n, d), column(3).to_numpy(zero_copy_only=False)[:, None], np.ones((n, 1))])
        self.first = np.flatnonzero(np.append(True, leaf[1:] != leaf[:-1]))
        self.ends = np.append(self.first[1:], n)
        at = pa.array(self.first)
        self.lo, self.hi = (listed(column(c).take(at), len(self.first), d + 1) for c in (4, 5))
        self.paths = column(6).take(at).to_pylist() if parts[0].num_columns > 6 else None


def chunks(batches: Iterator[pa.RecordBatch], d: int) -> Iterator[Chunk]:
    parts, n = [], 0
    for b in batches:
        for at in range(0, b.num_rows, CHUNK_ROWS):
            parts.append(b.slice(at, CHUNK_ROWS))
            n += parts[-1].num_rows
            if n >= CHUNK_ROWS:
                yield Chunk(parts, d)
                parts, n = [], 0
    if parts:
        yield Chunk(parts, d)


def first_reach(laid: DataFrame, sent, count: int, gen: Generator, d: int, k: int) -> np.ndarray:
    """A limit of the k-th distance of each query, from the leaves of each chunk of points whose
    bounds have the least middle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = sent.value
        boxes, reach = Boxes(asked, gen, d, "naive"), np.full(len(asked.qids), np.inf)
        for c in chunks(batches, d):
            held = max(1.0, np.minimum(c.ends - c.first, FIRST_ROWS).mean())
            some = min(len(c.first), max(2, int(np.ceil(2 * k / held))))
            for at in range(0, len(reach), WIDTH):
                to = slice(at, min(len(reach), at + WIDTH))
                middles = boxes.middles(c.lo, c.hi, to)
                best = np.argpartition(middles, some - 1, axis=0)[:some]
                seen = np.full((some, FIRST_ROWS, to.stop - at), np.inf)
                slots, columns = np.divmod(np.argsort(best, axis=None, kind="stable"), to.stop - at)
                leaves, starts = np.unique(best[slots, columns], return_index=True)
                for leaf, a, z in zip(leaves, starts, np.append(starts[1:], len(slots))):
                    x = c.x[c.first[leaf]:min(c.ends[leaf], c.first[leaf] + FIRST_ROWS)]
                    seen[slots[a:z], :len(x), columns[a:z]] = (x @ asked.t[:, to][:, columns[a:z]]).T
                if some * FIRST_ROWS >= k:
                    kth = np.partition(seen.reshape(-1, to.stop - at), k - 1, axis=0)[k - 1]
                    reach[to] = np.minimum(reach[to], np.maximum(kth, 0.0) + 2e-9)
        known = np.flatnonzero(reach < np.inf)
        yield pa.RecordBatch.from_arrays([pa.array(known.astype(np.int32)), pa.array(reach[known])], names=["j", "t"])

    found = laid.mapInArrow(run, "j int, t double").groupBy("j").agg(F.min("t").alias("t")).toArrow()
    reach = np.full(count, np.inf)
    reach[found["j"].to_numpy()] = found["t"].to_numpy()
    return reach


def _meet(c: Chunk, leaf: int, who: np.ndarray, t: np.ndarray, found: Found) -> None:
    """The points of a leaf meet the queries ``who``."""
    rows = np.arange(c.first[leaf], c.ends[leaf])
    size = max(1, (1 << 18) // max(1, len(rows)))
    step = max(1, (1 << 20) // max(1, min(size, len(who))))
    for at in range(0, len(who), size):
        to = who[at:at + size]
        v, near = t[:, to], found.reach[to]
        for start in range(0, len(rows), step):
            dist = c.x[rows[start]:rows[start] + min(step, len(rows) - start)] @ v
            flat = np.flatnonzero(dist <= (near if found.k is not None else near + EDGE))
            if len(flat):
                i, j = np.divmod(flat, len(to))
                y = dist.ravel()[flat]
                if found.k is None:
                    keep = _inside(c.x[rows[start] + i], v[:, j], near[j], y)
                    i, j, y = i[keep], j[keep], y[keep]
                found.add(to[j], i + rows[start], np.maximum(y, 0.0))


def _inside(x: np.ndarray, v: np.ndarray, theta: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Whether pairs are within the radius; at its edge the sum is made in the order of the
    expressions, so that all methods agree on it."""
    keep = y <= theta
    for n in np.flatnonzero(np.abs(y - theta) <= EDGE):
        score = 0.0
        for a, b in zip(x[n, :-2].tolist(), v[:-2, n].tolist()):
            score += a * b
        keep[n] = x[n, -2] + score <= theta[n] - v[-1, n]
    return keep


def search_leaves(laid: DataFrame, vectors: DataFrame, gen: Generator, d: int, bound: str, k: int | None = None, theta: float | None = None,
                  mode: str = "flat", inner: dict[tuple[int, int], tuple[np.ndarray, np.ndarray]] | None = None) -> DataFrame:
    """(qid, id, distance) from points ``in_leaf_order``: all within ``theta``, or a superset of
    the ``k`` nearest.  ``descend`` looks only below the ``inner`` nodes (level, node) within
    reach; ``best_first`` also visits leaves in the order of their bounds, in doubling waves."""
    spark = laid.sparkSession
    ship_code(spark)
    schema = StructType([StructField("qid", vectors.schema["qid"].dataType), StructField("id", laid.schema["id"].dataType), StructField("distance", DoubleType())])
    if not d:  # no points
        return spark.createDataFrame([], schema)
    asked = Asked(vectors, d)
    sent = spark.sparkContext.broadcast(asked)
    m = len(asked.qids)
    limit = spark.sparkContext.broadcast((first_reach(laid, sent, m, gen, d, k) if k is not None else np.full(m, float(theta)), inner or {}))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked = sent.value
        boxes, found = Boxes(asked, gen, d, bound), Found(asked.qids, limit.value[0].copy(), k)
        for c in chunks(batches, d):
            tree = _levels(c, limit.value[1]) if c.paths else []
            for at in range(0, found.m, WIDTH):
                to = slice(at, min(found.m, at + WIDTH))
                alive = _alive(tree, boxes, to, found.reach[to], len(c.first))
                rows = np.flatnonzero(alive.any(axis=1))
                low = boxes.low(c.lo[rows], c.hi[rows], to, found.reach[to])
                low[~alive[rows]] = np.inf
                low[low > found.reach[to]] = np.inf
                waves = _waves(low) if mode == "best_first" else [low < np.inf]
                for wave in waves:
                    wave = wave & (low <= found.reach[to])
                    if not wave.any():
                        break
                    for leaf in np.flatnonzero(wave.any(axis=1)):
                        _meet(c, rows[leaf], np.flatnonzero(wave[leaf]) + at, asked.t, found)
                        if found.full():
                            yield from found.drain(c.ids)
                    if mode == "best_first":
                        found.tighten()
            yield from found.close(c.ids)
        yield from found.rest()

    return laid.mapInArrow(run, schema)


def _waves(low: np.ndarray) -> Iterator[np.ndarray]:
    """Boxes of each query in the order of their bounds: the first two, the next four, ..."""
    rank = np.empty(low.shape, dtype=np.int32)
    np.put_along_axis(rank, np.argsort(low, axis=0, kind="stable"), np.arange(len(low), dtype=np.int32)[:, None], axis=0)
    start, size = 0, 2
    while start < len(low):
        yield (rank >= start) & (rank < start + size) & (low < np.inf)
        start, size = start + size, 2 * size


def _levels(c: Chunk, inner: dict) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each level from the root on: the boxes of its inner nodes above the chunk's leaves, and
    the place of each leaf's node among them (-1 where its path is over)."""
    out, level = [], 0
    while any(len(p) - 1 > level for p in c.paths):
        names = [p[level] if len(p) - 1 > level else None for p in c.paths]
        nodes = sorted({x for x in names if x is not None})
        place = {x: i for i, x in enumerate(nodes)}
        ends = [inner[level, x] for x in nodes]
        out.append((np.array([e[0] for e in ends]), np.array([e[1] for e in ends]), np.array([place.get(x, -1) for x in names])))
        level += 1
    return out


def _alive(tree: list, boxes: Boxes, to: slice, reach: np.ndarray, leaves: int) -> np.ndarray:
    """(leaves, queries): whether all nodes above a leaf are within reach.  A node is looked at
    where some query reached the nodes above it."""
    alive = np.ones((leaves, len(reach)), dtype=bool)
    for lo, hi, place in tree:
        open_ = np.unique(place[alive.any(axis=1) & (place >= 0)])
        near = np.zeros((len(lo) + 1, len(reach)), dtype=bool)
        near[-1] = True
        if len(open_):
            near[open_] = boxes.low(lo[open_], hi[open_], to, reach) <= reach
        alive &= near[place]
    return alive


def inner_nodes(nodes: DataFrame) -> dict[tuple[int, int], tuple[np.ndarray, np.ndarray]]:
    """Boxes of the nodes above leaves, by (level, node): one in ``fanout`` of the leaves."""
    rows = nodes.where("not leaf").select("level", "node", "lo", "hi").collect()
    return {(r["level"], r["node"]): (np.array(r["lo"]), np.array(r["hi"])) for r in rows}


#: Points of a sample that give an approximation file its first thresholds.
SEED_POINTS = 1 << 14


def search_cells(laid: DataFrame, n: int, vectors: DataFrame, ranges: list[tuple[float, float]], bits: list[int], gen: Generator, d: int, bound: str, k: int) -> DataFrame:
    """(qid, id, distance), a superset of the ``k`` nearest, from (id, codes, vec, f): the cell of
    every point is bounded for every query, and points whose lower bound is within reach are
    refined by their vectors at once.  The reach starts with the k-th distance in a sample of
    points (by a hash of the id) and shrinks as the task refines."""
    spark = laid.sparkSession
    ship_code(spark)
    schema = StructType([StructField("qid", vectors.schema["qid"].dataType), StructField("id", laid.schema["id"].dataType), StructField("distance", DoubleType())])
    if not d:
        return spark.createDataFrame([], schema)
    asked = Asked(vectors, d)
    m, reach = len(asked.qids), np.full(len(asked.qids), np.inf)
    share = min(1.0, max(SEED_POINTS, 4 * k) / max(1, n))
    few = laid.where(F.shiftrightunsigned(F.xxhash64("id"), 32) < int(share * (1 << 32))).select("vec", "f").toArrow()
    if few.num_rows >= k:
        x = np.hstack([listed(few["vec"], few.num_rows, d), few["f"].to_numpy()[:, None], np.ones((few.num_rows, 1))])
        for at in range(0, m, BLOCK_QUERIES):
            to = slice(at, at + BLOCK_QUERIES)
            reach[to] = np.maximum(np.partition(x @ asked.t[:, to], k - 1, axis=0)[k - 1], 0.0) + 2e-9
    sent = spark.sparkContext.broadcast((asked, reach))
    least = np.array([a for a, _ in ranges])
    width = np.array([(b - a) / (1 << w) for (a, b), w in zip(ranges, bits)])
    hair = np.array([1e-12 * (abs(a) + abs(b)) for a, b in ranges])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        asked, reach = sent.value
        boxes, found = Boxes(asked, gen, d, bound), Found(asked.qids, reach.copy(), k)
        for b in batches:
            rows, ids = b.num_rows, b.column(0)
            lo = least + listed(b.column(1), rows, d + 1) * width - hair
            hi = lo + (width + 2 * hair)
            x = np.hstack([listed(b.column(2), rows, d), b.column(3).to_numpy(zero_copy_only=False)[:, None], np.ones((rows, 1))])
            ends = np.hstack([lo, hi, np.ones((rows, 1))])
            for at in range(0, found.m, BLOCK_QUERIES):
                to = slice(at, min(found.m, at + BLOCK_QUERIES))
                matrix, v = np.ascontiguousarray(boxes.ends[:, to]), np.ascontiguousarray(asked.t[:, to])
                for start in range(0, rows, BLOCK_ROWS):
                    part = slice(start, start + BLOCK_ROWS)
                    limit = found.reach[to]
                    near = ends[part] @ matrix <= (limit + SLACK) / (1 - SLACK)
                    hits = np.count_nonzero(near)
                    if not hits:
                        continue
                    if boxes.separable:
                        near &= boxes.low(lo[part], hi[part], to, limit) <= limit
                        hits = np.count_nonzero(near)
                    if 32 * hits > near.size:
                        dist = x[part] @ v
                        near &= dist <= limit
                        i, j = np.nonzero(near)
                        y = dist[i, j]
                    else:
                        i, j = np.nonzero(near)
                        y = np.einsum("nc,cn->n", x[part][i], v[:, j])
                        keep = y <= limit[j]
                        i, j, y = i[keep], j[keep], y[keep]
                    if len(i):
                        found.add(j + at, i + start, np.maximum(y, 0.0))
                        if found.full():
                            yield from found.drain(ids)
            yield from found.close(ids)
        yield from found.rest()

    return laid.select("id", "codes", "vec", "f").mapInArrow(run, schema)
