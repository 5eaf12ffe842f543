"""R-trees over extended points.

Bulk loading cuts the points into slabs, always at the exact median of the dimension of
largest spread (times the workload's weight under distortion-guided loading): slabs that are
too large for one place by counts over all points, level by level, smaller ones each in a
task.  Points find their slab by walking the cuts, and one aggregate gives exact boxes.
Insertion building grows local trees inside slabs (a forest: any grouping gives valid boxes)
with volume, margin or expected distortion as the measure of expansion.  Leaf ids follow slab
order; a parent is a run of ``fanout`` leaves of one slab order, or a node of the local tree.
A built tree is a stored table.
"""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from hashlib import blake2b
from operator import or_

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.generators import Generator, generator
from ..functions.workload import QueryStats
from ..shipping import ship_code
from ..storage import stored
from . import arrays as ar
from . import boxes as bx
from .search import in_blocks, lift, prepared, top_k

#: Points that are cut in one place (on the driver, or a slab in its task), the levels that are
#: cut there at a time, and the counts by bins that the driver takes for a level of all slabs.
SAMPLE, CUT_BITS, MOST_BINS = 50_000, 12, 1 << 16
#: Digits by which cuts part values of the lifted coordinate: sums in another order are equal.
CUT_DIGITS = 9


def page_layout(page_bytes: int, d: int) -> tuple[int, int]:
    """(points a leaf page, children an inner page): 8 bytes a number, both ends of each of
    d + 1 dimensions and a pointer for a child; at least 2 each."""
    return max(2, page_bytes // (8 * (d + 1))), max(2, page_bytes // (16 * (d + 1) + 8))


def _ext(i: int, d: int) -> Column:
    return F.col("f") if i == d else F.col("vec")[i]


def box_table(points: DataFrame, keys: list[str], d: int) -> DataFrame:
    """(keys, lo, hi, n): exact boxes of groups of extended points, one hash aggregate."""
    aggs = [fn(_ext(i, d)).alias(f"{name}{i}") for i in range(d + 1) for name, fn in (("a", F.min), ("b", F.max))]
    wide = points.groupBy(*keys).agg(*aggs, F.count(F.lit(1)).alias("n"))
    return wide.select(*keys, F.array(*[F.col(f"a{i}") for i in range(d + 1)]).alias("lo"), F.array(*[F.col(f"b{i}") for i in range(d + 1)]).alias("hi"), "n")


def box_union(boxes: DataFrame, keys: list[str], d: int) -> DataFrame:
    """(keys, lo, hi, n): boxes around groups of boxes."""
    aggs = [fn(F.col(c)[i]).alias(f"{c}{i}") for i in range(d + 1) for c, fn in (("lo", F.min), ("hi", F.max))]
    wide = boxes.groupBy(*keys).agg(*aggs, F.sum("n").alias("n"))
    return wide.select(*keys, F.array(*[F.col(f"lo{i}") for i in range(d + 1)]).alias("lo"), F.array(*[F.col(f"hi{i}") for i in range(d + 1)]).alias("hi"), "n")


def _cuts(sample: np.ndarray, depth: int, weight: np.ndarray) -> tuple[list[int], list[float]]:
    """Dimension and position of each inner node of a complete binary tree, in heap order."""
    dims, cuts, parts = [], [], [sample]
    for _ in range(depth):
        nxt = []
        for part in parts:
            if len(part) < 2:
                dims.append(0)
                cuts.append(float("inf"))
                nxt += [part, part[:0]]
                continue
            i = int(np.argmax((part.max(axis=0) - part.min(axis=0)) * weight))
            cut = float(np.median(part[:, i]))
            left = part[:, i] <= cut
            if left.all():  # ties at the top: cut below them if anything is below
                lower = part[part[:, i] < cut, i]
                cut = float(lower.max()) if len(lower) else cut
                left = part[:, i] <= cut
            dims.append(i)
            cuts.append(cut)
            nxt += [part[left], part[~left]]
        parts = nxt
    return dims, cuts


def _extended(d: int) -> Column:
    """The extended point as cuts see it."""
    return F.concat("vec", F.array(F.round("f", CUT_DIGITS)))


def _walk(depth: int) -> Column:
    """Number of the part of ``ext`` under cuts in heap order, from the left."""
    step = lambda n, _: F.lit(2) * n + F.lit(1) + F.when(F.col("ext")[F.col("dims")[n]] > F.col("cuts")[n], 1).otherwise(0)
    return (F.aggregate(F.sequence(F.lit(1), F.lit(depth)), F.lit(0), step) - F.lit((1 << depth) - 1)).cast("long")


def _slab_cuts(bits: int, weight: np.ndarray):
    """Cuts of one slab from its points."""
    def cut(pdf: pd.DataFrame) -> pd.DataFrame:
        dims, cuts = _cuts(np.stack(pdf["x"].to_numpy()), bits, weight)
        return pd.DataFrame({"leaf_id": [int(pdf["leaf_id"].iloc[0])], "dims": [dims], "cuts": [cuts]})

    return cut


def _walked(lifted: DataFrame, dims: list[int], cuts: list[float], bits: int, d: int) -> DataFrame:
    """``lifted`` with leaf_id under cuts in heap order, held in one broadcast row."""
    if not bits:
        return lifted.withColumn("leaf_id", F.lit(0).cast("long"))
    tree = lifted.sparkSession.createDataFrame([(dims, cuts)], "dims array<int>, cuts array<double>")
    return lifted.withColumn("ext", _extended(d)).join(F.broadcast(tree), how="cross").withColumn("leaf_id", _walk(bits)).select(*lifted.columns, "leaf_id")


def _medians(rows: DataFrame, slabs: dict[int, tuple[int, float, float, int]], most_bins: int = MOST_BINS) -> dict[int, float]:
    """Exact median of a coordinate in every slab, from rows (leaf_id, ext) and, for each slab,
    (coordinate, its least and greatest value, number of points).

    Counts by bins name the bin that holds the middle, which becomes the next range, until its
    values are equal or the middle lies between two bins: no value is collected or sorted."""
    found, spark = {}, rows.sparkSession
    open_ = {s: (i, lo, hi, (n - 1) // 2, n // 2) for s, (i, lo, hi, n) in slabs.items()}
    while open_:
        for s in [s for s, (_, lo, hi, *_) in open_.items() if lo == hi]:
            found[s] = open_.pop(s)[1]
        if not open_:
            break
        bins = max(16, most_bins // len(open_))
        ranges = spark.createDataFrame([(s, i, lo, hi) for s, (i, lo, hi, *_) in open_.items()], "leaf_id bigint, at int, low double, high double")
        met = rows.join(F.broadcast(ranges), "leaf_id").select("leaf_id", "low", "high", F.col("ext")[F.col("at")].alias("y")).where("y between low and high")
        # halves first: the width of a range of any finite ends stays finite
        place = F.least(F.floor((F.col("y") / 2 - F.col("low") / 2) / (F.col("high") / 2 - F.col("low") / 2) * bins), F.lit(bins - 1))
        counted: dict[int, list] = {}
        for r in met.groupBy("leaf_id", place.alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("y").alias("lo"), F.max("y").alias("hi")).collect():
            counted.setdefault(r["leaf_id"], []).append((r["b"], r["n"], r["lo"], r["hi"]))
        for s, parts in counted.items():
            i, _, _, one, two = open_.pop(s)
            below, left = 0, None
            for _, n, lo, hi in sorted(parts):
                if left is not None:
                    found[s] = (left + lo) / 2
                    break
                if one < below + n:
                    if two < below + n:
                        open_[s] = (i, lo, hi, one - below, two - below)
                        break
                    left = hi  # the middle lies between this bin and the next
                below += n
    return found


def _level(lifted: DataFrame, dims: list[int], cuts: list[float], bits: int, weight: np.ndarray, d: int, most: int) -> bool:
    """Add the cuts of the next level, by aggregates over all points; False, and nothing added,
    where no slab that can be parted has more than ``most`` points."""
    placed = _walked(lifted, dims, cuts, bits, d)
    rows = placed.select("leaf_id", _extended(d).alias("ext"))
    ends = [fn(F.col("ext")[i]).alias(f"{name}{i}") for i in range(d + 1) for name, fn in (("a", F.min), ("b", F.max))]
    slabs = {}
    for r in rows.groupBy("leaf_id").agg(*ends, F.count(F.lit(1)).alias("n")).collect():
        low, high = (np.array([r[f"{c}{i}"] for i in range(d + 1)]) for c in "ab")
        i = int(np.argmax((high - low) * weight))
        slabs[r["leaf_id"]] = (i, float(low[i]), float(high[i]), r["n"])
    parted = {s: x for s, x in slabs.items() if x[1] < x[2]}
    if not any(n > most for *_, n in parted.values()):
        return False
    found = _medians(rows, parted)
    tied = {s: parted[s] for s, m in found.items() if m >= parted[s][2]}
    if tied:  # ties at the top: cut below them
        tops = lifted.sparkSession.createDataFrame([(s, i, hi) for s, (i, _, hi, _) in tied.items()], "leaf_id bigint, at int, top double")
        y = F.col("ext")[F.col("at")]
        lower = rows.join(F.broadcast(tops), "leaf_id").where(y < F.col("top")).groupBy("leaf_id").agg(F.max(y).alias("low"))
        found |= {r["leaf_id"]: r["low"] for r in lower.collect()}
    for s in range(1 << bits):
        dims.append(slabs[s][0] if s in found else 0)
        cuts.append(found.get(s, float("inf")))
    return True


def _placed(lifted: DataFrame, n: int, depth: int, weight: np.ndarray, d: int, seed: int, sample_size: int = SAMPLE, cut_bits: int = CUT_BITS) -> DataFrame:
    """Add leaf_id: 2^depth slabs, cut at the exact median level by level.  Up to
    ``sample_size`` points the driver cuts them all; beyond, counts over all points cut slabs
    until each has no more, and those are cut further each in a task, ``cut_bits`` levels at a
    time.  Equal points stay together, to the left."""
    keep = [*lifted.columns, "leaf_id"]
    dims: list[int] = []
    cuts: list[float] = []
    if depth and n <= sample_size:
        rows = sorted(lifted.select(_extended(d).alias("x"), "id").collect(), key=lambda r: r["id"])
        dims, cuts = _cuts(np.array([r["x"] for r in rows]) if rows else np.zeros((0, d + 1)), depth, weight)
        return _walked(lifted, dims, cuts, depth, d)
    done = 0
    while done < depth and _level(lifted, dims, cuts, done, weight, d, sample_size):
        done += 1
    placed = _walked(lifted, dims, cuts, done, d)
    ends = [F.max(F.col("x")[i]) > F.min(F.col("x")[i]) for i in range(d + 1)]
    while done < depth:
        bits = min(depth - done, cut_bits)
        ship_code(placed.sparkSession)
        placed = stored(placed, "slabs")
        rows = placed.select("leaf_id", _extended(d).alias("x"))
        # slabs of equal points cannot be parted, whatever their size: no task gathers them
        parted = rows.groupBy("leaf_id").agg(reduce(or_, ends).alias("parted")).where("parted").select("leaf_id")
        made = stored(rows.join(F.broadcast(parted), "leaf_id", "left_semi").groupBy("leaf_id").applyInPandas(_slab_cuts(bits, weight), "leaf_id bigint, dims array<int>, cuts array<double>"), "cuts")
        placed = placed.withColumn("ext", _extended(d)).join(made, "leaf_id", "left")
        part = F.when(F.col("dims").isNull(), F.lit(0).cast("long")).otherwise(_walk(bits))
        placed = placed.withColumn("leaf_id", F.shiftleft("leaf_id", bits) + part).select(*keep)
        done += bits
    return placed


class LocalTree:
    """An R-tree built by insertion, in memory, over rows of extended points."""

    def __init__(self, x: np.ndarray, capacity: int, fanout: int, measure, seed: int, pairs: int = 32, min_fill: float = 0.4):
        self.x, self.capacity, self.fanout, self.measure = x, capacity, fanout, measure
        self.pairs, self.fill, self.rng = pairs, min_fill, np.random.default_rng(seed)
        self.lo, self.hi, self.kids, self.leaf = [], [], [], []
        self.root = self._node(True, [])
        for i in range(len(x)):
            self._insert(i)

    def _node(self, leaf: bool, kids: list[int]) -> int:
        self.lo.append(None)
        self.hi.append(None)
        self.kids.append(kids)
        self.leaf.append(leaf)
        self._refit(len(self.kids) - 1)
        return len(self.kids) - 1

    def _ends(self, leaf: bool, kids: list[int]) -> tuple[np.ndarray, np.ndarray]:
        if leaf:
            return self.x[kids], self.x[kids]
        return np.array([self.lo[k] for k in kids]), np.array([self.hi[k] for k in kids])

    def _refit(self, node: int) -> None:
        if self.kids[node]:
            lo, hi = self._ends(self.leaf[node], self.kids[node])
            self.lo[node], self.hi[node] = lo.min(axis=0), hi.max(axis=0)

    def _insert(self, i: int) -> None:
        path, node, p = [], self.root, self.x[i]
        while not self.leaf[node]:
            path.append(node)
            lo, hi = self._ends(False, self.kids[node])
            now = self.measure(lo, hi)
            grown = self.measure(np.minimum(lo, p), np.maximum(hi, p))
            node = self.kids[node][int(np.lexsort((np.arange(len(now)), now, grown - now))[0])]
        self.kids[node].append(i)
        split = None
        for at in [node, *reversed(path)]:
            if split is not None:
                self.kids[at].append(split)
            most = self.capacity if self.leaf[at] else self.fanout
            split = self._split(at) if len(self.kids[at]) > most else None
            self._refit(at)
        if split is not None:
            self.root = self._node(False, [self.root, split])

    def _split(self, node: int) -> int:
        kids = self.kids[node]
        lo, hi = self._ends(self.leaf[node], kids)
        n = len(kids)
        a = self.rng.integers(0, n, self.pairs)
        b = (a + 1 + self.rng.integers(0, n - 1, self.pairs)) % n
        size = self.measure(np.minimum(lo[a], lo[b]), np.maximum(hi[a], hi[b]))
        best = int(np.argmax(size))
        sides = [[int(a[best])], [int(b[best])]]
        ends = [[lo[s[0]].copy(), hi[s[0]].copy()] for s in sides]
        least = max(1, int(self.fill * n))
        rest = [i for i in range(n) if i not in (sides[0][0], sides[1][0])]
        for done, i in enumerate(rest):
            left = len(rest) - done
            short = [s for s in (0, 1) if len(sides[s]) + left <= least]
            if short:
                s = short[0]
            else:
                grow = [float(self.measure(np.minimum(e[0], lo[i])[None], np.maximum(e[1], hi[i])[None])[0] - self.measure(e[0][None], e[1][None])[0]) for e in ends]
                s = 0 if (grow[0], len(sides[0])) <= (grow[1], len(sides[1])) else 1
            sides[s].append(i)
            ends[s] = [np.minimum(ends[s][0], lo[i]), np.maximum(ends[s][1], hi[i])]
        self.kids[node] = [kids[i] for i in sides[0]]
        return self._node(self.leaf[node], [kids[i] for i in sides[1]])

    def placement(self) -> tuple[np.ndarray, list[list[int]]]:
        """Leaf number of each row, and for each leaf its nodes from the root down."""
        place, paths = np.zeros(len(self.x), dtype=np.int64), []
        work = [(self.root, [])]
        while work:
            node, above = work.pop()
            if self.leaf[node]:
                place[self.kids[node]] = len(paths)
                paths.append([*above, node])
            else:
                work += [(k, [*above, node]) for k in reversed(self.kids[node])]
        return place, paths


def measure_of(expansion: str, weight: list[float] | None):
    """Measure of boxes (n, d+1 ends): volume, margin (sum of edges) or expected distortion."""
    if expansion == "volume":
        return lambda lo, hi: np.prod(hi - lo, axis=-1)
    if expansion == "margin":
        return lambda lo, hi: (hi - lo).sum(axis=-1)
    if expansion == "distortion":
        if weight is None:
            raise ValueError("expansion='distortion' needs workload statistics")
        w = np.asarray(weight)
        return lambda lo, hi: ((hi - lo) * w).sum(axis=-1)
    raise ValueError("expansion must be volume, margin or distortion")


@dataclass(frozen=True)
class RTree:
    """Placed points (id, vec, f, leaf_id, path) and leaf boxes (leaf_id, lo, hi, n, path)."""

    points: DataFrame
    leaves: DataFrame
    gen: Generator
    d: int
    page_bytes: int
    options: dict

    @staticmethod
    def build(points: DataFrame, gen: str | Generator, page_bytes: int = 4096, method: str = "bulk", expansion: str = "margin",
              stats: QueryStats | None = None, seed: int = 42, slab_points: int = 4096, seed_pairs: int = 32, min_fill: float = 0.4,
              policy: str = "reject", sample_size: int = SAMPLE, cut_bits: int = CUT_BITS) -> "RTree":
        gen = generator(gen)
        if method not in ("bulk", "insert"):
            raise ValueError("method must be bulk or insert")
        if expansion == "distortion" and stats is None:
            raise ValueError("expansion='distortion' needs workload statistics")
        measure_of(expansion, stats.weight if stats else None)
        points, d, n = prepared(points, gen, policy=policy)
        capacity, fanout = page_layout(page_bytes, d)
        lifted = lift(points.select("id", "vec"), gen, d)
        weight = np.asarray(stats.weight) if expansion == "distortion" else np.ones(d + 1)
        target = capacity if method == "bulk" else slab_points
        depth = int(np.ceil(np.log2(max(1.0, n / target)))) if n else 0
        placed = _placed(lifted, n, depth, weight, d, seed, sample_size, cut_bits)
        if method == "bulk":
            levels = max(1, int(np.ceil(np.log(max(2, 1 << depth)) / np.log(fanout))))
            step = [F.floor(F.col("leaf_id") / F.lit(float(fanout) ** lv)).cast("long") for lv in range(levels, -1, -1)]
            placed = placed.withColumn("path", F.array(*step))
        else:
            placed = _insert_built(placed, slab_points, d, capacity, fanout, expansion, stats.weight if stats else None, seed, seed_pairs, min_fill)
        options = dict(method=method, expansion=expansion, stats=stats, seed=seed, slab_points=slab_points, seed_pairs=seed_pairs, min_fill=min_fill)
        return RTree._of(placed, gen, d, page_bytes, options)

    @staticmethod
    def _of(placed: DataFrame, gen: Generator, d: int, page_bytes: int, options: dict) -> "RTree":
        """Store the points and their leaf boxes: no search places a point again."""
        placed = stored(placed, "rtree")
        return RTree(placed, stored(box_table(placed, ["leaf_id", "path"], d), "leaves", spread=True), gen, d, page_bytes, options)

    def knn(self, queries: DataFrame, k: int, bound: str = "both", mode: str = "flat", policy: str = "reject") -> DataFrame:
        """``flat`` compares queries with every leaf box; ``descend`` goes down level by level
        and looks only at children of nodes that may still hold an answer, for directories
        that are too large to be compared with every query; ``best_first`` descends, then
        visits leaves in the order of their bounds, in waves, until none can hold an answer."""
        if mode not in ("flat", "descend", "best_first"):
            raise ValueError("mode must be flat, descend or best_first")
        if k <= 0:
            raise ValueError("k must be positive")

        if "bucket" in self.leaves.columns:  # an index file: only directories of chosen leaves are read
            return in_blocks(queries, self.gen, self.d, lambda vectors: self._knn_in_file(vectors, k, bound, mode), policy)
        inner = ar.inner_nodes(self.nodes()) if mode != "flat" else None
        laid = ar.in_leaf_order(self.points, self.leaves, mode != "flat")
        search = lambda vectors: top_k(ar.search_leaves(laid, vectors, self.gen, self.d, bound, k, mode=mode, inner=inner), k)
        return in_blocks(queries, self.gen, self.d, search, policy, ar.most_sent(self.d, k))

    def _knn_in_file(self, vectors: DataFrame, k: int, bound: str, mode: str) -> DataFrame:
        if mode == "flat":
            return bx.knn(self.points, self.leaves, vectors, k, self.gen, self.d, bound)
        near = self.descend(vectors, k, bound)
        if mode == "descend":
            return bx.knn_over(self.points, self.leaves, near, vectors, k, self.d)
        return self._waves(near, vectors, k)[0]

    def _waves(self, near: DataFrame, vectors: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
        fetch = lambda wave: bx.distances(self.points, wave.withColumnRenamed("key", "leaf_id"), vectors, self.d, self.leaves)
        return bx.in_waves(near.withColumnRenamed("leaf_id", "key"), fetch, k)

    def visits(self, queries: DataFrame, k: int, bound: str = "both") -> DataFrame:
        """(qid, visited): leaves that a best-first search in waves reads."""
        return in_blocks(queries, self.gen, self.d, lambda vectors: self._waves(self.descend(vectors, k, bound), vectors, k)[1])

    def descend(self, vectors: DataFrame, k: int, bound: str = "both") -> DataFrame:
        """(qid, leaf_id, n, lb, ub) of the leaves that survive on every level.  A level's
        threshold is the least upper bound within which its nodes hold k points."""
        nodes = stored(self.nodes(), "nodes", spread=True)
        deep = nodes.agg(F.max("level")).first()[0] or 0
        alive, kept = None, []
        for lv in range(deep + 1):
            level = nodes.where(F.col("level") == lv).select(F.col("node").alias("leaf_id"), "parent", "leaf", "lo", "hi", "n")
            if alive is None:
                met = level.join(vectors, how="cross")
            else:
                met = level.join(alive.select("qid", F.col("leaf_id").alias("parent")), "parent").join(vectors, "qid")
            c = F.col
            low, high = bx.box_bounds(c("lo"), c("hi"), c("q"), c("v"), c("offset"), self.gen, self.d, bound)
            found = met.select("qid", "leaf_id", "leaf", "n", low.alias("lb"), high.alias("ub"))
            found = stored(bx.within_reach(found, k), "level")
            kept.append(found.where("leaf").drop("leaf"))
            alive = found.where("not leaf")
        out = kept[0]
        for more in kept[1:]:
            out = out.unionByName(more)
        return out

    def range(self, queries: DataFrame, theta: float, bound: str = "both", policy: str = "reject") -> DataFrame:
        if theta < 0:
            raise ValueError("theta must not be negative")
        if "bucket" in self.leaves.columns:
            return in_blocks(queries, self.gen, self.d, lambda vectors: bx.within(self.points, self.leaves, vectors, theta, self.gen, self.d, bound).drop("tested"), policy)
        laid = ar.in_leaf_order(self.points, self.leaves)
        search = lambda vectors: ar.search_leaves(laid, vectors, self.gen, self.d, bound, theta=theta)
        return in_blocks(queries, self.gen, self.d, search, policy, ar.most_sent(self.d))

    def nodes(self) -> DataFrame:
        """All nodes: (level from 0 at the root, node, parent, leaf, lo, hi, n)."""
        at = F.col("level")
        spread = self.leaves.select(F.posexplode("path").alias("level", "node"), "path", "lo", "hi", "n").select(
            "level", "node", F.when(at > 0, F.get("path", at - 1)).alias("parent"), (at == F.size("path") - 1).alias("leaf"), "lo", "hi", "n")
        return box_union(spread, ["level", "node", "parent", "leaf"], self.d)

    def insert(self, more: DataFrame, policy: str = "reject") -> "RTree":
        """Each new point goes down to the child whose box grows least (margin, or distortion
        under workload-guided building; ties to the smaller node), level by level; leaves that
        get more points than a page holds are split by local trees that hang in their place."""
        more, d, n = prepared(more, self.gen, policy=policy)
        if not n:
            return self
        if d != self.d and self.d:
            raise ValueError(f"points of length {d} for a tree of length {self.d}")
        if self.leaves.isEmpty():
            return RTree.build(more, self.gen, self.page_bytes, **self.options)
        fresh = stored(lift(more.select("id", "vec"), self.gen, self.d).withColumn("uid", F.monotonically_increasing_id()), "fresh")
        nodes = stored(self.nodes(), "nodes", spread=True)
        stats, c = self.options["stats"], F.col
        w = stats.weight if self.options["expansion"] == "distortion" else [1.0] * (self.d + 1)
        grow = sum((F.lit(float(w[i])) * (F.greatest(c("hi")[i], _ext(i, self.d)) - F.least(c("lo")[i], _ext(i, self.d)) - c("hi")[i] + c("lo")[i]) for i in range(self.d + 1)), F.lit(0.0))
        root = nodes.where("level = 0").first()
        at, done = fresh.select("uid", F.lit(root["node"]).cast("long").alias("node"), F.lit(root["leaf"]).alias("leaf")), []
        for lv in range(1, (nodes.agg(F.max("level")).first()[0] or 0) + 1):
            done.append(at.where("leaf").select("uid", c("node").alias("leaf_id")))
            kids = nodes.where(c("level") == lv).select("node", "leaf", "lo", "hi", "parent")
            met = fresh.join(at.where("not leaf").select("uid", c("node").alias("parent")), "uid").join(kids, "parent")
            best = met.groupBy("uid").agg(F.min(F.struct(grow.alias("grow"), "node", "leaf")).alias("to"))
            at = stored(best.select("uid", "to.node", "to.leaf"), "routed")
        done.append(at.where("leaf").select("uid", c("node").alias("leaf_id")))
        routed = done[0]
        for rows in done[1:]:
            routed = routed.unionByName(rows)
        paths = self.leaves.select("leaf_id", "path")
        rows = fresh.join(routed, "uid").join(paths, "leaf_id").select("id", "vec", "f", "leaf_id", "path")
        placed = self.points.select("id", "vec", "f", "leaf_id", "path").unionByName(rows)
        return RTree._of(self._split(placed), self.gen, self.d, self.page_bytes, self.options)

    def _split(self, placed: DataFrame) -> DataFrame:
        capacity, fanout = page_layout(self.page_bytes, self.d)
        placed = stored(placed, "grown")
        over = placed.groupBy("leaf_id").count().where(F.col("count") > capacity).select("leaf_id")
        o, stats = self.options, self.options["stats"]
        parted = placed.join(over, "leaf_id", "left_semi")
        split = _insert_built(parted, o["slab_points"], self.d, capacity, fanout, o["expansion"], stats.weight if stats else None, o["seed"], o["seed_pairs"], o["min_fill"], below=True)
        return placed.join(over, "leaf_id", "left_anti").select("id", "vec", "f", "leaf_id", "path").unionByName(split)

    def delete(self, ids: DataFrame) -> "RTree":
        """Remove ids and shrink boxes; points of leaves left under the minimal fill are put
        into the leaves that they enlarge least."""
        kept = stored(self.points.join(ids.select("id").distinct(), "id", "left_anti").select("id", "vec", "f", "leaf_id", "path"), "kept")
        leaves = box_table(kept, ["leaf_id", "path"], self.d)
        least = max(1, int(self.options["min_fill"] * page_layout(self.page_bytes, self.d)[0]))
        before = self.leaves.select("leaf_id", F.col("n").alias("was"))
        thin = stored(leaves.join(before, "leaf_id").where((F.col("n") < least) & (F.col("n") < F.col("was"))).select("leaf_id"), "thin")
        full = stored(leaves.join(thin, "leaf_id", "left_anti"), "full", spread=True)
        if thin.isEmpty() or full.isEmpty():
            return replace(self, points=kept, leaves=stored(leaves, "leaves", spread=True))
        loose = kept.join(thin, "leaf_id", "left_semi").select("id", "vec")
        rest = kept.join(thin, "leaf_id", "left_anti")
        return replace(self, points=rest, leaves=full).insert(loose)


def _insert_built(placed: DataFrame, slab_points: int, d: int, capacity: int, fanout: int, expansion: str, weight, seed: int, pairs: int, fill: float, below: bool = False) -> DataFrame:
    """Grow a local tree inside every slab (``below`` an old leaf: its nodes then follow the
    leaf's path, under ids drawn by hash); node numbers are made unique by the slab.  Cuts
    cannot part equal points, so slabs over twice the usual size are dealt to several trees by
    a hash of the id (any grouping gives valid boxes): no group grows with the data."""
    measure_of(expansion, weight)
    ship_code(placed.sparkSession)
    node_bits = (8 * slab_points).bit_length()  # a tree has fewer than two nodes a point

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id").reset_index(drop=True)
        slab, salt = int(pdf["leaf_id"].iloc[0]), int(pdf["salt"].iloc[0])
        x = np.hstack([np.stack(pdf["vec"].to_numpy()), pdf[["f"]].to_numpy()])
        place, paths = LocalTree(x, capacity, fanout, measure_of(expansion, weight), (seed + slab) % (1 << 62), pairs, fill).placement()
        if below:
            node = lambda k: int.from_bytes(blake2b(f"{slab}|{salt}|{k}".encode(), digest_size=8).digest(), "big") >> 1
            above = [int(v) for v in pdf["path"].iloc[0]]
            named = [[*above, *map(node, p)] for p in paths]
        else:
            base = ((slab << 20) + salt) << node_bits
            named = [[-1, *(base + k for k in p)] for p in paths]
        return pd.DataFrame({
            "id": pdf["id"], "vec": pdf["vec"], "f": pdf["f"], "leaf_id": [named[p][-1] for p in place], "path": [named[p] for p in place]})

    large = placed.groupBy("leaf_id").count().where(F.col("count") > 2 * slab_points).select(
        "leaf_id", F.ceil(F.col("count") / slab_points).cast("long").alias("salts"))
    dealt = placed.select("id", "vec", "f", "leaf_id", *(["path"] if below else [])).join(large, "leaf_id", "left").withColumn(
        "salt", F.when(F.col("salts").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64("id"), F.col("salts"))).cast("long")).drop("salts")
    return dealt.groupBy("leaf_id", "salt").applyInPandas(
        grow, "id bigint, vec array<double>, f double, leaf_id bigint, path array<bigint>")
