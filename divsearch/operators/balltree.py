"""Bregman ball trees: the clustering baseline.

Points are cut into slabs by space; inside each a tree is grown by two-means under the
divergence to the mean (the mean minimises the summed divergence to a centre).  Every node,
inner ones too, keeps its ball.  The lower bound of a ball follows from Lagrangian duality:
any multiplier gives a valid bound, bisection looks for a good one.

A search goes down the tree of a slab by branch and bound, nearer child first, all queries of
a slab together in arrays.  Queries first visit the slab whose ball is nearest; the k-th
distance found there decides which other slabs they visit.  Python stays in grouped Arrow
functions over slabs of bounded size.
"""

from __future__ import annotations

from dataclasses import dataclass
from time import process_time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.generators import Generator, generator
from ..shipping import ship_code
from ..storage import stored
from .rtree import _placed
from .search import in_blocks, lift, prepared, top_k

_TREE = "tree bigint, node int, left int, right int, mu array<double>, radius double, n bigint, id bigint, vec array<double>"
_FOUND = "qid bigint, id bigint, distance double, bounds bigint, leaves bigint, tested bigint, cpu double"


def two_means(x: np.ndarray, gen: Generator, iters: int) -> np.ndarray:
    """Side (0 or 1) of each row; seeds are the first row and the row farthest from it."""
    centre = np.stack([x[0], x[int(np.argmax(gen.np_divergence(x, x[0])))]])
    side = np.zeros(len(x), dtype=int)
    for _ in range(iters):
        side = np.argmin(np.stack([gen.np_divergence(x, c) for c in centre]), axis=0)
        if side.min() == side.max():
            return side
        centre = np.stack([x[side == s].mean(axis=0) for s in (0, 1)])
    return side


@dataclass
class Node:
    """A ball; leaves name their rows, others their children."""

    mu: np.ndarray
    radius: float
    n: int
    left: int = -1
    right: int = -1
    rows: np.ndarray | None = None


def grow(x: np.ndarray, gen: Generator, leaf_size: int, iters: int) -> list[Node]:
    """Nodes of a tree, the root first; a split that separates nothing ends in a leaf."""
    nodes: list[Node] = []
    work = [(np.arange(len(x)), -1, False)]
    while work:
        rows, above, right = work.pop()
        part = x[rows]
        mu = part.mean(axis=0)
        at = len(nodes)
        nodes.append(Node(mu, float(gen.np_divergence(part, mu).max()) * (1 + 1e-9) + 1e-12, len(rows)))
        if above >= 0:
            if right:
                nodes[above].right = at
            else:
                nodes[above].left = at
        side = two_means(part, gen, iters) if len(rows) > leaf_size else np.zeros(len(rows), dtype=int)
        if side.min() == side.max():
            nodes[at].rows = rows
        else:
            work += [(rows[side == 1], at, True), (rows[side == 0], at, False)]
    return nodes


def ball_bounds(mu: np.ndarray, radius, q: np.ndarray, gen: Generator, steps: int = 30) -> np.ndarray:
    """Least divergence to each row of ``q`` that a point of the ball (one, or a row each) may
    have, from below."""
    with np.errstate(all="ignore"):
        inside = gen.np_divergence(q, mu) <= radius
        sq, sm = gen.np_dg(q), gen.np_dg(np.broadcast_to(mu, q.shape))
        best, lo, hi = np.zeros(len(q)), np.zeros(len(q)), np.ones(len(q))
        for _ in range(steps):
            share = (lo + hi) / 2  # lam / (1 + lam)
            x = gen.np_inv((1 - share)[:, None] * sq + share[:, None] * sm)
            gap = gen.np_divergence(x, mu) - radius
            value = gen.np_divergence(x, q) + share / (1 - share) * gap
            best = np.where(value > best, value, best)  # NaN never counts
            lo, hi = np.where(gap > 0, share, lo), np.where(gap > 0, hi, share)
    return np.where(inside, 0.0, best * (1 - 1e-9) - 1e-9)


def ball_bound(mu: np.ndarray, radius: float, q: np.ndarray, gen: Generator, steps: int = 30) -> float:
    """``ball_bounds`` of one query."""
    return float(ball_bounds(mu, radius, np.asarray(q)[None, :], gen, steps)[0])


class Descent:
    """Branch and bound of many queries in one tree: k nearest, or all within ``theta``."""

    def __init__(self, nodes: list[Node], x: np.ndarray, ids: np.ndarray, q: np.ndarray, theta: np.ndarray, gen: Generator, k: int | None):
        self.nodes, self.x, self.ids, self.q, self.theta, self.gen, self.k = nodes, x, ids, q, theta.copy(), gen, k
        self.bounds, self.leaves, self.tested = (np.zeros(len(q), dtype=np.int64) for _ in range(3))
        self.found: list[list[tuple[float, int]]] = [[] for _ in range(len(q))]
        work = [(0, np.arange(len(q)), np.full(len(q), -np.inf))]
        while work:
            at, who, bound = work.pop()
            who = who[bound <= self.theta[who]]
            if not len(who):
                continue
            node = nodes[at]
            if node.rows is not None:
                self._leaf(node, who)
                continue
            lb = [ball_bounds(nodes[c].mu, nodes[c].radius, q[who], gen) for c in (node.left, node.right)]
            self.bounds[who] += 2
            near = lb[0] <= lb[1]
            # the last two are visited first: each query's nearer child
            work += [(node.right, who[near], lb[1][near]), (node.left, who[~near], lb[0][~near]),
                     (node.left, who[near], lb[0][near]), (node.right, who[~near], lb[1][~near])]

    def _leaf(self, node: Node, who: np.ndarray) -> None:
        self.leaves[who] += 1
        self.tested[who] += len(node.rows)
        dist = np.maximum(self.gen.np_divergence(self.x[node.rows][None], self.q[who][:, None]), 0.0)
        for i, row in zip(who, dist):
            hit = row <= self.theta[i]
            more = list(zip(row[hit].tolist(), self.ids[node.rows[hit]].tolist()))
            if not more:
                continue
            self.found[i] += more
            if self.k is not None and len(self.found[i]) >= self.k:
                best = sorted((round(d, 9), n, d) for d, n in self.found[i])[:self.k]
                self.found[i] = [(d, n) for _, n, d in best]
                self.theta[i] = min(self.theta[i], max(d for d, _ in self.found[i]) + 1e-9)


@dataclass(frozen=True)
class BallTree:
    """Nodes (tree, node, left, right, mu, radius, n) and the points (tree, node of their leaf,
    id, vec) of a tree per slab, in one stored table."""

    table: DataFrame
    roots: DataFrame  # tree, mu, radius, n
    gen: Generator
    d: int

    @staticmethod
    def build(points: DataFrame, gen: str | Generator, leaf_size: int = 50, iters: int = 5, slab_points: int = 8192, seed: int = 42, policy: str = "reject") -> "BallTree":
        """A tree per slab of about ``slab_points`` points; a slab that cuts could not part (of
        equal points) is dealt to several trees, so that no group grows with the data."""
        gen = generator(gen)
        if not gen.separable or gen.np_inv is None:
            raise ValueError("ball trees need a separable generator with an inverse derivative")
        ship_code(points.sparkSession)
        points, d, n = prepared(points, gen, policy=policy)
        depth = int(np.ceil(np.log2(max(1.0, n / slab_points))))
        lifted = lift(points.select("id", "vec"), gen, d)
        placed = _placed(lifted, n, depth, np.append(np.ones(d), 0.0), d, seed).select("id", "vec", "leaf_id")
        if depth:
            placed = stored(placed, "slabs")
        large = placed.groupBy("leaf_id").count().where(F.col("count") > 2 * slab_points).select("leaf_id", F.ceil(F.col("count") / slab_points).cast("long").alias("salts"))
        salt = F.when(F.col("salts").isNull(), F.lit(0)).otherwise(F.pmod(F.xxhash64("id"), F.col("salts"))).cast("long")
        dealt = placed.join(large, "leaf_id", "left").select("id", "vec", (F.shiftleft("leaf_id", 24) + salt).alias("tree"))

        def local(pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values("id").reset_index(drop=True)
            tree, x = int(pdf["tree"].iloc[0]), np.stack(pdf["vec"].to_numpy())
            nodes = grow(x, gen, leaf_size, iters)
            balls = [(tree, i, b.left, b.right, b.mu.tolist(), b.radius, b.n, None, None) for i, b in enumerate(nodes)]
            rows = [(tree, i, None, None, None, None, None, int(pdf["id"].iloc[r]), x[r].tolist()) for i, b in enumerate(nodes) if b.rows is not None for r in b.rows]
            return pd.DataFrame(balls + rows, columns=["tree", "node", "left", "right", "mu", "radius", "n", "id", "vec"]).astype(
                {"left": "Int32", "right": "Int32", "n": "Int64", "id": "Int64"})

        table = stored(dealt.groupBy("tree").applyInPandas(local, _TREE), "balltree")
        return BallTree(table, table.where("id is null and node = 0").select("tree", "mu", "radius", "n"), gen, d)

    @property
    def balls(self) -> DataFrame:
        """(tree, node, left, right, mu, radius, n): all balls, inner ones too."""
        return self.table.where("id is null").drop("id", "vec")

    @property
    def points(self) -> DataFrame:
        return self.table.where("id is not null").select("tree", "node", "id", "vec")

    def _asked(self, vectors: DataFrame) -> DataFrame:
        """(tree, qid, q, lb): bounds of the slabs' balls."""
        gen = self.gen

        @F.pandas_udf("double")
        def lower(mu: pd.Series, radius: pd.Series, q: pd.Series) -> pd.Series:
            if not len(mu):
                return pd.Series([], dtype=float)
            return pd.Series(ball_bounds(np.stack(mu.to_numpy()), radius.to_numpy(), np.stack(q.to_numpy()), gen))

        met = self.roots.join(vectors.select("qid", "q"), how="cross")
        return met.select("tree", "qid", "q", lower("mu", "radius", "q").alias("lb"))

    def _visit(self, asks: DataFrame, k: int | None) -> DataFrame:
        """Search the trees of asks (tree, qid, q, theta): rows (qid, id, distance), and one row
        of counters with a null id for each query and tree."""
        gen, d = self.gen, self.d

        def search(tree: pd.DataFrame, asks: pd.DataFrame) -> pd.DataFrame:
            began = process_time()
            names = ["qid", "id", "distance", "bounds", "leaves", "tested", "cpu"]
            if not len(tree) or not len(asks):
                return pd.DataFrame({c: [] for c in names})
            balls, rows = tree[tree["id"].isna()].sort_values("node"), tree[tree["id"].notna()]
            x = np.stack(rows["vec"].to_numpy())
            of = pd.Series(np.arange(len(rows)), index=rows["node"].to_numpy()).groupby(level=0).apply(np.array).to_dict()
            nodes = [Node(np.asarray(b.mu), b.radius, int(b.n), int(b.left), int(b.right), of.get(b.node)) for b in balls.itertuples()]
            qs = np.stack(asks["q"].to_numpy())
            run = Descent(nodes, x, rows["id"].to_numpy(dtype=np.int64), qs, asks["theta"].to_numpy(dtype=float), gen, k)
            share = (process_time() - began) / len(asks)
            out = [(int(qid), n, dist, None, None, None, None) for qid, found in zip(asks["qid"], run.found) for dist, n in found]
            out += [(int(qid), None, None, *map(int, c), share) for qid, *c in zip(asks["qid"], run.bounds, run.leaves, run.tested)]
            return pd.DataFrame(out, columns=names).astype({c: "Int64" for c in ("id", "bounds", "leaves", "tested")})

        asks = stored(asks.select("tree", "qid", "q", "theta"), "asks")
        # only the slabs that are visited leave their place
        used = self.table.join(F.broadcast(asks.select("tree").distinct()), "tree", "left_semi") if d else self.table
        return used.groupBy("tree").cogroup(asks.groupBy("tree")).applyInPandas(search, _FOUND)

    def _knn(self, vectors: DataFrame, k: int) -> DataFrame:
        """Answers and counters of both waves."""
        inf = F.lit(float("inf"))
        bounds = stored(self._asked(vectors), "balls")
        nearest = Window.partitionBy("qid").orderBy("lb", "tree")
        ranked = bounds.withColumn("r", F.row_number().over(nearest))
        first = stored(self._visit(ranked.where("r = 1").withColumn("theta", inf), k), "first")
        if self.roots.limit(2).count() < 2:
            return first
        kth = top_k(first.where("id is not null").select("qid", "id", "distance"), k).where(F.col("rank") == k).select("qid", (F.col("distance") + 1e-9).alias("theta"))
        rest = ranked.where("r > 1").join(F.broadcast(kth), "qid", "left").withColumn("theta", F.coalesce("theta", inf)).where("lb <= theta")
        return first.unionByName(self._visit(rest, k))

    def knn(self, queries: DataFrame, k: int, policy: str = "reject") -> DataFrame:
        """(qid, id, distance, rank)."""
        if k <= 0:
            raise ValueError("k must be positive")
        search = lambda vectors: top_k(self._knn(vectors, k).where("id is not null").select("qid", "id", "distance"), k)
        return in_blocks(queries, self.gen, self.d, search, policy)

    def _range(self, vectors: DataFrame, theta: float) -> DataFrame:
        asks = self._asked(vectors).where(F.col("lb") <= theta).withColumn("theta", F.lit(float(theta)))
        return self._visit(asks, None)

    def range(self, queries: DataFrame, theta: float, policy: str = "reject") -> DataFrame:
        if theta < 0:
            raise ValueError("theta must not be negative")
        search = lambda vectors: self._range(vectors, theta).where("id is not null").select("qid", "id", "distance")
        return in_blocks(queries, self.gen, self.d, search, policy)

    def cost(self, queries: DataFrame, k: int | None = None, theta: float | None = None) -> DataFrame:
        """(qid, bounds_made, distances, leaves_read, cpu): counters of a search; roots count."""
        run = (lambda v: self._knn(v, k)) if theta is None else (lambda v: self._range(v, theta))
        trees = self.roots.count()
        seen = in_blocks(queries, self.gen, self.d, lambda v: run(v).where("id is null").select("qid", "bounds", "tested", "leaves", "cpu"))
        zero = F.lit(0).cast("long")
        met = queries.select("qid").join(seen.groupBy("qid").agg(*[F.sum(c).alias(c) for c in ("bounds", "tested", "leaves", "cpu")]), "qid", "left")
        return met.select(
            "qid", (F.coalesce("bounds", zero) + trees).alias("bounds_made"), F.coalesce("tested", zero).alias("distances"),
            F.coalesce("leaves", zero).alias("leaves_read"), F.coalesce("cpu", F.lit(0.0)).alias("cpu"))
